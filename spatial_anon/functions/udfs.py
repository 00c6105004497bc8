"""UDF, UDAF and UDTF twins of the expressions and methods, and their SQL registration."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult

from spatial_anon.functions.curve import ORDER


@F.pandas_udf(T.LongType())
def hilbert_udf(x: pd.Series, y: pd.Series) -> pd.Series:
    """Curve value at the default order, vectorised over the batch."""
    x, y = x.to_numpy(np.int64), y.to_numpy(np.int64)
    h = np.zeros(len(x), np.int64)
    for level in reversed(range(ORDER)):
        bx, by, low = x >> level & 1, y >> level & 1, (1 << level) - 1
        h = h << 2 | (3 * bx ^ by)
        x, y = x & low, y & low
        fx, fy = np.where(bx == 1, low - x, x), np.where(bx == 1, low - y, y)
        x, y = np.where(by == 0, fy, x), np.where(by == 0, fx, y)
    return pd.Series(h)


@F.pandas_udf(T.LongType())
def box_area_udf(x: pd.Series, y: pd.Series) -> int:
    """Area of the box of a group of points."""
    return int(x.max() - x.min()) * int(y.max() - y.min())


class Cloak:
    """Table function: cloak(TABLE(points) PARTITION BY shard ORDER BY rank, k, method).

    The table has kind ('user' or 'site'), id, x, y, h, rank. Each shard is solved by itself.
    """

    @staticmethod
    def analyze(points: AnalyzeArgument, k: AnalyzeArgument, method: AnalyzeArgument) -> AnalyzeResult:
        return AnalyzeResult(T.StructType([T.StructField(n, T.LongType()) for n in ("site_id", "lo", "hi", "area")]))

    def __init__(self):
        self.rows: list[tuple] = []

    def eval(self, row, k: int, method: str):
        self.k, self.method = k, method
        self.rows.append((row["kind"], row["id"], row["x"], row["y"], row["h"], row["rank"]))

    def terminate(self):
        from spatial_anon.operators import bichrom, partition

        if not self.rows:
            return
        users = sorted((r[5], *r[1:5]) for r in self.rows if r[0] == "user")
        sites = sorted((r[5], *r[1:5]) for r in self.rows if r[0] == "site")
        column = lambda rows, i: np.array([r[i] for r in rows], np.int64)
        ux, uy, uh, ur = (column(users, i) for i in (2, 3, 4, 0))
        sx, sy, sh = (column(sites, i) for i in (2, 3, 4))
        price = lambda a, b, j: (max(ux[a:b].max(), sx[j]) - min(ux[a:b].min(), sx[j])) * (max(uy[a:b].max(), sy[j]) - min(uy[a:b].min(), sy[j]))
        if self.method == "bichrom":
            slack, _, _ = bichrom.solve(ux, uy, uh, sx, sy, sh, self.k)
            chosen = [(j, j * self.k + w, (j + 1) * self.k + w) for j, w in enumerate(slack.tolist())]
        else:
            ends = partition.solve(ux, uy, uh, self.k, "area")
            groups = list(zip([0, *ends[:-1]], ends, strict=True))
            live, chosen = set(range(len(sites))), []
            while live:
                named: dict[int, tuple] = {}
                for j in sorted(live):
                    cost, g = min((price(a, b, j), i) for i, (a, b) in enumerate(groups) if (a, b) not in {c[1:] for c in chosen})
                    if g not in named or (cost, j) < named[g]:
                        named[g] = (cost, j)
                for g, (_, j) in named.items():
                    chosen.append((j, *groups[g]))
                    live.discard(j)
        for j, a, b in chosen:
            yield int(sites[j][1]), int(ur[a]), int(ur[b - 1]), int(price(a, b, j))


def register(spark: SparkSession) -> None:
    """hilbert_xy, region_area and cloak for SQL."""
    spark.udf.register("hilbert_xy", hilbert_udf)
    spark.udf.register("box_area", box_area_udf)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION region_area(x0 INT, y0 INT, x1 INT, y1 INT) RETURNS BIGINT RETURN CAST(x1 - x0 AS BIGINT) * (y1 - y0)")
    spark.udtf.register("cloak", F.udtf(Cloak))
