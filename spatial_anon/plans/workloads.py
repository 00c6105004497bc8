"""Experiment workloads: parameter grids on the location views, and one point of a grid."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spatial_anon.operators import baselines, bichrom, measures, mono
from spatial_anon.operators.staging import staged
from spatial_anon.sources import locations

Point = tuple[str, int, int, int]


@dataclass
class Workload:
    about: str
    #: (view, n, m, K) of each point.
    full: list[Point]
    methods: tuple[str, ...] = ("mono", "bichrom", "nearest")
    disjoint: bool = True
    extra: tuple[str, ...] = field(default=())


LOCAL = ("cover", "cover_pairs")
WORKLOADS = {
    "w1": Workload("vary sites, K=5, 10 000 users", [("geo_orders", 10_000, m, 5) for m in (100, 200, 300, 400)], extra=LOCAL),
    "w2": Workload("vary K, 200 sites, 10 000 users", [("geo_orders", 10_000, 200, k) for k in (2, 5, 10, 20)], extra=LOCAL),
    "w3": Workload("vary sites, K=20, 569 120 users", [("geo_lineitem", 569_120, m, 20) for m in (1000, 2000, 4000)], disjoint=False),
    "w4": Workload("vary K, 4 000 sites, 569 120 users", [("geo_lineitem", 569_120, 4000, k) for k in (5, 10, 20, 50)], disjoint=False),
    "w5": Workload("vary users, 2 000 sites, K=20", [("geo_lineitem", n, 2000, 20) for n in (100_000, 200_000, 400_000, 569_120)], disjoint=False),
    "w6": Workload("publication formats at 200 sites", [("geo_orders", 10_000, 200, 5)], methods=("nearest", "cover", "cover_pairs")),
    "w7": Workload("the set-cover heuristic with its index", [("geo_orders", 10_000, 100, 5)], methods=("cover", "cover_indexed")),
    "w8": Workload("other distributions", [("price_date_orders", 10_000, 200, 5), ("value_clock_events", 10_000, 200, 5), ("embedding_plane", 1500, 50, 5)]),
}
#: Points of the views at sf0.01.
SF001_POINTS = {"geo_orders": 15_000, "geo_lineitem": 60_000, "price_date_orders": 15_000, "value_clock_events": 10_000, "embedding_plane": 500}


def fitted(point: Point, rows: int, disjoint: bool) -> Point:
    """A point of a grid as it is where the view holds enough rows, else users and sites scaled down alike."""
    view, n, m, k = point
    need = n + m if disjoint else n
    share = min(1.0, rows / need)
    return view, int(n * share), max(1, int(m * share)), k


def _raw(boxes: DataFrame) -> DataFrame:
    return boxes.agg(F.sum("area").alias("ggc_raw"), F.lit(None).cast("int").alias("stages"), F.lit(None).cast("bigint").alias("cells"))


def solve(users: DataFrame, sites: DataFrame, k: int, method: str) -> DataFrame:
    """ggc_raw, stages, cells of a method: 'mono', 'bichrom', 'nearest', 'cover', 'cover_indexed' or 'cover_pairs'."""
    if method == "mono":
        return mono.assign_by_stage(users, sites, k).agg(F.sum("area").alias("ggc_raw"), F.max("stage").alias("stages"), F.lit(None).cast("bigint").alias("cells"))
    if method == "bichrom":
        return bichrom.map_sites(users, sites, k).agg(F.sum("area").alias("ggc_raw"), F.max("stage").alias("stages"), F.max("cells").alias("cells"))
    if method == "nearest":
        return _raw(baselines.member_boxes(baselines.nearest_users(users, sites, k), users, sites))
    members = baselines.pairwise_cover(users, sites, k, index=method == "cover_indexed")
    if method != "cover_pairs":
        return _raw(baselines.member_boxes(members, users, sites))
    pair = members.join(users.select("rank", "x", "y"), "rank").join(sites.select("site_id", F.col("x").alias("sx"), F.col("y").alias("sy")), "site_id")
    return _raw(pair.select((F.abs(F.col("x") - F.col("sx")).cast("bigint") * F.abs(F.col("y") - F.col("sy"))).alias("area")))


def run(spark: SparkSession, sf_dir: str, workload: Workload, methods: tuple[str, ...] | None = None, warm: bool = False) -> list[dict]:
    """All points of a workload: a record with GGC and seconds for each point and method.

    warm: solve each point once more and report the second time as well.
    """
    out = []
    for view in dict.fromkeys(p[0] for p in workload.full):
        points = staged(locations.view(spark, sf_dir, view).select("id", "x", "y"), "points")
        rows = points.count()
        for _, n, m, k in (fitted(p, rows, workload.disjoint) for p in workload.full if p[0] == view):
            s = locations.sample_sets(points, n, m, workload.disjoint)
            users, sites = staged(s.users, "users"), staged(s.sites, "sites")
            for method in methods or (*workload.methods, *workload.extra):
                seconds = []
                for _ in range(1 + warm):
                    start = time.perf_counter()
                    r = solve(users, sites, k, method).head()
                    seconds.append(round(time.perf_counter() - start, 3))
                out.append({"method": method, "view": view, "n": n, "m": m, "k": k, "ggc_raw": r.ggc_raw, "ggc_pct": 100 * r.ggc_raw / measures.DOMAIN_AREA, "seconds": seconds, "stages": r.stages, "cells": r.cells})
    return out
