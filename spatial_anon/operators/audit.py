"""Feasibility, structural properties, anonymity checks and attacks."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def feasible(n: int, m: int, k: int, method: str, groups: int | None = None) -> bool:
    """Can the method serve all sites? 'mono' needs as many groups as sites, the others K users for each site."""
    if method == "mono":
        return (groups if groups is not None else n // (2 * k - 1)) >= m
    return n >= k * m


def trim_to_k(members: DataFrame, k: int) -> DataFrame:
    """The first K users of each set by rank: exactly K suffice."""
    place = F.row_number().over(Window.partitionBy("site_id").orderBy("rank"))
    return members.withColumn("place", place).filter(F.col("place") <= k).drop("place")


def consecutive(members: DataFrame) -> DataFrame:
    """Sets whose users are not consecutive on the curve."""
    return members.groupBy("site_id").agg(F.min("rank").alias("lo"), F.max("rank").alias("hi"), F.count(F.lit(1)).alias("size")).filter(F.col("hi") - F.col("lo") + 1 != F.col("size"))


#: Low bits of a rank that a cell spans.
CELL_BITS = 16
#: Low bits of the numbers of published items that an attack's task takes, and items of a cell.
SHARD_BITS = 18
CELL = 64


def disjoint(intervals: DataFrame) -> DataFrame:
    """Sets whose rank interval starts before an earlier one has ended.

    Intervals are met by cell of their start; the highest end of all cells before is added to what
    the cell itself holds. The window over cells has a row for each 2 ** CELL_BITS ranks at most.
    """
    cell = F.shiftright("lo", CELL_BITS)
    own = intervals.select("site_id", "lo", "hi", cell.alias("_cell"))
    tops = own.groupBy("_cell").agg(F.max("hi").alias("top"))
    tops = tops.select("_cell", F.max("top").over(Window.orderBy("_cell").rowsBetween(Window.unboundedPreceding, -1)).alias("_top"))
    inside = F.max("hi").over(Window.partitionBy("_cell").orderBy("lo", "site_id").rowsBetween(Window.unboundedPreceding, -1))
    # greatest() passes nulls over: the very first interval has none before.
    before = own.withColumn("_in", inside).join(tops, "_cell").withColumn("before", F.greatest("_in", "_top"))
    return before.filter(F.col("lo") <= F.col("before")).select("site_id", "lo", "hi", "before")


def k_anonymous(members: DataFrame, users: DataFrame, sites: DataFrame, boxes: DataFrame, k: int) -> DataFrame:
    """Violations (kind, count): small sets, shared users, sites without a set, boxes that miss site or member."""
    small = members.groupBy("site_id").agg(F.countDistinct("rank").alias("c")).filter(F.col("c") < k)
    shared = members.groupBy("rank").agg(F.countDistinct("site_id").alias("c")).filter(F.col("c") > 1)
    missing = sites.join(members.select("site_id").distinct(), "site_id", "left_anti")
    b = boxes.select("site_id", "x0", "y0", "x1", "y1")
    outside = ~(F.col("x").between(F.col("x0"), F.col("x1")) & F.col("y").between(F.col("y0"), F.col("y1")))
    off_site = sites.join(b, "site_id").filter(outside)
    off_user = members.select("site_id", "rank").join(users.select("rank", "x", "y"), "rank").join(b, "site_id").filter(outside)
    counted = [df.agg(F.count(F.lit(1)).alias("violations")).select(F.lit(kind).alias("kind"), "violations") for kind, df in (("small_set", small), ("shared_user", shared), ("site_without_set", missing), ("site_outside_box", off_site), ("user_outside_box", off_user))]
    out = counted[0]
    for c in counted[1:]:
        out = out.union(c)
    return out


def linkage_attack(published: DataFrame, schedule: DataFrame) -> DataFrame:
    """site_id, candidates, probability: an attacker joins scheduled sites with what is published.

    published: pub_id, x, y or a box x0..y1. The nearest items (distance 0 inside a box) are the
    candidates; distances are squared lattice distances. schedule: site_id, x, y at the time of the
    publication. Every shard of items meets all scheduled sites in one task, which returns each
    site's least distance and how many items have it; sensitive sites are few.
    """
    shard = F.shiftright("pub_id", SHARD_BITS).alias("shard")
    boxed = published.select(shard, *[F.coalesce(c, d).alias(c) for c, d in (("x0", "x"), ("y0", "y"), ("x1", "x"), ("y1", "y"))])
    # One row for each 2 ** SHARD_BITS items.
    s = schedule.select("site_id", F.col("x").alias("sx"), F.col("y").alias("sy")).crossJoin(F.broadcast(published.select(shard).distinct()))
    near = boxed.groupBy("shard").cogroup(s.groupBy("shard")).applyInPandas(_nearest_items, "site_id bigint, d2 bigint, candidates bigint")
    per = near.groupBy("site_id", "d2").agg(F.sum("candidates").alias("candidates"))
    least = per.groupBy("site_id").agg(F.min(F.struct("d2", "candidates")).alias("b"))
    return least.select("site_id", F.col("b.candidates").alias("candidates"), (1 / F.col("b.candidates")).alias("probability"))


def _nearest_items(items: pd.DataFrame, sites: pd.DataFrame) -> pd.DataFrame:
    """Least distance of each site to the items, and how many have it.

    Items are packed into cells by strips of y and then by x; only cells that may hold an item as
    near as the best one known are opened.
    """
    if not len(items) or not len(sites):
        return pd.DataFrame({c: np.empty(0, np.int64) for c in ("site_id", "d2", "candidates")})
    x0, y0, x1, y1 = (items[c].to_numpy(np.int64) for c in ("x0", "y0", "x1", "y1"))
    n, cells = len(x0), -(-len(x0) // CELL)
    order = np.argsort(y0, kind="stable")
    strip = np.arange(n) // (CELL * math.isqrt(cells))
    order = order[np.lexsort((x0[order], strip))]
    # The last cell is filled up with copies of the last item, which are not counted.
    at = order[np.minimum(np.arange(cells * CELL), n - 1)].reshape(cells, CELL)
    x0, y0, x1, y1 = x0[at], y0[at], x1[at], y1[at]
    fill = cells * CELL - n
    cx0, cy0, cx1, cy1 = x0.min(1), y0.min(1), x1.max(1), y1.max(1)

    def away(lo_x, lo_y, hi_x, hi_y, x: int, y: int) -> np.ndarray:
        gx, gy = np.maximum(np.maximum(lo_x - x, x - hi_x), 0), np.maximum(np.maximum(lo_y - y, y - hi_y), 0)
        return gx * gx + gy * gy

    least, count = np.empty(len(sites), np.int64), np.empty(len(sites), np.int64)
    for i, (x, y) in enumerate(zip(sites.sx.to_numpy(np.int64), sites.sy.to_numpy(np.int64), strict=True)):
        bound = away(cx0, cy0, cx1, cy1, x, y)
        first = bound.argmin()
        upper = away(x0[first], y0[first], x1[first], y1[first], x, y).min()
        opened = np.flatnonzero(bound <= upper)
        d2 = away(x0[opened], y0[opened], x1[opened], y1[opened], x, y)
        least[i] = d2.min()
        count[i] = np.count_nonzero(d2 == least[i])
        if fill and opened[-1] == cells - 1 and d2[-1, -1] == least[i]:
            count[i] -= fill
    return pd.DataFrame({"site_id": sites.site_id.to_numpy(), "d2": least, "candidates": count})


def schedule_attack(published: DataFrame, sites: DataFrame, schedule: DataFrame, slot=None) -> DataFrame:
    """linkage_attack with an anonymous schedule: slot, service, site_id, candidates, probability.

    schedule: site_id, slot, service. Only sites that receive someone in a slot betray who is there
    then; slot restricts the attack to the time of the publication.
    """
    times = schedule if slot is None else schedule.filter(F.col("slot") == F.lit(slot))
    wanted = sites.join(times.select("site_id").distinct(), "site_id", "left_semi")
    return linkage_attack(published, wanted).join(times, "site_id").select("slot", "service", "site_id", "candidates", "probability")


def exposed_inside(published: DataFrame, bits: int = 12) -> DataFrame:
    """Users that were published exactly although they stand inside a published box: pub_id, boxes.

    Range join by cells: boxes are spread over the cells that they touch.
    """
    exact = published.filter("NOT cloaked").select("pub_id", "x", "y", F.shiftright("x", bits).alias("cx"), F.shiftright("y", bits).alias("cy"))
    boxes = published.filter("cloaked").select("x0", "y0", "x1", "y1").distinct()
    spread = boxes.withColumn("cx", F.explode(F.sequence(F.shiftright("x0", bits), F.shiftright("x1", bits)))).withColumn("cy", F.explode(F.sequence(F.shiftright("y0", bits), F.shiftright("y1", bits))))
    inside = F.col("x").between(F.col("x0"), F.col("x1")) & F.col("y").between(F.col("y0"), F.col("y1"))
    return exact.join(spread, ["cx", "cy"]).filter(inside).groupBy("pub_id").agg(F.count(F.lit(1)).alias("boxes"))


def trace_intersection(members: DataFrame, k: int) -> DataFrame:
    """What is left of a site's candidates over time: site_id, slots, candidates, at_risk.

    members: site_id, slot, user_id. A user stays a candidate of a site if it is in the site's set in
    every slot in which the site has one.
    """
    slots = members.groupBy("site_id").agg(F.countDistinct("slot").alias("slots"))
    each = members.groupBy("site_id", "user_id").agg(F.countDistinct("slot").alias("seen"))
    left = each.join(slots, "site_id").groupBy("site_id", "slots").agg(F.count_if(F.col("seen") == F.col("slots")).alias("candidates"))
    return left.select("site_id", "slots", "candidates", (F.col("candidates") < k).alias("at_risk"))
