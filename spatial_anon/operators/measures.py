"""Cost and privacy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spatial_anon.functions.geometry import window_mbr
from spatial_anon.operators.mono import cheapest_groups
from spatial_anon.operators.staging import staged

#: Area of the whole dataspace on the lattice.
DOMAIN_AREA = 65535 * 65535


def ggc(boxes: DataFrame, domain_area: int = DOMAIN_AREA) -> DataFrame:
    """Sum of the areas of all boxes, raw and as a percentage of the domain; overlaps count repeatedly."""
    raw = F.coalesce(F.sum(F.col("area").cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)"))
    return boxes.agg(raw.alias("ggc_raw")).select(F.col("ggc_raw").cast("bigint").alias("ggc_raw"), (100 * F.col("ggc_raw").cast("double") / domain_area).alias("ggc_pct"))


def cost_1d_partition(grouped: DataFrame) -> DataFrame:
    return grouped.groupBy("group_id").agg((F.max("h") - F.min("h")).alias("e")).agg(F.sum("e").alias("cost_1d"))


def cost_1d_mapping(members: DataFrame, sites: DataFrame) -> DataFrame:
    """Sum of the extents of sets with their sites. members: site_id, h."""
    e = members.groupBy("site_id").agg(F.min("h").alias("lo"), F.max("h").alias("hi")).join(sites.select("site_id", "h"), "site_id")
    return e.agg(F.sum(F.greatest("hi", "h") - F.least("lo", "h")).alias("cost_1d"))


def cells(n: int, m: int, k: int) -> tuple[int, int]:
    """Cells of a column of the ordered clustering, and of all columns."""
    return n + 1 - m * k, (n + 1 - m * k) * m


def lower_bound(users: DataFrame, sites: DataFrame, k: int) -> DataFrame:
    """Sum over sites of the cheapest K-window, order and disjointness ignored.

    A bound for methods whose sets hold K consecutive users; found by branch and bound over the windows.
    """
    windows = staged(window_mbr(users, k).withColumnRenamed("rank", "group_id"), "windows")
    return cheapest_groups(windows, sites, 1).agg(F.sum("area").alias("lower_bound"))


def union_coverage(boxes: DataFrame) -> DataFrame:
    """Area covered at least once, by a sweep over distinct edges.

    Each pair of neighbouring x edges is a strip; in a strip the y intervals of the boxes that span
    it are merged in one pass of a window.
    """
    from pyspark.sql import Window

    xs = boxes.select(F.col("x0").alias("x")).union(boxes.select("x1")).distinct()
    strips = xs.select("x", F.lead("x").over(Window.orderBy("x")).alias("nx")).filter("nx is not null")
    # A box reaches the strips between its edges; range join, few boxes.
    spans = strips.join(F.broadcast(boxes.select("x0", "x1", "y0", "y1")), (F.col("x0") <= F.col("x")) & (F.col("x1") >= F.col("nx")))
    before = Window.partitionBy("x", "nx").orderBy("y0", "y1").rowsBetween(Window.unboundedPreceding, -1)
    seen = spans.withColumn("top", F.max("y1").over(before))
    added = F.greatest(F.col("y1") - F.greatest("y0", F.coalesce("top", "y0")), F.lit(0)).cast("bigint")
    return seen.select(((F.col("nx") - F.col("x")).cast("bigint") * added).alias("a")).agg(F.coalesce(F.sum("a"), F.lit(0)).alias("covered"))


def range_count_error(published: DataFrame, users: DataFrame, bits: int = 13) -> DataFrame:
    """Counts in the boxes of a fixed grid, true and estimated from what is published.

    A cloaked user counts in a grid box by the share of its region that lies inside (a flat region
    counts as one lattice unit wide).
    """
    side = 1 << bits
    truth = users.groupBy(F.shiftright("x", bits).alias("cx"), F.shiftright("y", bits).alias("cy")).agg(F.count(F.lit(1)).alias("true_count"))
    exact = published.filter("NOT cloaked").select(F.shiftright("x", bits).alias("cx"), F.shiftright("y", bits).alias("cy"), F.lit(1.0).alias("w"))
    regions = published.filter("cloaked").groupBy("x0", "y0", "x1", "y1").agg(F.count(F.lit(1)).alias("c"))
    spread = regions.withColumn("cx", F.explode(F.sequence(F.shiftright("x0", bits), F.shiftright("x1", bits)))).withColumn("cy", F.explode(F.sequence(F.shiftright("y0", bits), F.shiftright("y1", bits))))
    over = lambda lo, hi, c: (F.least(F.col(hi) + 1, (F.col(c) + 1) * side) - F.greatest(F.col(lo), F.col(c) * side)).cast("double") / (F.col(hi) - F.col(lo) + 1)
    cloaked = spread.select("cx", "cy", (F.col("c") * over("x0", "x1", "cx") * over("y0", "y1", "cy")).alias("w"))
    estimate = exact.union(cloaked).groupBy("cx", "cy").agg(F.sum("w").alias("estimate"))
    joined = truth.join(estimate, ["cx", "cy"], "full").select("cx", "cy", F.coalesce("true_count", F.lit(0)).alias("true_count"), F.round(F.coalesce("estimate", F.lit(0.0)), 6).alias("estimate"))
    return joined
