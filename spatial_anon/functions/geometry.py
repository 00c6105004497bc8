"""Boxes, extents and areas on the integer lattice."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def mbr_aggregates() -> list[Column]:
    return [F.min("x").alias("x0"), F.min("y").alias("y0"), F.max("x").alias("x1"), F.max("y").alias("y1")]


def mbr(df: DataFrame, by: list[str]) -> DataFrame:
    """Enclosing box of the points of each group."""
    return df.groupBy(*by).agg(*mbr_aggregates(), F.count(F.lit(1)).alias("size"))


def area(x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
    return (x1 - x0).cast("bigint") * (y1 - y0).cast("bigint")


def area_with(x: Column, y: Column, box: str = "") -> Column:
    """Area of the box in columns x0, y0, x1, y1 (of alias `box`) after it is stretched to a point."""
    c = lambda name: F.col(f"{box}.{name}" if box else name)
    return area(F.least(c("x0"), x), F.least(c("y0"), y), F.greatest(c("x1"), x), F.greatest(c("y1"), y))


def stretched(x: Column, y: Column, box: str = "") -> list[Column]:
    c = lambda name: F.col(f"{box}.{name}" if box else name)
    return [F.least(c("x0"), x).alias("x0"), F.least(c("y0"), y).alias("y0"), F.greatest(c("x1"), x).alias("x1"), F.greatest(c("y1"), y).alias("y1")]


def curve_dist(h1: Column, h2: Column) -> Column:
    return F.abs(h1 - h2)


def extent_1d(members: DataFrame, by: list[str]) -> DataFrame:
    """Boundaries on the curve and extent of each group of members with column h."""
    return members.groupBy(*by).agg(F.min("h").alias("lo_h"), F.max("h").alias("hi_h")).withColumn("extent", curve_dist(F.col("hi_h"), F.col("lo_h")))


#: Ranks of a block of sliding windows.
WINDOW_BLOCK = 1 << 16


def window_mbr(users: DataFrame, k: int) -> DataFrame:
    """Box of every K consecutive users (rank is the first one's); windows cut off by the end are dropped.

    Windows slide in blocks of ranks; the first K - 1 users of a block also go to the block before.
    """
    block = F.floor((F.col("rank") - 1) / WINDOW_BLOCK)
    reach = F.sequence(F.floor((F.greatest(F.col("rank") - k, F.lit(0))) / WINDOW_BLOCK), block)
    spread = users.select("rank", "x", "y", "h", block.alias("_own"), F.explode(reach).alias("_block"))
    ahead = Window.partitionBy("_block").orderBy("rank").rowsBetween(0, k - 1)
    boxes = [f(c).over(ahead).alias(n) for f, c, n in ((F.min, "x", "x0"), (F.min, "y", "y0"), (F.max, "x", "x1"), (F.max, "y", "y1"), (F.min, "h", "lo_h"), (F.max, "h", "hi_h"))]
    return spread.select("rank", "_own", "_block", *boxes, F.count(F.lit(1)).over(ahead).alias("c")).filter((F.col("c") == k) & (F.col("_own") == F.col("_block"))).drop("c", "_own", "_block")


def running_min(df: DataFrame, order: str, value: str, out: str, block: int = WINDOW_BLOCK) -> DataFrame:
    """df with out: the least value at this or a lower order. order: whole numbers from 0, dealt to blocks."""
    df = df.withColumn("_block", F.floor(F.col(order) / block))
    tops = df.groupBy("_block").agg(F.min(value).alias("_least"))
    tops = tops.select("_block", F.min("_least").over(Window.orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)).alias("_before"))
    inside = F.min(value).over(Window.partitionBy("_block").orderBy(order).rowsBetween(Window.unboundedPreceding, 0))
    return df.withColumn("_in", inside).join(tops, "_block").withColumn(out, F.least("_in", "_before")).drop("_block", "_in", "_before")


def region_wkt(x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
    """A box as polygon text."""
    return F.format_string("POLYGON((%d %d,%d %d,%d %d,%d %d,%d %d))", x0, y0, x1, y0, x1, y1, x0, y1, x0, y0)
