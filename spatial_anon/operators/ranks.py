"""Dense ranks without a global window."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spatial_anon.operators.staging import staged

#: Bits of monotonically_increasing_id that count rows within a partition.
ROW_BITS = 33


def with_rank(df: DataFrame, key: list[str]) -> DataFrame:
    """df with rank: 1-based, dense, in the order of `key`, which should tell rows apart.

    Rows are dealt to sorted ranges of the whole key, so that crowded places split like others. A
    row's place in its range is added to the rows of the ranges before; there are as many of these
    numbers as partitions. The ranges are written, which fixes them.
    """
    ranges = df.repartitionByRange(*key).sortWithinPartitions(*key).withColumn("_at", F.monotonically_increasing_id())
    ranges = staged(ranges, "ranges")
    part = F.shiftright("_at", ROW_BITS)
    counts = ranges.groupBy(part.alias("_part")).agg(F.count(F.lit(1)).alias("c"))
    before = F.sum("c").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1))
    offsets = counts.select("_part", F.coalesce(before, F.lit(0)).alias("_before"))
    place = F.col("_at").bitwiseAND(F.lit((1 << ROW_BITS) - 1))
    return ranges.withColumn("_part", part).join(F.broadcast(offsets), "_part").withColumn("rank", F.col("_before") + place + 1).drop("_part", "_at", "_before")
