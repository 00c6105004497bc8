"""Cloaking and publication."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spatial_anon.operators.ranks import with_rank

# Multiplier, increment, modulus of the publication order.
PUBLISH_STEP = (69069, 1, 4294967296)


def interval_members(mapping: DataFrame) -> DataFrame:
    """site_id, rank of the users in each mapped interval."""
    return mapping.select("site_id", F.explode(F.sequence("lo", "hi")).alias("rank"))


def members(users: DataFrame, mapping: DataFrame) -> DataFrame:
    """site_id, user_id, rank, x, y of mapped users."""
    return interval_members(mapping).join(users, "rank").select("site_id", "user_id", "rank", "x", "y")


def leftover(users: DataFrame, member_ranks: DataFrame) -> DataFrame:
    """Users in no set; they may be published exactly."""
    return users.join(member_ranks.select("rank"), "rank", "left_anti")


def publish(users: DataFrame, sites: DataFrame, member_ranks: DataFrame, boxes: DataFrame, fmt: str = "group_box") -> DataFrame:
    """Published set: pub_id, cloaked, x, y, x0, y0, x1, y1; ids are dropped, rows are numbered by a hash.

    fmt: 'group_box' publishes one box for each site and its set; 'pair_box' one for each user with
    its site, which does not guarantee anonymity; 'exact' hides nothing.
    """
    if fmt == "exact":
        out = users.select("user_id", F.lit(False).alias("cloaked"), "x", "y", *[F.lit(None).cast("int").alias(c) for c in ("x0", "y0", "x1", "y1")])
    elif fmt in ("group_box", "pair_box"):
        chosen = member_ranks.select("site_id", "rank")
        if fmt == "group_box":
            regions = chosen.join(boxes.select("site_id", "x0", "y0", "x1", "y1"), "site_id").select("rank", "x0", "y0", "x1", "y1")
        else:
            at = sites.select("site_id", F.col("x").alias("sx"), F.col("y").alias("sy"))
            pair = chosen.join(at, "site_id").join(users.select("rank", "x", "y"), "rank")
            regions = pair.select("rank", F.least("x", "sx").alias("x0"), F.least("y", "sy").alias("y0"), F.greatest("x", "sx").alias("x1"), F.greatest("y", "sy").alias("y1"))
        hidden = F.col("x0").isNotNull()
        out = users.join(regions, "rank", "left").select("user_id", hidden.alias("cloaked"), F.when(~hidden, F.col("x")).alias("x"), F.when(~hidden, F.col("y")).alias("y"), "x0", "y0", "x1", "y1")
    else:
        raise ValueError("fmt must be 'group_box', 'pair_box' or 'exact'")
    a, b, c = PUBLISH_STEP
    keyed = out.withColumn("_key", (F.col("user_id") % 1000003 * a + b) % c)
    return with_rank(keyed, ["_key", "user_id"]).select(F.col("rank").alias("pub_id"), "cloaked", "x", "y", "x0", "y0", "x1", "y1")


def write_published(published: DataFrame, path: str) -> None:
    """Parquet, partitioned by a coarse cell of the position, so that box queries prune folders."""
    x, y = F.coalesce("x", "x0"), F.coalesce("y", "y0")
    cell = (F.shiftright(x, 13) * 8 + F.shiftright(y, 13)).alias("cell")
    published.select("*", cell).repartition("cell").write.partitionBy("cell").parquet(path)
