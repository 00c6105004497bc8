"""Location views of the given tables, and samples of users and sites.

Positions are integer formulas, the same in every engine, on the lattice [0, 65535].
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spatial_anon.functions.curve import ORDER, hilbert
from spatial_anon.operators.ranks import with_rank
from spatial_anon.operators.staging import staged

SIDE = 1 << ORDER
# Multipliers of the position and sample keys.
POSITION_STEP = (1103515245, 12345, 2147483648)
SAMPLE_STEP = (22695477, 1, 4294967296)
MODULUS = 1000003
#: Cells of the sample key.
KEY_CELLS = 1 << 16


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _clustered(i: Column, k: Column, modulus: int) -> tuple[Column, Column]:
    """Positions around 25 centres, wider for some of them."""
    steps, a = [], i % modulus
    for _ in range(4):
        a = (a * POSITION_STEP[0] + POSITION_STEP[1]) % POSITION_STEP[2]
        steps.append(F.floor(a / 65536).cast("bigint") % 4096)
    scale = 1 + k % 4
    centre = [4000 + (k * 7919) % 25 * 2300, 4000 + (k * 104729 + 11) % 25 * 2300]
    shift = [F.floor((steps[j] + steps[j + 1]) * scale / 4).cast("bigint") - 1024 * scale for j in (0, 2)]
    return tuple(_clamp(c + s) for c, s in zip(centre, shift, strict=True))


def _clamp(v: Column) -> Column:
    return F.greatest(F.lit(0), F.least(F.lit(SIDE - 1), v)).cast("int")


def _half_up(v: Column) -> Column:
    return F.floor(v + 0.5).cast("bigint")


def _div(a: Column, b: int) -> Column:
    return F.floor(a / b).cast("bigint")


def event_points(events: DataFrame) -> DataFrame:
    """id, k, x, y of events: the value across, the time of day up."""
    x = _div(_half_up(F.col("value") * 100) * (SIDE - 1), 60_000)
    clock = (F.hour("ts") * 3600 + F.minute("ts") * 60 + F.floor(F.second("ts"))).cast("bigint")
    y = _div(clock * (SIDE - 1), 86_399)
    return events.select(F.col("event_id").cast("bigint").alias("id"), F.lit(0).cast("bigint").alias("k"), _clamp(x).alias("x"), _clamp(y).alias("y"))


def moved(points: DataFrame, reach: int = 1000) -> DataFrame:
    """The same points some time later: each has gone up to `reach` along both axes, by a rule of its id."""
    # Multipliers of the two shifts.
    step = lambda c, by: F.greatest(F.lit(0), F.least(F.lit(SIDE - 1), F.col(c) + (F.col("id") % MODULUS * by) % (2 * reach + 1) - reach)).cast("int").alias(c)
    return points.select("id", "k", step("x", 7919), step("y", 104729))


def view(spark: SparkSession, sf_dir: str, name: str, modulus: int = MODULUS) -> DataFrame:
    """id, k (a small label), x, y of a location view."""
    t = lambda n: table(spark, sf_dir, n)
    if name == "geo_orders":
        c = t("customer").select("c_custkey", F.col("c_nationkey").cast("bigint").alias("k"))
        df = t("orders").join(c, F.col("o_custkey") == F.col("c_custkey")).select(F.col("o_orderkey").cast("bigint").alias("id"), "k")
    elif name == "geo_supplier":
        df = t("supplier").select(F.col("s_suppkey").cast("bigint").alias("id"), F.col("s_nationkey").cast("bigint").alias("k"))
    elif name == "geo_lineitem":
        c = t("customer").select("c_custkey", F.col("c_nationkey").cast("bigint").alias("k"))
        o = t("orders").join(c, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "k")
        order = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice"]
        rows = t("lineitem").select(*order)
        # The surrogate is a global rank.
        rows = with_rank(rows, order)
        df = rows.join(o, F.col("l_orderkey") == F.col("o_orderkey")).select((F.col("rank") - 1).alias("id"), "k")
    elif name == "price_date_orders":
        x = _div(_half_up(F.col("o_totalprice") * 100) * (SIDE - 1), 50_000_000)
        y = _div(F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("bigint") * (SIDE - 1), 2500)
        return t("orders").select(F.col("o_orderkey").cast("bigint").alias("id"), F.lit(0).cast("bigint").alias("k"), _clamp(x).alias("x"), _clamp(y).alias("y"))
    elif name == "value_clock_events":
        return event_points(t("events"))
    elif name == "embedding_plane":
        at = lambda j: _clamp(F.floor((F.element_at("embedding", j).cast("double") + 0.5) * SIDE))
        return t("embeddings").select(F.col("vec_id").cast("bigint").alias("id"), F.col("label").cast("bigint").alias("k"), at(1).alias("x"), at(2).alias("y"))
    else:
        raise ValueError(f"no such view: {name}")
    x, y = _clustered(F.col("id"), F.col("k"), modulus)
    return df.select("id", "k", x.alias("x"), y.alias("y"))


def sample_key(i: Column, modulus: int = MODULUS) -> Column:
    return (i % modulus * SAMPLE_STEP[0] + SAMPLE_STEP[1]) % SAMPLE_STEP[2]


@dataclass
class Sample:
    users: DataFrame
    sites: DataFrame


def placed(df: DataFrame, id_name: str, on_null: str = "error") -> DataFrame:
    """Points with curve value and dense 1-based rank on the curve, ties by id.

    Null coordinates raise, or are dropped if on_null is 'drop'; so do those off the lattice.
    """
    fine = F.col("x").isNotNull() & F.col("y").isNotNull() & F.col("x").between(0, SIDE - 1) & F.col("y").between(0, SIDE - 1)
    if on_null == "drop":
        df = df.filter(fine)
    elif on_null == "error":
        df = df.withColumn("x", F.when(fine, F.col("x")).otherwise(F.raise_error(F.lit("null coordinate or point off the lattice"))))
    else:
        raise ValueError("on_null must be 'error' or 'drop'")
    return with_rank(df.withColumn("h", hilbert(F.col("x"), F.col("y"))).withColumnRenamed("id", id_name), ["h", id_name])


def sample_sets(points: DataFrame, n: int, m: int, disjoint: bool = True) -> Sample:
    """The first n points by sample key as users; the next m, or the first m of the users, as sites.

    A count of points by cell of the key (at most KEY_CELLS numbers) tells the cells in which the
    users and the sites end; only these are sorted, all others go in whole.
    """
    width = SAMPLE_STEP[2] // KEY_CELLS
    keyed = points.select("id", "x", "y", sample_key(F.col("id")).alias("key")).withColumn("cell", F.floor(F.col("key") / width).cast("int"))
    counts = {r["cell"]: r["count"] for r in keyed.groupBy("cell").count().collect()}
    ends = (n, n + m) if disjoint else (n, m)
    cells, before = sorted(counts), {}
    done = 0
    for c in cells:
        before[c] = done
        done += counts[c]
    # The cell in which the draw of each end falls.
    last = [next((c for c in cells if before[c] + counts[c] >= end), KEY_CELLS) for end in ends]
    near = staged(keyed.filter(F.col("cell") <= max(last)), "sample")
    edge_cells = sorted({c for c in last if c in before})
    place = F.row_number().over(Window.partitionBy("cell").orderBy("key", "id"))
    at = F.lit(0).cast("bigint")
    for c in edge_cells:
        at = F.when(F.col("cell") == c, F.lit(before[c]).cast("bigint")).otherwise(at)
    edge = near.filter(F.col("cell").isin(edge_cells)).withColumn("draw", at + place)

    def part(low: int, high: int) -> DataFrame:
        """Points whose draw, from 1, lies in low + 1 .. high."""
        inside = [c for c in cells if before[c] >= low and before[c] + counts[c] <= high and c not in edge_cells]
        between = F.col("cell").between(min(inside), max(inside)) if inside else F.lit(False)
        whole = near.filter(between & ~F.col("cell").isin(edge_cells))
        return whole.select("id", "x", "y").union(edge.filter((F.col("draw") > low) & (F.col("draw") <= high)).select("id", "x", "y"))

    users, sites = part(0, n), part(n, n + m) if disjoint else part(0, m)
    return Sample(placed(users, "user_id"), placed(sites, "site_id"))


def split_sets(points: DataFrame, one_in: int = 256) -> Sample:
    """All points: those with the lowest sample keys, one in `one_in`, as sites, the others as users."""
    at = points.select("id", "x", "y")
    is_site = sample_key(F.col("id")) < SAMPLE_STEP[2] // one_in
    return Sample(placed(at.filter(~is_site), "user_id"), placed(at.filter(is_site), "site_id"))


def sample_by_threshold(points: DataFrame, share: float) -> DataFrame:
    """About `share` of the points, by a filter on the sample key: no sort, no shuffle."""
    return points.filter(sample_key(F.col("id")) < int(share * SAMPLE_STEP[2]))


def site_schedule(orders: DataFrame) -> DataFrame:
    """External, anonymous schedule of sites: (site_id, slot, service)."""
    return orders.select(F.col("o_orderkey").cast("bigint").alias("site_id"), F.col("o_orderdate").alias("slot"), F.col("o_orderpriority").alias("service"))
