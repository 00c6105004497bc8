"""Queries of the operators, sources and functions around the methods, with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spatial_anon.functions import geometry, udfs
from spatial_anon.operators.staging import staged
from spatial_anon.plans import sql
from spatial_anon.plans.methods import ORDERED, PART, SQL, K, bichrom_map, draw, grouped, published, q, register
from spatial_anon.sources import locations, points
from spatial_anon.sources.locations import table
from spatial_anon.streaming import windows

V1 = sql.VIEWS["geo_orders"]
#: Points of the lattice source that orders are placed at.
POINTS = 100_003
V4 = sql.VIEWS["value_clock_events"]


def v1(s, d) -> DataFrame:
    return locations.view(s, d, "geo_orders")


# Sources and sinks.
register("q_scan_prune", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 400000")(lambda s, d: table(s, d, "orders").filter("o_totalprice > 400000").select("o_orderkey", "o_totalprice"))


def _through(kind: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        path = f"{_scratch(s)}/{kind}"
        df = v1(s, d).select("id", "x", "y")
        getattr(df.write, kind)(path)
        return getattr(s.read.schema("id bigint, x int, y int"), kind)(path)

    return run


def _scratch(s: SparkSession) -> str:
    import uuid

    base = staged(s.range(1), "scratch").inputFiles()[0].rsplit("/", 2)[0]
    return f"{base}/scratch-{uuid.uuid4().hex}"


register("q_csv_roundtrip", sql.query(V1, select="SELECT id, x, y FROM points"))(_through("csv"))
register("q_json_roundtrip", sql.query(V1, select="SELECT id, x, y FROM points"))(_through("json"))
register("q_orc_roundtrip", sql.query(V1, select="SELECT id, x, y FROM points"))(_through("orc"))
register(
    "q_point_source",
    f"SELECT id, x, y, 'POINT(' || x || ' ' || y || ')' AS wkt FROM (SELECT id, (s >> 15)::INTEGER AS x, (((s * 1103515245 + 12345) % 2147483648) >> 15)::INTEGER AS y FROM (SELECT o_orderkey::BIGINT AS id, (o_orderkey % {POINTS} * 1103515245 + 12345) % 2147483648 AS s FROM orders))",
)(lambda s, d: points.at_points(s, table(s, d, "orders").select(F.col("o_orderkey").cast("bigint").alias("id")), POINTS))


@register("q_sink_partitioned", q(ORDERED, sql.MAPPING_MEMBERS, sql.published("group_box"), select="SELECT (coalesce(x, x0) >> 13) * 8 + (coalesce(y, y0) >> 13) AS cell, count(*) AS n FROM published GROUP BY ALL"))
def _(s, d):
    from spatial_anon.operators.publish import write_published

    path = f"{_scratch(s)}/published"
    write_published(published(s, d, "group_box")[2], path)
    return s.read.parquet(path).groupBy("cell").agg(F.count(F.lit(1)).alias("n"))


_WKT = "format('POLYGON(({} {},{} {},{} {},{} {},{} {}))', x0, y0, x1, y0, x1, y1, x0, y1, x0, y0)"
register("q_region_wkt", q(ORDERED, select=f"SELECT site_id, {_WKT} AS wkt FROM mapping"))(lambda s, d: bichrom_map(s, d)[2].select("site_id", geometry.region_wkt(*map(F.col, ("x0", "y0", "x1", "y1"))).alias("wkt")))

# Projection and filter.
register("q_quantise", sql.query(sql.VIEWS["price_date_orders"], select="SELECT id, x, y FROM points"))(lambda s, d: locations.view(s, d, "price_date_orders").select("id", "x", "y"))
register("q_box_filter", sql.query(V4, select="SELECT id, x, y FROM points WHERE x BETWEEN 1000 AND 9000 AND y BETWEEN 20000 AND 40000"))(lambda s, d: locations.view(s, d, "value_clock_events").filter("x BETWEEN 1000 AND 9000 AND y BETWEEN 20000 AND 40000").select("id", "x", "y"))
register("q_time_slice", "SELECT event_id, user_id FROM events WHERE hour(ts) = 14 AND event_type IS NOT NULL")(lambda s, d: table(s, d, "events").filter((F.hour("ts") == 14) & F.col("event_type").isNotNull()).select("event_id", "user_id"))


@register("q_curve_ranges", q(select="SELECT user_id FROM users WHERE x BETWEEN 8000 AND 40000 AND y BETWEEN 10000 AND 30000"))
def _(s, d):
    from spatial_anon.functions.curve import ranges_for_box

    inside = F.lit(False)
    for low, high in ranges_for_box(8000, 10000, 40000, 30000):
        inside = inside | F.col("h").between(low, high)
    return draw(s, d)[0].filter(inside).filter("x BETWEEN 8000 AND 40000 AND y BETWEEN 10000 AND 30000").select("user_id")


# Joins.
register("q_join_broadcast", sql.query(V1, select="SELECT n_name, count(*) AS n FROM points JOIN nation ON k = n_nationkey GROUP BY n_name"))(lambda s, d: v1(s, d).join(F.broadcast(table(s, d, "nation")), F.col("k") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n")))
register("q_join_merge", "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL")(lambda s, d: table(s, d, "lineitem").join(table(s, d, "orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n")))
register("q_join_shuffle_hash", "SELECT c_nationkey, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL")(lambda s, d: table(s, d, "orders").join(table(s, d, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("n")))


@register("q_join_asof_curve", q(select="SELECT site_id, (SELECT max(u.rank) FROM users u WHERE u.h <= s.h) AS before FROM sites s"))
def _(s, d):
    u, t = draw(s, d)
    both = u.select("h", F.lit(0).alias("kind"), F.col("rank"), F.lit(None).cast("bigint").alias("site_id")).union(t.select("h", F.lit(1), F.lit(None).cast("bigint"), "site_id"))
    before = F.last("rank", ignorenulls=True).over(Window.orderBy("h", "kind", "rank").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn("before", before).filter("kind = 1").select("site_id", "before")


@register("q_join_interval", "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON l_shipdate >= o_orderdate AND l_shipdate < o_orderdate + INTERVAL 2 DAY GROUP BY o_orderkey")
def _(s, d):
    # Interval join by days: each order meets what was shipped on its days, counted by time before.
    o = table(s, d, "orders").select("o_orderkey", "o_orderdate", F.explode(F.sequence(F.lit(0), F.lit(2))).alias("i")).withColumn("day", F.date_add(F.to_date("o_orderdate"), F.col("i")))
    e = table(s, d, "lineitem").groupBy("l_shipdate").agg(F.count(F.lit(1)).alias("c")).withColumn("day", F.to_date("l_shipdate"))
    return o.join(e, "day").filter("l_shipdate >= o_orderdate AND l_shipdate < o_orderdate + INTERVAL 2 DAY").groupBy("o_orderkey").agg(F.sum("c").alias("n"))


register("q_join_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")(lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "leftsemi").select("c_custkey"))
register("q_join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM events WHERE user_id = c_custkey)")(lambda s, d: table(s, d, "customer").join(table(s, d, "events"), F.col("c_custkey") == F.col("user_id"), "leftanti").select("c_custkey"))
register("q_join_full", "SELECT s_suppkey, c_custkey FROM supplier FULL JOIN customer ON s_suppkey = c_custkey")(lambda s, d: table(s, d, "supplier").join(table(s, d, "customer"), F.col("s_suppkey") == F.col("c_custkey"), "full").select("s_suppkey", "c_custkey"))

# Aggregation.
register("q_agg_min_by", "SELECT o_custkey, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest FROM orders GROUP BY ALL")(
    lambda s, d: table(s, d, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("cheapest"), F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest"))
)
register("q_agg_distinct", sql.query(V1, select="SELECT count(DISTINCT (x >> 10, y >> 10)) AS cells FROM points"))(lambda s, d: v1(s, d).agg(F.countDistinct(F.shiftright("x", 10), F.shiftright("y", 10)).alias("cells")))
register("q_agg_approx")(lambda s, d: v1(s, d).agg(F.approx_count_distinct(F.shiftright("x", 10) * 64 + F.shiftright("y", 10), 0.02).alias("cells")))
_REGION = "SELECT r_name, n_name, count(*) AS n FROM points JOIN nation ON k = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY "


def by_region(s, d) -> DataFrame:
    return v1(s, d).join(F.broadcast(table(s, d, "nation")), F.col("k") == F.col("n_nationkey")).join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))


register("q_agg_cube", sql.query(V1, select=_REGION + "CUBE (r_name, n_name)"))(lambda s, d: by_region(s, d).cube("r_name", "n_name").agg(F.count(F.lit(1)).alias("n")))
register("q_agg_rollup", sql.query(V1, select=_REGION + "ROLLUP (r_name, n_name)"))(lambda s, d: by_region(s, d).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n")))
register("q_agg_grouping_sets", sql.query(V1, select=_REGION + "GROUPING SETS ((r_name), (n_name), ())"))(lambda s, d: by_region(s, d).groupingSets([[F.col("r_name")], [F.col("n_name")], []], "r_name", "n_name").agg(F.count(F.lit(1)).alias("n")))
register("q_area_percentile", q(PART, select="SELECT quantile_cont((x1 - x0)::BIGINT * (y1 - y0), 0.5)::DOUBLE AS median FROM groups"))(lambda s, d: geometry.mbr(grouped(s, d), ["group_id"]).agg(F.percentile(geometry.area(*map(F.col, ("x0", "y0", "x1", "y1"))), 0.5).alias("median")))
register("q_members_array", q(PART, select="SELECT group_id, list(user_id ORDER BY user_id)::VARCHAR AS members FROM grouped GROUP BY group_id"))(
    lambda s, d: grouped(s, d).groupBy("group_id").agg(F.sort_array(F.collect_list("user_id")).alias("m")).select("group_id", F.concat(F.lit("["), F.array_join(F.transform("m", lambda x: x.cast("string")), ", "), F.lit("]")).alias("members"))
)

# Windows.


def by_customer():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


_W = "OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey"
register("q_win_rank", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")(
    lambda s, d: table(s, d, "orders").select("o_orderkey", F.row_number().over(by_customer()).cast("bigint").alias("rn"), *[f().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).cast("bigint").alias(n) for f, n in ((F.rank, "rk"), (F.dense_rank, "dr"))])
)
register("q_win_lag", f"SELECT o_orderkey, lag(o_orderkey) {_W}) AS prev, lead(o_orderkey) {_W}) AS nxt FROM orders")(lambda s, d: table(s, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(by_customer()).alias("prev"), F.lead("o_orderkey").over(by_customer()).alias("nxt")))
register("q_win_running_min", f"SELECT o_orderkey, min(o_totalprice) {_W} ROWS UNBOUNDED PRECEDING) AS low FROM orders")(lambda s, d: table(s, d, "orders").select("o_orderkey", F.min("o_totalprice").over(by_customer().rowsBetween(Window.unboundedPreceding, 0)).alias("low")))
register("q_win_forward", f"SELECT o_orderkey, max(o_totalprice) {_W} ROWS BETWEEN CURRENT ROW AND {K - 1} FOLLOWING) AS high FROM orders")(lambda s, d: table(s, d, "orders").select("o_orderkey", F.max("o_totalprice").over(by_customer().rowsBetween(0, K - 1)).alias("high")))
register("q_win_range", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS near FROM orders")(lambda s, d: table(s, d, "orders").select("o_orderkey", F.count(F.lit(1)).over(Window.partitionBy("o_custkey").orderBy("o_orderkey").rangeBetween(-1000, 0)).alias("near")))
register("q_win_ntile", f"SELECT o_orderkey, ntile(4) {_W}) AS quarter FROM orders")(lambda s, d: table(s, d, "orders").select("o_orderkey", F.ntile(4).over(by_customer()).cast("bigint").alias("quarter")))

# Sort, top-k, sets.
register("q_topk_regions", q(ORDERED, select="SELECT site_id, area FROM mapping ORDER BY area DESC, site_id LIMIT 5"))(lambda s, d: bichrom_map(s, d)[2].select("site_id", "area").orderBy(F.desc("area"), "site_id").limit(5))
register("q_topk_per_nation", "SELECT c_nationkey, c_custkey FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3")(
    lambda s, d: table(s, d, "customer").withColumn("r", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))).filter("r <= 3").select("c_nationkey", "c_custkey")
)
_UK = "(SELECT user_id AS id, x, y FROM users)"
_SK = "(SELECT site_id AS id, x, y FROM sites)"


def id_sets(s, d):
    u, t = draw(s, d)
    return u.select(F.col("user_id").alias("id"), "x", "y"), t.select("y", "x", F.col("site_id").alias("id"))


register("q_set_union", q(select=f"SELECT * FROM {_UK} UNION ALL SELECT * FROM {_SK}"))(lambda s, d: (lambda a, b: a.unionByName(b))(*id_sets(s, d)))
_BOTH = (PART, sql.MONO.replace("mapping AS", "mmap AS"), ORDERED.replace("mapping AS", "bmap AS"))
_MU = "(SELECT u.rank FROM mmap JOIN users u ON u.rank BETWEEN lo AND hi)"
_BU = "(SELECT u.rank FROM bmap JOIN users u ON u.rank BETWEEN lo AND hi)"


def used(s, d):
    from spatial_anon.operators import bichrom, mono

    ranks = lambda mp: mp.select(F.explode(F.sequence("lo", "hi")).alias("rank"))
    u, t = draw(s, d)
    return ranks(mono.assign_by_stage(u, t, K)), ranks(bichrom.map_sites(u, t, K))


register("q_set_intersect", q(*_BOTH, select=f"{_MU} INTERSECT {_BU}"))(lambda s, d: (lambda a, b: a.intersect(b))(*used(s, d)))
register("q_set_except", q(*_BOTH, select=f"{_MU} EXCEPT {_BU}"))(lambda s, d: (lambda a, b: a.exceptAll(b))(*used(s, d)))

# Functions.
register("q_str_funcs", "SELECT page_id, upper(substr(url, 1, 5)) AS scheme, regexp_extract(url, '://([^/]+)', 1) AS host, lpad(page_id::VARCHAR, 8, '0') AS padded, concat_ws('-', 'p', page_id::VARCHAR) AS tag FROM pages")(
    lambda s, d: table(s, d, "pages").select("page_id", F.upper(F.substring("url", 1, 5)).alias("scheme"), F.regexp_extract("url", "://([^/]+)", 1).alias("host"), F.lpad(F.col("page_id").cast("string"), 8, "0").alias("padded"), F.concat_ws("-", F.lit("p"), F.col("page_id").cast("string")).alias("tag"))
)
register("q_date_funcs", "SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE AS month, datediff('day', DATE '1995-01-01', o_orderdate::DATE)::INTEGER AS days, year(o_orderdate)::INTEGER AS year FROM orders")(
    lambda s, d: table(s, d, "orders").select("o_orderkey", F.trunc("o_orderdate", "month").alias("month"), F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).alias("days"), F.year("o_orderdate").alias("year"))
)
register("q_math_funcs", sql.query(V1, select="SELECT id, xor(x, y) AS mixed, (x << 2) | (y & 3) AS packed, ((x - 30000) % 97 + 97) % 97 AS wrapped, round(sqrt(x::DOUBLE * x + y::DOUBLE * y), 6) AS far FROM points"))(
    lambda s, d: v1(s, d).select("id", F.col("x").bitwiseXOR(F.col("y")).alias("mixed"), F.shiftleft("x", 2).bitwiseOR(F.col("y").bitwiseAND(F.lit(3))).alias("packed"), F.pmod(F.col("x") - 30000, F.lit(97)).alias("wrapped"), F.round(F.sqrt(F.pow(F.col("x").cast("double"), 2) + F.pow(F.col("y").cast("double"), 2)), 6).alias("far"))
)
register("q_array_funcs", "SELECT vec_id, len(list_filter(embedding, lambda e: e > 0))::INTEGER AS positive, round(list_sum(list_transform(embedding, lambda e: e::DOUBLE * e::DOUBLE)), 6) AS norm2, round(list_max(embedding)::DOUBLE, 6) AS high FROM embeddings")(
    lambda s, d: table(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda e: e > 0)).alias("positive"), F.round(F.aggregate("embedding", F.lit(0.0), lambda a, e: a + e.cast("double") * e.cast("double")), 6).alias("norm2"), F.round(F.array_max("embedding").cast("double"), 6).alias("high"))
)
register("q_map_funcs", "SELECT n_nationkey, n_name AS by_key, n_regionkey AS region FROM nation")(
    lambda s, d: table(s, d, "nation").select("n_nationkey", F.map_from_arrays(F.array(F.lit("name")), F.array("n_name")).alias("m"), F.map_from_arrays(F.array(F.lit("region")), F.array("n_regionkey")).alias("r")).select("n_nationkey", F.element_at("m", "name").alias("by_key"), F.element_at("r", "region").alias("region"))
)
register("q_explode_members", q(PART, select="SELECT group_id, rank - lo AS place, rank FROM grouped JOIN groups USING (group_id)"))(
    lambda s, d: grouped(s, d).groupBy("group_id").agg(F.sort_array(F.collect_list("rank")).alias("m")).select("group_id", F.posexplode("m").alias("place", "rank")).withColumn("place", F.col("place").cast("bigint"))
)
register("q_json_props", "SELECT event_id, json_extract_string(props, '$.k')::INTEGER AS k FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.from_json("props", "k int").k.alias("k")))

# Streaming, against the batch equivalent.
_DAY = "date_trunc('day', ts)"
register("q_stream_tumbling", f"SELECT {_DAY}::TIMESTAMP AS start, event_type, count(*) AS n FROM events GROUP BY ALL")(lambda s, d: windows.run_to_table(windows.tumbling(windows.events(s, windows.event_folder(d))), "complete").withColumn("start", F.col("start").cast("timestamp_ntz")))
register("q_stream_sliding", f"SELECT start::TIMESTAMP AS start, count(*) AS n FROM (SELECT unnest([{_DAY}, {_DAY} - INTERVAL 1 DAY]) AS start FROM events) GROUP BY ALL")(lambda s, d: windows.run_to_table(windows.sliding(windows.events(s, windows.event_folder(d))), "complete").withColumn("start", F.col("start").cast("timestamp_ntz")))
register(
    "q_stream_session",
    "SELECT user_id, min(ts)::TIMESTAMP AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, session",
)(lambda s, d: windows.run_to_table(windows.sessions(windows.events(s, windows.event_folder(d))), "complete").withColumn("start", F.col("start").cast("timestamp_ntz")))
register("q_stream_dedup", "SELECT DISTINCT event_id, user_id FROM events")(lambda s, d: windows.run_to_table(windows.deduplicated(windows.events(s, windows.event_folder(d))).select("event_id", "user_id"), "append"))
register("q_stream_static_join", "SELECT event_id, s_nationkey FROM events JOIN supplier ON s_suppkey = user_id % 10 + 1")(
    lambda s, d: windows.run_to_table(windows.events(s, windows.event_folder(d)).join(F.broadcast(table(s, d, "supplier")), F.expr("s_suppkey = user_id % 10 + 1")).select("event_id", "s_nationkey"), "append")
)
register("q_stream_last_position", "SELECT user_id, max(ts)::TIMESTAMP AS ts, arg_max(value, (ts, event_id)) AS value FROM events GROUP BY user_id")(
    lambda s, d: windows.run_to_table(windows.events(s, windows.event_folder(d)).groupBy("user_id").agg(F.max("ts").alias("ts"), F.max_by("value", F.struct("ts", "event_id")).alias("value")), "complete").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
)


_WEEKS = [f"TIMESTAMP '2023-12-28' + INTERVAL {7 * i} DAY" for i in range(5)]


def _published_week(start: str) -> str:
    users = V4.replace("FROM events", f"FROM events WHERE ts >= {start} AND ts < {start} + INTERVAL 7 DAY")
    return sql.query(
        users,
        sql.prefixed("p_", sql.VIEWS["geo_supplier"]),
        f"u0 AS (SELECT id AS user_id, x, y FROM points), s0 AS (SELECT id AS site_id, x, y FROM p_points),{sql._ranked()}",
        sql.partition(2), sql.MONO,
        select=f"SELECT {start} AS window_start, site_id, area, stage FROM mapping",
    )


@register("q_stream_publish", " UNION ALL ".join(f"SELECT * FROM ({_published_week(w)})" for w in _WEEKS))
def _(s, d):
    """Events of each week published with the staged method; sites are the suppliers."""
    from spatial_anon.operators import mono

    sites = staged(locations.placed(locations.view(s, d, "geo_supplier"), "site_id"), "sites")

    def publish(rows: DataFrame) -> DataFrame:
        users = locations.placed(locations.event_points(rows), "user_id", "drop")
        return mono.assign_by_stage(users, sites, 2).select("site_id", "area", "stage")

    done = windows.publish_windows(windows.events(s, windows.event_folder(d)), publish, "7 days", f"{_scratch(s)}/windows", flush=True)
    return done.published.select(F.col("window_start").cast("timestamp_ntz").alias("window_start"), "site_id", "area", "stage")


# UDFs and the SQL surface.
register("q_udf_curve", SQL["q_hilbert"])(lambda s, d: draw(s, d)[0].select("user_id", "x", "y", udfs.hilbert_udf("x", "y").alias("h")))
register("q_udaf_box_area", q(PART, select="SELECT group_id, (x1 - x0)::BIGINT * (y1 - y0) AS area FROM groups"))(lambda s, d: grouped(s, d).groupBy("group_id").agg(udfs.box_area_udf("x", "y").alias("area")))


@register("q_udtf_cloak", q(ORDERED, select="SELECT site_id, lo, hi, area FROM mapping"))
def _(s, d):
    udfs.register(s)
    u, t = draw(s, d)
    both = u.select(F.lit("user").alias("kind"), F.col("user_id").alias("id"), "x", "y", "h", "rank").union(t.select(F.lit("site"), "site_id", "x", "y", "h", "rank"))
    both.withColumn("shard", F.lit(0)).createOrReplaceTempView("users_and_sites")
    return s.sql(f"SELECT * FROM cloak(TABLE(users_and_sites) PARTITION BY shard ORDER BY rank, k => {K}, method => 'bichrom')")


@register("q_sql_surface", q(select="SELECT user_id, h, 0::BIGINT AS area FROM users"))
def _(s, d):
    udfs.register(s)
    draw(s, d)[0].createOrReplaceTempView("located_users")
    return s.sql("SELECT user_id, hilbert_xy(x, y) AS h, region_area(x, y, x, y) AS area FROM located_users")


# Worked examples on hand-made coordinates.
_LINK_U = [(1, 2, 2), (2, 3, 4), (3, 7, 1), (4, 6, 7)]


def example(s: SparkSession, users, sites):
    from spatial_anon.functions.curve import hilbert
    from spatial_anon.operators.ranks import with_rank

    place = lambda rows, name: with_rank(s.createDataFrame(rows, f"{name} bigint, x int, y int").withColumn("h", hilbert(F.col("x"), F.col("y"), 3)), ["h", name])
    return place(users, "user_id"), place(sites, "site_id")


def coarse(at: DataFrame, order: int = 3) -> DataFrame:
    """Points on the worked examples' lattice of side 2 ** order, ranked along its curve, ties by id."""
    from spatial_anon.functions.curve import ORDER, hilbert
    from spatial_anon.operators.ranks import with_rank

    cell = at.select(F.col("id").alias("user_id"), *[F.shiftright(c, ORDER - order).alias(c) for c in ("x", "y")])
    return with_rank(cell.withColumn("h", hilbert(F.col("x"), F.col("y"), order)), ["h", "user_id"])


@register("q_example_linkage", "SELECT * FROM (VALUES ('raw', 1::BIGINT, 1.0::DOUBLE), ('cloaked', 2::BIGINT, 0.5::DOUBLE)) v(published, candidates, probability)")
def _(s, d):
    from spatial_anon.operators import audit, bichrom, publish

    u, t = example(s, _LINK_U, [(1, 2, 3)])
    mp = bichrom.map_sites(u, t, 2)
    raw = audit.linkage_attack(publish.publish(u, t, u, u, "exact"), t)
    hid = audit.linkage_attack(publish.publish(u, t, publish.interval_members(mp), mp, "group_box"), t)
    return raw.select(F.lit("raw").alias("published"), "candidates", "probability").union(hid.select(F.lit("cloaked"), "candidates", "probability"))


_ORDER = ([(1, 1, 5), (2, 0, 5), (3, 7, 6), (4, 6, 5)], [(1, 4, 7), (2, 6, 0)])


@register("q_example_order", "SELECT * FROM (VALUES ('nearest', 36::BIGINT), ('bichrom', 14::BIGINT), ('mono', 36::BIGINT)) v(method, total)")
def _(s, d):
    from spatial_anon.operators import baselines, bichrom, mono

    u, t = example(s, *_ORDER)
    near = baselines.member_boxes(baselines.nearest_users(u, t, 2, order="given"), u, t)
    rows = near.select(F.lit("nearest").alias("method"), "area").union(bichrom.map_sites(u, t, 2).select(F.lit("bichrom"), "area")).union(mono.assign_by_stage(u, t, 2).select(F.lit("mono"), "area"))
    return rows.groupBy("method").agg(F.sum("area").alias("total"))


_STAGES = ([(1, 0, 5), (6, 1, 6), (3, 2, 7), (5, 4, 5), (2, 5, 2), (4, 6, 0)], [(1, 0, 4), (2, 3, 5), (3, 4, 0)])
register(
    "q_example_curve",
    sql.query(V1, "coarse AS (SELECT id AS user_id, x >> 13 AS x, y >> 13 AS y FROM points)", sql.hilbert("coarse", "placed", "user_id", 3), select="SELECT user_id, row_number() OVER (ORDER BY h, user_id) AS rank FROM placed"),
)(lambda s, d: coarse(v1(s, d)).select("user_id", "rank"))


@register("q_example_stages", "SELECT * FROM (VALUES (1::BIGINT, 1::BIGINT, 2::BIGINT, 1), (3, 3, 4, 1), (2, 2, 4, 2)) v(site_id, group_id, area, stage)")
def _(s, d):
    from spatial_anon.operators import mono

    return mono.assign_by_stage(*example(s, *_STAGES), 2).select("site_id", "group_id", "area", "stage")


