"""Streaming publication: windows, late rows, infeasible windows, restart."""

from datetime import datetime, timedelta

from pyspark.sql import functions as F

from spatial_anon.operators.errors import InfeasibleAnonymity
from spatial_anon.streaming import windows

START = datetime(2024, 1, 1)


def _events(spark, path, name, rows):
    rows = [(i, START + timedelta(hours=h), i, "view", 1.0, "{}") for i, h in rows]
    df = spark.createDataFrame(rows, "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string")
    df.withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.parquet(f"{path}/{name}")


def _publish(rows):
    if rows.count() < 2:
        raise InfeasibleAnonymity("too few")
    return rows.agg(F.count(F.lit(1)).alias("n"))


def _run(spark, path, flush=False):
    stream = spark.readStream.schema(windows.EVENTS).parquet(f"{path}/in/*").withColumn("ts", F.col("ts").cast("timestamp"))
    out = windows.publish_windows(stream, _publish, "1 day", f"{path}/state", flush=flush)
    day = lambda df: {r.window_start.day for r in df.collect()}
    done = {r.window_start.day: r.n for r in out.published.collect()} if "n" in out.published.columns else {}
    return done, day(out.suppressed), out.late


def test_windows_late_rows_and_restart(spark, tmp_path):
    path = str(tmp_path)
    _events(spark, f"{path}/in", "a", [(1, 1), (2, 2), (3, 30), (4, 50), (5, 51)])
    # The first two days are over; the second holds one event and is kept back.
    assert _run(spark, path) == ({1: 2}, {2}, 0)
    # Nothing new: a restart publishes nothing twice.
    assert _run(spark, path) == ({1: 2}, {2}, 0)
    # An event of a closed day is late, one of the open day is not.
    _events(spark, f"{path}/in", "b", [(6, 3), (7, 52), (8, 73)])
    assert _run(spark, path) == ({1: 2, 3: 3}, {2}, 1)
    _events(spark, f"{path}/in", "c", [(9, 74)])
    assert _run(spark, path, flush=True) == ({1: 2, 3: 3, 4: 2}, {2}, 1)
