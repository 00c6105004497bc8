"""Streaming publication and the streaming operators around it."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spatial_anon.operators.errors import InfeasibleAnonymity
from spatial_anon.operators.staging import shared_dir

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def events(spark: SparkSession, path: str) -> DataFrame:
    """Stream of event files; the event time becomes a TIMESTAMP, as watermarks need."""
    return spark.readStream.schema(EVENTS).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def event_folder(sf_dir: str) -> str:
    return f"{sf_dir}/events.parque[t]"  # a pattern, as a stream takes no single file


#: Keeps the state of a stream in files with a cache, not in the heap.
STATE = ("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")


def run_to_table(stream: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over what there is and returns the result table, from files in the shared folder.

    Each batch is written under its number, so that one that runs again replaces its files. The
    table is the last batch where the mode is complete, else all of them.
    """
    spark, folder, numbers = stream.sparkSession, f"{shared_dir(stream.sparkSession)}/stream-{uuid.uuid4().hex}", []

    def each(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/{number}")
        numbers.append(number)

    before = spark.conf.get(STATE[0], None)
    spark.conf.set(*STATE)
    try:
        q = stream.writeStream.foreachBatch(each).option("checkpointLocation", f"{folder}/checkpoint").outputMode(mode).trigger(availableNow=True).start()
        q.awaitTermination()
    finally:
        spark.conf.unset(STATE[0]) if before is None else spark.conf.set(STATE[0], before)
    if not numbers:
        return spark.createDataFrame([], stream.schema)
    wanted = [max(numbers)] if mode == "complete" else sorted(set(numbers))
    return spark.read.schema(stream.schema).parquet(*[f"{folder}/{n}" for n in wanted])


def tumbling(stream: DataFrame, size: str = "1 day", late: str = "1 hour") -> DataFrame:
    w = F.window("ts", size)
    return stream.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(stream: DataFrame, size: str = "2 days", step: str = "1 day", late: str = "1 hour") -> DataFrame:
    w = F.window("ts", size, step)
    return stream.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(stream: DataFrame, gap: str = "6 hours", late: str = "1 hour") -> DataFrame:
    w = F.session_window("ts", gap)
    return stream.withWatermark("ts", late).groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def deduplicated(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


#: Windows that are published side by side: each has steps of one task, beside which the others go on.
SIDE_BY_SIDE = 4


@dataclass
class Publication:
    """What a run has published: one row for each row that publish returned, with its window_start."""

    published: DataFrame
    #: window_start of windows that could not be anonymised and were kept back.
    suppressed: DataFrame
    #: Rows that came after their window was closed.
    late: int


def publish_windows(stream: DataFrame, publish: Callable[[DataFrame], DataFrame], size: str, folder: str, late: str = "0 seconds", flush: bool = False) -> Publication:
    """Publishes each window of locations once, as soon as the event time has passed its end by `late`.

    publish gets the rows of one window; the staged method is the choice here, as windows have
    deadlines. A window for which it raises InfeasibleAnonymity is suppressed. Rows of closed windows
    are dropped and counted. All state lies in `folder`, by batch and by window, so that a batch that
    runs again writes the same files again, and a restart goes on. flush closes all windows at the end.
    publish is called for several windows at once.
    """
    spark = stream.sparkSession
    window = F.window("ts", size)
    state_kind = "batch long, top timestamp, late long"

    def read(name: str, kind: str | None = None) -> DataFrame | None:
        try:
            reader = spark.read.schema(kind) if kind else spark.read
            return reader.option("recursiveFileLookup", "true").parquet(f"{folder}/{name}")
        except AnalysisException:  # nothing written so far
            return None

    def before(batch: int) -> tuple[object, int]:
        """Highest event time of the batches before, and late rows."""
        states = read("state", state_kind)
        row = states.filter(F.col("batch") < batch).agg(F.max("top").alias("top"), F.sum("late").alias("late")).head() if states else None
        return (row.top, row.late or 0) if row else (None, 0)

    def close(mark) -> None:
        """Publishes the windows whose end lies at or before the mark; all if it is None."""
        rows = read("rows")
        if rows is None:
            return
        ended = rows if mark is None else rows.filter(F.col("window_end") <= F.lit(mark))
        closed = read("closed")
        open_ = ended.select("window_start").distinct()
        open_ = open_.join(closed.select("window_start"), "window_start", "left_anti") if closed is not None else open_

        def one(at) -> None:
            start, name = F.lit(at).alias("window_start"), at.strftime("%Y%m%dT%H%M%S")
            own = rows.filter(F.col("window_start") == F.lit(at)).drop("window_start", "window_end")
            feasible = True
            try:
                publish(own).select(start, "*").write.mode("overwrite").parquet(f"{folder}/published/{name}")
            except InfeasibleAnonymity:
                feasible = False
            spark.range(1).select(start, F.lit(feasible).alias("published")).write.mode("overwrite").parquet(f"{folder}/closed/{name}")

        found = [r.window_start for r in open_.orderBy("window_start").collect()]  # the windows of a batch
        with ThreadPoolExecutor(SIDE_BY_SIDE) as pool:
            list(pool.map(one, found))

    def each(batch: DataFrame, number: int) -> None:
        top, _ = before(number)
        rows = batch.withColumns({"window_start": window.start, "window_end": window.end})
        mark = None if top is None else spark.range(1).select((F.lit(top) - F.expr(f"INTERVAL {late}")).alias("m")).head().m
        fresh = rows if mark is None else rows.filter(F.col("window_end") > F.lit(mark))
        fresh.write.mode("overwrite").parquet(f"{folder}/rows/{number}")
        seen = rows.agg(F.max("ts").alias("top"), F.count(F.lit(1)).alias("n")).head()
        dropped = seen.n - spark.read.schema(rows.schema).parquet(f"{folder}/rows/{number}").count()
        now = max((t for t in (top, seen.top) if t is not None), default=None)
        spark.createDataFrame([(number, now, dropped)], state_kind).coalesce(1).write.mode("overwrite").parquet(f"{folder}/state/{number}")
        if now is not None:
            close(spark.range(1).select((F.lit(now) - F.expr(f"INTERVAL {late}")).alias("m")).head().m)

    q = stream.writeStream.foreachBatch(each).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    if flush:
        close(None)
    closed, done = read("closed"), read("published")
    none = spark.createDataFrame([], "window_start timestamp")
    return Publication(none if done is None else done, none if closed is None else closed.filter("NOT published").select("window_start"), before(1 << 62)[1])
