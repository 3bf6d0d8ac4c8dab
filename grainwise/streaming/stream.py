"""Streams of events into grains: windows, sessions, late rows, upkeep of stored grains."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.costs import Sizes
from ..operators.order import GrainOrder
from ..plans.adaptive import Reselector
from ..plans.select_distributed import scratch_path
from ..plans.store import Store
from ..sources.catalog import schema_of


def _is_folder(spark: SparkSession, path: str) -> bool:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    fs = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return fs.getFileStatus(where).isDirectory()


def events_stream(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events as a stream, from one file among others or from a folder of them.

    Times have no zone in the files; watermarks need one, so they are read as the session's.
    """
    path = f"{sf_dir}/events.parquet"
    reader = spark.readStream.schema(schema_of("events")).option("maxFilesPerTrigger", files)
    raw = reader.parquet(path) if _is_folder(spark, path) else reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def with_lateness(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", delay)


def dedupe(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    return with_lateness(stream, delay).dropDuplicatesWithinWatermark(["event_id"])


def windowed_grain(stream: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, type, sum_value, cnt) by tumbling or sliding windows."""
    grouped = stream.groupBy(F.window("ts", width, slide) if slide else F.window("ts", width), F.col("event_type").alias("type"))
    money = F.col("value").cast("decimal(18,2)")
    out = grouped.agg(F.sum(money).cast("decimal(38,2)").alias("sum_value"), F.count(F.lit(1)).alias("cnt"))
    return out.select(F.col("window.start").alias("start"), "type", "sum_value", "cnt")


def session_grain(stream: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(user, start, end, cnt): events of a user that are less than a gap apart."""
    grouped = stream.groupBy(F.session_window("ts", gap), F.col("user_id").alias("user"))
    out = grouped.agg(F.count(F.lit(1)).alias("cnt"))
    return out.select("user", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "cnt")


def attach_levels_stream(stream: DataFrame, levels: DataFrame, on: str) -> DataFrame:
    """A stream with coarser levels from a static table."""
    return stream.join(levels, on, "left")


def paired_events(a: DataFrame, b: DataFrame, within: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    """Pairs of a user's events in which the second comes at most ``within`` after the first; state is bounded by that."""
    left = a.select(F.col("user_id").alias("user"), F.col("event_id").alias("first"), F.col("ts").alias("at")).withWatermark("at", delay)
    right = b.select(F.col("user_id").alias("user_b"), F.col("event_id").alias("second"), F.col("ts").alias("at_b")).withWatermark("at_b", delay)
    near = F.expr(f"user = user_b AND at_b > at AND at_b <= at + INTERVAL {within}")
    return left.join(right, near).select("user", "first", "second")


def _add_up(idle_ms: int) -> Callable:
    def add(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        """A user's number of events and sum of cents so far; forgotten when the watermark is ``idle_ms`` behind the last event."""
        if state.hasTimedOut:
            state.remove()
            return
        cnt, cents, last = state.get if state.exists else (0, 0, 0)
        if last and state.getCurrentWatermarkMs() > last + idle_ms:
            cnt = cents = 0  # was idle too long, but has new events before its turn to go
        for part in parts:
            cnt += len(part)
            cents += int(part["gw_cents"].sum())
            last = max(last, int(part["gw_at"].max()))
        state.update((cnt, cents, last))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + idle_ms)
        yield pd.DataFrame({"user": [key[0]], "cnt": [cnt], "cents": [cents]})

    return add


def running_cells(stream: DataFrame, idle_ms: int = 30 * 86_400_000, delay: str = "1 hour") -> DataFrame:
    """(user, cnt, sum_value): the new totals of the users in each batch; users idle for ``idle_ms`` start anew, so state is bounded."""
    cents = (F.col("value").cast("decimal(18,2)") * 100).cast("long")
    light = with_lateness(stream, delay).select("user_id", "ts", cents.alias("gw_cents"), F.unix_millis("ts").alias("gw_at"))
    out = light.groupBy("user_id").applyInPandasWithState(
        _add_up(idle_ms), "user long, cnt long, cents long", "cnt long, cents long, last long", "update", GroupStateTimeout.EventTimeTimeout
    )
    return out.select("user", "cnt", (F.col("cents").cast("decimal(38,2)") / 100).cast("decimal(38,2)").alias("sum_value"))


def run(df: DataFrame, mode: str = "complete", each: Callable[[DataFrame, int], None] | None = None, checkpoint: str | None = None, every: str | None = None) -> StreamingQuery:
    """Starts a query into ``each`` or a table in memory: all there is now, or ``every`` so often."""
    writer = df.writeStream.outputMode(mode)
    writer = writer.trigger(processingTime=every) if every else writer.trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    if each:
        return writer.foreachBatch(each).start()
    return writer.format("memory").queryName(f"stream_{uuid.uuid4().hex[:10]}").start()


def drained(spark: SparkSession, df: DataFrame, mode: str = "complete") -> tuple[DataFrame, int]:
    """Runs a stream over what there is; (its result, rows dropped because they were late).

    Batches go to the shared folder as Parquet, so the driver holds none of
    their rows. A batch that is tried again replaces itself; in complete mode
    each replaces the one before.
    """
    root = scratch_path(spark)
    spark.createDataFrame([], df.schema).write.parquet(f"{root}/drained/none")

    def each(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{root}/drained/{'all' if mode == 'complete' else number}")

    query = run(df, mode, each, f"{root}/stream")
    query.awaitTermination()
    late = sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in (p.get("stateOperators") or []))
    return spark.read.schema(df.schema).parquet(f"{root}/drained/*"), late


def refresh_stream(stream: DataFrame, store: Store, prepare: Callable[[DataFrame], DataFrame], checkpoint: str) -> StreamingQuery:
    """Each batch of new rows is merged into all stored grains, exactly once.

    The stream, known by its checkpoint, and the batch's number are committed
    with the data in one manifest: a batch that is retried after that is left
    alone, one that failed before is merged as if for the first time.
    """

    def merge(batch: DataFrame, number: int) -> None:
        store.refresh(prepare(batch), (checkpoint, number))

    return run(stream, "append", merge, checkpoint)


def reselect_stream(log: DataFrame, order: GrainOrder, sizes: Sizes, budget: float, checkpoint: str, propose: Callable) -> StreamingQuery:
    """Each batch of an access log (at, grain) is weighed, and a stored set proposed for it."""
    chooser = Reselector(order, sizes, budget)
    return run(log, "append", lambda batch, number: propose(number, chooser.propose(batch, [])), checkpoint)
