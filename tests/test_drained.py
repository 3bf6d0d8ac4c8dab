"""Results of streams stay out of the driver's memory."""

from grainwise.plans import workloads
from grainwise.streaming import stream


def test_drained_rows_are_read_from_files(spark, small):
    out, late = stream.drained(spark, stream.events_stream(spark, small).select("event_id", "user_id"), "append")
    want = spark.read.parquet(f"{small}/events.parquet").select("event_id", "user_id")
    assert late == 0 and sorted(map(tuple, out.collect())) == sorted(map(tuple, want.collect()))
    assert out.inputFiles()  # a table in memory has none


def test_drained_complete_keeps_the_last_result(spark, small):
    out, _ = stream.drained(spark, stream.events_stream(spark, small).groupBy("event_type").count(), "complete")
    assert out.inputFiles() and out.agg({"count": "sum"}).first()[0] == spark.read.parquet(f"{small}/events.parquet").count()


def test_streams_without_lateness(spark, small):
    assert {r["type"]: r["cnt"] for r in workloads.stream_deduplicated(spark, small).collect()}
