"""Windows, joins and deduplication in running streams against the same operators over the whole table."""

import pytest
from pyspark.sql import functions as F

from livejoin.operators.state import scratch
from livejoin.streaming import windows

SF = "/root/testdata/sf0.001"


@pytest.fixture()
def stream(spark):
    return windows.table_stream(spark, SF, "events")


@pytest.fixture()
def events(spark):
    return spark.read.parquet(f"{SF}/events.parquet")


def rows(df, *names):
    return sorted(tuple(str(r[n]) for n in names) for r in df.collect())


def test_windows_and_state(spark, stream, events):
    checkpoint = scratch(spark)
    counted = windows.tumbling(windows.with_event_time(stream)).select("window.start", "event_type", "n")
    windows.start(counted, "memory", checkpoint, "livejoin_windows", "complete").awaitTermination(120)
    whole = windows.tumbling(windows.with_event_time(events)).select("window.start", "event_type", "n")
    assert rows(spark.table("livejoin_windows"), "start", "event_type", "n") == rows(whole, "start", "event_type", "n")
    kept = windows.state_rows(spark, checkpoint)
    assert kept.count() == whole.count() and {"key", "value"} <= set(kept.columns)


def test_late_rows_close_windows(spark, stream, events):
    """In append mode a window comes out once the watermark has passed it; a file sink takes it."""
    folder = scratch(spark)
    counted = windows.tumbling(windows.with_event_time(stream)).select("window.start", "event_type", "n")
    windows.start(counted, "parquet", scratch(spark), folder).awaitTermination(120)
    out = spark.read.parquet(folder)
    last = events.agg(F.max(F.col("ts").cast("timestamp")) - F.expr("INTERVAL 1 HOUR")).first()[0]
    whole = windows.tumbling(windows.with_event_time(events)).where(F.col("window.end") <= F.lit(last)).select("window.start", "event_type", "n")
    assert rows(out, "start", "event_type", "n") == rows(whole, "start", "event_type", "n")


def test_joins_and_deduplication(spark, stream, events):
    joined = windows.interval_stream(stream, windows.table_stream(spark, SF, "events")).select("id1", "id2")
    windows.start(joined, "memory", scratch(spark), "livejoin_pairs").awaitTermination(120)
    assert rows(spark.table("livejoin_pairs"), "id1", "id2") == rows(windows.interval_join(events, events), "id1", "id2")
    single = windows.deduplicated(windows.with_event_time(stream, late="400 days"), ["user_id"]).select("user_id")
    windows.start(single, "memory", scratch(spark), "livejoin_users").awaitTermination(120)
    assert rows(spark.table("livejoin_users"), "user_id") == rows(events.select("user_id").distinct(), "user_id")
    with pytest.raises(ValueError):
        windows.start(single, "nowhere", scratch(spark))


def test_rate_source(spark):
    query = windows.start(windows.rate_stream(spark, 50), "memory", scratch(spark), "livejoin_rate", available_now=False)
    try:
        for _ in range(30):
            query.processAllAvailable()
            if spark.table("livejoin_rate").count():
                break
    finally:
        query.stop()
    assert set(spark.table("livejoin_rate").columns) == {"event_id", "user_id", "ts", "event_type", "value"}
