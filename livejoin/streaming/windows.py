"""Watermarked windows, deduplication and joins over the event stream."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def with_event_time(events: DataFrame, column: str = "ts", late: str = "1 hour") -> DataFrame:
    """Watermarks need a timestamp with a zone; ours have none and are read in the session's zone."""
    return events.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, late)


def tumbling(events: DataFrame, size: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", size), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))


def sliding(events: DataFrame, size: str = "1 day", step: str = "6 hours") -> DataFrame:
    return events.groupBy(F.window("ts", size, step), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sessions(events: DataFrame, gap: str = "1 hour") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def deduplicated(events: DataFrame, keys: list[str]) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(keys) if events.isStreaming else events.dropDuplicates(keys)


def interval_join(left: DataFrame, right: DataFrame, within: str = "1 hour") -> DataFrame:
    """Pairs of one user whose second event follows within the interval; both sides may be streams."""
    a = left.select(F.col("event_id").alias("id1"), F.col("user_id").alias("u"), F.col("ts").alias("ts1"))
    b = right.select(F.col("event_id").alias("id2"), F.col("user_id").alias("u2"), F.col("ts").alias("ts2"))
    return a.join(b, F.expr(f"u = u2 AND ts2 > ts1 AND ts2 < ts1 + INTERVAL {within}")).drop("u2")


def table_stream(spark: SparkSession, sf_dir: str, name: str, files: int = 1) -> DataFrame:
    """A table's files as a stream, at most `files` of them in a batch."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").option("maxFilesPerTrigger", files).parquet(sf_dir)


def rate_stream(spark: SparkSession, rows_per_second: int = 100, users: int = 50) -> DataFrame:
    """Made-up events (event_id, user_id, ts, event_type, value) at a steady rate, for trying things out."""
    rows = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return rows.select(F.col("value").alias("event_id"), F.pmod(F.xxhash64("value"), F.lit(users)).alias("user_id"), F.col("timestamp").alias("ts"), F.lit("made").alias("event_type"), (F.col("value") % 200).cast("double").alias("value"))


def interval_stream(left: DataFrame, right: DataFrame, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """`interval_join` of two streams: both sides have a watermark, so either keeps only what may still be met."""
    return interval_join(with_event_time(left, late=late), with_event_time(right, late=late), within)


def start(stream: DataFrame, sink: str, checkpoint: str, where: str | None = None, mode: str = "append", available_now: bool = True):
    """Starts a stream into a sink: 'console', 'memory' (where: its name) or a file format (where: its folder)."""
    if sink not in ("console", "memory", "parquet", "orc", "json", "csv"):
        raise ValueError(f"no sink {sink}")
    writer = stream.writeStream.format(sink).outputMode(mode).option("checkpointLocation", checkpoint)
    if sink == "memory":
        writer = writer.queryName(where)
    elif sink != "console":
        writer = writer.option("path", where)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def state_rows(spark: SparkSession, checkpoint: str, operator: int = 0, **options) -> DataFrame:
    """The keys and values that an operator of a stopped or running stream keeps, from its checkpoint."""
    reader = spark.read.format("statestore").option("operatorId", operator)
    for k, v in options.items():
        reader = reader.option(k, v)
    return reader.load(checkpoint)
