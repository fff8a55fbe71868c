"""Streaming feeds: events become parts of the timeline graph as they arrive."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.functions.keys import edge_weight

EVENT_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, delay: str = "10 minutes") -> DataFrame:
    """Events of a folder of Parquet files, watermarked, each event id once."""
    events = spark.readStream.schema(EVENT_SCHEMA).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def user_day_edges(events: DataFrame) -> DataFrame:
    """Append-only edges (a, b, w) between events and their user's day; works on streams and tables alike."""
    x = F.concat(F.lit("e"), F.col("event_id"))
    y = F.concat(F.lit("u"), F.col("user_id"), F.lit("_"), F.date_format("ts", "yyyyMMdd"))
    return events.select(F.least(x, y).alias("a"), F.greatest(x, y).alias("b"), edge_weight(x, y).alias("w"))


def keyword_rates(events: DataFrame, window: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(start, kw, n): tumbling or sliding counts of event types."""
    at = F.window("ts", window, slide) if slide else F.window("ts", window)
    return events.where("event_type is not null").groupBy(at, F.col("event_type").alias("kw")).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "kw", "n")
