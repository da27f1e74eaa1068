"""Windowed counts over event streams; the same plans run on batches and on streams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LATE = "1 hour"


def watermarked(events: DataFrame) -> DataFrame:
    """Event time with a watermark; local timestamps become instants, as watermarks need those."""
    if not events.isStreaming:
        return events
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", LATE)


def deduplicated(events: DataFrame) -> DataFrame:
    """Events without repeats of an id, within the watermark on a stream."""
    if events.isStreaming:
        return watermarked(events).dropDuplicatesWithinWatermark(["event_id"])
    return events.dropDuplicates(["event_id"])


def tumbling(events: DataFrame, size: str = "1 hour") -> DataFrame:
    rows = watermarked(events).groupBy("event_type", F.window("ts", size).alias("w"))
    return rows.agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")).select("event_type", F.col("w.start").alias("start"), "n", "total")


def sliding(events: DataFrame, size: str = "1 hour", step: str = "15 minutes") -> DataFrame:
    rows = watermarked(events).groupBy("event_type", F.window("ts", size, step).alias("w"))
    return rows.agg(F.count("*").alias("n")).select("event_type", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    rows = watermarked(events).groupBy("user_id", F.session_window("ts", gap).alias("w"))
    return rows.agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")
