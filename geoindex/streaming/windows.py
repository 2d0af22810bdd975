"""Windowed counts over event streams; the same functions serve batch and streaming frames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _late(events: DataFrame, delay: str | None) -> DataFrame:
    return events.withWatermark("ts", delay) if events.isStreaming and delay else events


def tumbling_counts(events: DataFrame, length: str, low: float, high: float, slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Tumbling (or, with ``slide``, sliding) windows: start in microseconds, events, events with low <= value <= high.

    Rows later than the watermark are dropped by streams.
    """
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    inside = F.count(F.when(F.col("value").between(low, high), 1))
    return _late(events, delay).groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n"), inside.alias("inside")).select(F.unix_micros("w.start").alias("start_us"), "n", "inside")


def session_counts(events: DataFrame, gap: str, delay: str = "1 hour") -> DataFrame:
    """Sessions of a user parted by a gap: user_id, start in microseconds, events."""
    grouped = _late(events, delay).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return grouped.select("user_id", F.unix_micros("w.start").alias("start_us"), "n")


def first_by_id(events: DataFrame, key: str, delay: str = "1 hour") -> DataFrame:
    """Each id once: within the watermark for streams, over everything in batch."""
    if events.isStreaming:
        return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key])
    return events.dropDuplicates([key])


def count_late(events: DataFrame, watermark_us: int) -> DataFrame:
    """Rows of a batch older than a watermark, counted before a stream would drop them."""
    return events.agg(F.count(F.when(F.unix_micros("ts") < watermark_us, 1)).alias("late"))
