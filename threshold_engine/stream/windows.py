"""Thresholds in event-time windows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..exec.bounded_count import within


def event_time(df: DataFrame, ts: str = "ts") -> DataFrame:
    """timestamp_ntz read as UTC: watermarks take timestamps only."""
    return df.withColumn(ts, F.to_utc_timestamp(F.col(ts).cast("timestamp"), "UTC"))


def windowed_threshold(df: DataFrame, x: list[str], y: str, lo: int, hi: int | None, window: Column, ts: str = "ts", late: str = "0 seconds") -> DataFrame:
    """(x.., start, end, n): windows in which x has lo to hi distinct y. Upper bounds hold once the window is closed (append mode)."""
    marked = df.withWatermark(ts, late) if df.isStreaming else df
    n = marked.groupBy(*x, window.alias("w")).agg(F.size(F.collect_set(y)).cast("long").alias("n"))
    return n.where(within("n", lo, hi)).select(*x, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def tumbling(ts: str, size: str) -> Column:
    return F.window(ts, size)


def sliding(ts: str, size: str, step: str) -> Column:
    return F.window(ts, size, step)


def session(ts: str, gap: str) -> Column:
    return F.session_window(ts, gap)


def dedupe(df: DataFrame, keys: list[str], ts: str = "ts", late: str = "1 hour", within_watermark: bool = True) -> DataFrame:
    marked = df.withWatermark(ts, late) if df.isStreaming else df
    return marked.dropDuplicatesWithinWatermark(keys) if within_watermark and df.isStreaming else marked.dropDuplicates(keys)


def join_then_threshold(events: DataFrame, dim: DataFrame, on: str, x: list[str], y: str, lo: int) -> DataFrame:
    """Stream joined to a static dimension, then keys with lo or more distinct y so far (complete or update mode)."""
    n = events.join(dim, on).groupBy(*x).agg(F.size(F.collect_set(y)).cast("long").alias("n"))
    return n.where(F.col("n") >= lo)


def paired_events(left: DataFrame, right: DataFrame, key: str, within_time: str, late: str = "1 day") -> DataFrame:
    """Stream-stream join: right events of the same key at most within_time after the left one."""
    a = left.withWatermark("ts", late).select(F.col(key).alias("key"), F.col("ts").alias("a_ts"), F.col("event_id").alias("a_id"))
    b = right.withWatermark("ts", late).select(F.col(key).alias("b_key"), F.col("ts").alias("b_ts"), F.col("event_id").alias("b_id"))
    on = (F.col("key") == F.col("b_key")) & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"interval {within_time}"))
    return a.join(b, on).select("key", "a_id", "b_id", "a_ts", "b_ts")
