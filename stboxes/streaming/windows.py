"""Windowed hulls of moving objects, the same code for batch and stream: tumbling, sliding and session windows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def window_hulls(updates: DataFrame, window: Column, late: str | None = None) -> DataFrame:
    """(object_id, start, stop, n, x_lo, x_hi) of each object and window; `late` sets a watermark on `ts`."""
    rows = updates.withWatermark("ts", late) if late else updates
    hull = rows.groupBy(window.alias("w"), "object_id").agg(F.count("*").alias("n"), F.min("x").alias("x_lo"), F.max("x").alias("x_hi"))
    return hull.select("object_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n", "x_lo", "x_hi")


def tumbling(updates: DataFrame, size: str = "1 day", late: str | None = None) -> DataFrame:
    return window_hulls(updates, F.window("ts", size), late)


def sliding(updates: DataFrame, size: str = "2 days", step: str = "1 day", late: str | None = None) -> DataFrame:
    return window_hulls(updates, F.window("ts", size, step), late)


def session(updates: DataFrame, gap: str = "12 hours", late: str | None = None) -> DataFrame:
    return window_hulls(updates, F.session_window("ts", gap), late)


def event_updates(events: DataFrame) -> DataFrame:
    """(object_id, ts, x) of the events table or stream."""
    return events.select(F.col("user_id").alias("object_id"), F.col("ts").cast("timestamp").alias("ts"), F.round(F.col("value") * 100).cast("bigint").alias("x"))


def late_counts(updates: DataFrame, delay: str = "1 day") -> DataFrame:
    """(object_id, on_time, late): updates against the latest earlier one over all objects' order of arrival (seq), batch form."""
    from pyspark.sql import Window as W

    order = W.partitionBy("object_id").orderBy("seq").rowsBetween(W.unboundedPreceding, -1)
    seen = updates.withColumn("newest", F.max("ts").over(order))
    late = F.col("ts") < F.col("newest") - F.expr(f"interval {delay}")
    return seen.groupBy("object_id").agg(F.sum(F.when(late, 0).otherwise(1)).alias("on_time"), F.sum(F.when(late, 1).otherwise(0)).alias("late"))
