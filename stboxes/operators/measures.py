"""Measures of boxes, assignments and trees, each a one-row table or a number."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import boxes as B


def volume_reduction(boxes: DataFrame, single: DataFrame) -> DataFrame:
    """boxes, volume, and percent of the single boxes' volume saved."""
    a = boxes.agg(F.count("*").alias("boxes"), F.sum(B.volume()).alias("volume"))
    b = single.agg(F.sum(B.volume()).alias("single_volume"))
    return a.crossJoin(F.broadcast(b)).withColumn("reduction_pct", F.round(100 * (1 - F.col("volume") / F.col("single_volume")), 3))  # one row each


def gap_to_optimal(volume: int, optimal: int) -> float:
    """Percent above the exact volume."""
    return 100.0 * (volume - optimal) / optimal if optimal else 0.0


def index_size(pages: DataFrame, page_bytes: int = 4096) -> DataFrame:
    """Pages, bytes, leaf pages and records, without the objects' own data; copies are leaf records beyond the first of a box."""
    leaf = pages.where("level = 0").select(F.explode("entries").alias("e")).select("e.ref", "e.piece")
    copies = leaf.agg(F.count("*").alias("records"), (F.count("*") - F.countDistinct("ref", "piece")).alias("copies"))
    size = pages.agg(F.count("*").alias("pages"), (F.count("*") * page_bytes).alias("bytes"), F.sum((F.col("level") == 0).cast("int")).alias("leaf_pages"))
    return size.crossJoin(F.broadcast(copies))  # one row each


def space_ratio(pages: DataFrame, other: DataFrame) -> float:
    return pages.count() / max(1, other.count())


def io_gain(reads: float, other: float) -> float:
    """Percent fewer page accesses than another tree."""
    return 100.0 * (1 - reads / other) if other else 0.0


def excluded(candidates: DataFrame) -> DataFrame:
    """Percent of objects left out, and of volume they hold."""
    skip = ~F.col("kept")
    return candidates.agg(F.round(100 * F.avg(skip.cast("int")), 3).alias("excluded_pct"), F.round(100 * F.sum(F.when(skip, F.col("volume")).otherwise(0)) / F.sum("volume"), 3).alias("excluded_volume_pct"))


def exchanges_in(df: DataFrame) -> int:
    """Shuffles of a plan: a proxy of its cost at scale."""
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange ")
