"""Choosing which objects are worth splitting, and restricting an archive to intervals of interest."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import boxes as B
from .represent import EXTENT, functions_per_object, hull_aggregates


def object_signals(cells: DataFrame) -> DataFrame:
    """(object_id, volume, lifetime, n_functions, distance, turns): the four signals of each object.

    distance is the city-block way of twice the cells' centres (velocity is distance / lifetime); a turn is
    a change of sign of the x or y step.
    """
    order = W.partitionBy("object_id").orderBy("cell_no")
    cx, cy = F.col("x_lo") + F.col("x_hi"), F.col("y_lo") + F.col("y_hi")
    stepped = cells.withColumns({"dx": cx - F.lag(cx).over(order), "dy": cy - F.lag(cy).over(order), "new": F.when(F.lag(F.struct(*EXTENT)).over(order) == F.struct(*EXTENT), 0).otherwise(1)})
    turned = stepped.withColumn("turn", F.when((F.col("dx") * F.lag("dx").over(order) < 0) | (F.col("dy") * F.lag("dy").over(order) < 0), 1).otherwise(0))
    hull = turned.groupBy("object_id").agg(*hull_aggregates(), F.sum("new").alias("n_functions"), F.sum(F.coalesce(F.abs("dx") + F.abs("dy"), F.lit(0))).alias("distance"), F.sum("turn").cast("bigint").alias("turns"))
    return hull.select("object_id", B.volume().alias("volume"), (F.col("t1") - F.col("t0")).cast("bigint").alias("lifetime"), "n_functions", "distance", "turns")


def sample_order(seed: int) -> str:
    """An integer hash of object_id that every engine computes alike."""
    return f"pmod(object_id * 2654435761 + {seed}, 4294967296)"


def select_candidates(signals: DataFrame, sample_size: int, tau_volume: float = 1.0, tau_universe: float = 0.0, tau_lifetime: float = 0.0, tau_functions: float = 0.0, tau_velocity: float | None = None, universe_volume: int = 0, seed: int = 1) -> DataFrame:
    """signals with `kept` and `skip_reason`.

    Averages come from a uniform sample: the sample_size objects of least hash, the same under any
    partitioning. An object is skipped if its volume is below tau_volume averages or tau_universe of the
    universe, or its lifetime or number of functions below their shares.
    """
    drawn = signals.orderBy(F.expr(sample_order(seed)), "object_id").limit(sample_size)
    means = drawn.agg(F.avg("volume").alias("v"), F.avg("lifetime").alias("l"), F.avg("n_functions").alias("f"), F.avg(F.col("distance") / F.col("lifetime")).alias("s"))
    both = signals.crossJoin(F.broadcast(means))  # one row
    reason = F.when(F.col("volume") < tau_volume * F.col("v"), "volume").when(F.col("volume") < tau_universe * universe_volume, "universe").when(F.col("lifetime") < tau_lifetime * F.col("l"), "lifetime").when(F.col("n_functions") < tau_functions * F.col("f"), "functions")
    if tau_velocity is not None:
        reason = reason.when(F.col("distance") / F.col("lifetime") < tau_velocity * F.col("s"), "velocity")
    return both.withColumn("skip_reason", reason).withColumn("kept", F.col("skip_reason").isNull()).drop("v", "l", "f", "s")


def restrict_to_intervals(cells: DataFrame, intervals: list[tuple[int, int]], mode: str = "drop") -> DataFrame:
    """`drop`: objects that meet no half-open interval go. `weight`: all stay, with span, the duration inside the intervals."""
    inside = sum((F.greatest(F.lit(0), F.least("t1", F.lit(b)) - F.greatest("t0", F.lit(a))) for a, b in intervals), F.lit(0))
    if mode == "weight":
        return cells.withColumn("span", inside.cast("bigint"))
    met = cells.where(inside > 0).select("object_id").distinct()
    return cells.join(met, "object_id", "left_semi")
