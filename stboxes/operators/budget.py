"""How many boxes: reduction curves, the flat part of a curve, and a cost model of page accesses."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import boxes as B
from . import assign as A


def reduction_curve(curves: DataFrame, budgets: list[int], assign: str = "greedy") -> DataFrame:
    """(extra, total_boxes, volume, step_reduction, cum_reduction, pct_x100) for increasing extra boxes.

    Greedy: one ranking serves all budgets. Other methods: an assignment for each budget.
    """
    spark = curves.sparkSession
    start = curves.agg(F.count("*").alias("n"), F.sum(F.element_at("curve", 1)).alias("v1")).head()
    n, v1 = start["n"], start["v1"] or 0
    if assign == "greedy":
        picked = A.ranked(A.marginals(curves)).agg(*[F.sum(F.when(F.col("rank") <= e, F.col("m")).otherwise(0)).alias(f"s{e}") for e in budgets]).head()
        saved = [picked[f"s{e}"] or 0 for e in budgets]
    else:
        method = A.assign_optimal if assign == "optimal" else A.assign_lookahead
        saved = [v1 - A.assignment_volume(curves, method(curves, extra=e)).head()["volume"] for e in budgets]
    rows = [(e, n + e, v1 - s, s - (saved[i - 1] if i else 0), s, 10_000 * s // v1 if v1 else 0) for i, (e, s) in enumerate(zip(budgets, saved, strict=True))]
    return spark.createDataFrame(rows, "extra bigint, total_boxes bigint, volume bigint, step_reduction bigint, cum_reduction bigint, pct_x100 bigint")


def choose_budget(curve: DataFrame, eps_x100: int = 100, rule: str = "flat") -> DataFrame:
    """The first budget whose next step adds at most eps (hundredths of a percent); or, by `max_chord`, the one farthest above the chord."""
    order = W.orderBy("extra")  # a row a budget
    if rule == "flat":
        ahead = curve.withColumn("next_gain", F.lead("pct_x100").over(order) - F.col("pct_x100"))
        return ahead.where((F.col("next_gain") <= eps_x100) | F.col("next_gain").isNull()).orderBy("extra").limit(1).select("extra", "total_boxes", "volume", "pct_x100")
    ends = curve.agg(F.min("extra").alias("e0"), F.max("extra").alias("e1"), F.min("pct_x100").alias("p0"), F.max("pct_x100").alias("p1"))
    above = (F.col("pct_x100") - F.col("p0")) * (F.col("e1") - F.col("e0")) - (F.col("extra") - F.col("e0")) * (F.col("p1") - F.col("p0"))
    return curve.crossJoin(F.broadcast(ends)).orderBy(above.desc(), "extra").limit(1).select("extra", "total_boxes", "volume", "pct_x100")


def predict_accesses(pages: DataFrame, side: int, length: int, universe: int = 10_000, instants: int = 120) -> DataFrame:
    """Expected pages that a uniform query of the given side and length meets, and its volume, surface and count parts.

    A page is met with chance (w + side)(h + side)(d + length) / (universe^2 * instants), each side cut at
    the universe; multiplied out, the terms are its volume, its faces and edges, and a constant.
    """

    def part(size: Column, query: int, whole: int) -> Column:
        return F.least(F.lit(1.0), (size + query) / F.lit(float(whole)))

    w, h, d = F.col("x_hi") - F.col("x_lo"), F.col("y_hi") - F.col("y_lo"), B.duration()
    cube = float(universe) ** 2 * instants
    return pages.agg(
        F.count("*").alias("pages"), F.sum(part(w, side, universe) * part(h, side, universe) * part(d, length, instants)).alias("accesses"),
        (F.sum(w * h * d) / cube).alias("volume_part"), (F.sum((w * h * length + w * side * d + side * h * d).cast("double")) / cube).alias("surface_part"),
        (F.sum((w + h) * side * length + d * side * side) / cube).alias("edge_part"), (F.count("*") * side * side * length / F.lit(cube)).alias("count_part"),
    )
