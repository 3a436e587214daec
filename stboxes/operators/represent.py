"""Representations of an archive: boxes from cells or movement functions, lifetimes, statistics."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import boxes as B

EXTENT = ("x_lo", "x_hi", "y_lo", "y_hi")
_HULL = {"t0": "min", "t1": "max", "x_lo": "min", "x_hi": "max", "y_lo": "min", "y_hi": "max"}


def hull_aggregates() -> list[Column]:
    return [(F.min if how == "min" else F.max)(c).alias(c) for c, how in _HULL.items()]


def with_piece(df: DataFrame) -> DataFrame:
    return df.select("object_id", "piece_no", *_HULL)


def boxes_single(cells: DataFrame) -> DataFrame:
    """One box for each object: a partial and a final aggregation."""
    return with_piece(cells.groupBy("object_id").agg(*hull_aggregates()).withColumn("piece_no", F.lit(0)))


def boxes_exact(cells: DataFrame) -> DataFrame:
    """Every cell as a box."""
    return with_piece(cells.withColumn("piece_no", F.col("cell_no").cast("int")))


def boxes_uniform(cells: DataFrame, k: int) -> DataFrame:
    """k pieces of equal length each, as far as an object has cells."""
    order = W.partitionBy("object_id").orderBy("cell_no")
    return with_piece(cells.withColumn("piece_no", F.ntile(k).over(order) - 1).groupBy("object_id", "piece_no").agg(*hull_aggregates()))


def to_segments(samples: DataFrame) -> DataFrame:
    """Linear movement functions between the samples of neighbouring instants.

    (object_id, seg_no, t0, t1, cx, cy): position = c[0] + c[1] * (t - t0) / (t1 - t0), so that integer
    samples stay exact; an object of one instant has one constant function.
    """
    last = samples.groupBy("object_id", "t").agg(F.max_by(F.struct("x_lo", "y_lo"), F.struct("at", "seq")).alias("p"))
    order = W.partitionBy("object_id").orderBy("t")
    pairs = last.withColumns({"next_t": F.lead("t").over(order), "q": F.lead("p").over(order), "seg_no": F.row_number().over(order) - 1, "n": F.count("*").over(W.partitionBy("object_id"))})
    kept = pairs.where(F.col("next_t").isNotNull() | (F.col("n") == 1)).withColumns({"q": F.coalesce("q", "p"), "next_t": F.coalesce("next_t", F.col("t") + 1)})
    return kept.select("object_id", "seg_no", F.col("t").alias("t0"), F.col("next_t").alias("t1"), F.array(F.col("p.x_lo"), F.col("q.x_lo") - F.col("p.x_lo")).alias("cx"), F.array(F.col("p.y_lo"), F.col("q.y_lo") - F.col("p.y_lo")).alias("cy"))


def _ends(c: str, a: Column, b: Column, span: Column) -> tuple[Column, Column]:
    """Least and greatest of a function over [a, b] of its span, for one axis; degree 1 or 2, in units of 1 / span**2."""
    c0, c1 = F.col(c)[0], F.col(c)[1]
    c2 = F.coalesce(F.get(F.col(c), F.lit(2)), F.lit(0).cast("bigint"))

    def at(u: Column) -> Column:
        return c0 * span * span + c1 * u * span + c2 * u * u

    low, high = F.least(at(a), at(b)), F.greatest(at(a), at(b))
    # the turning point u = -c1 * span / (2 * c2), where it lies inside
    turn = F.when((c2 != 0) & (-c1 * span * F.signum(c2) > 2 * a * F.abs(c2)) & (-c1 * span * F.signum(c2) < 2 * b * F.abs(c2)), c0 * span * span - F.expr(f"({c}[1] * (t1 - t0) * {c}[1] * (t1 - t0)) div (4 * coalesce(get({c}, 2), 1))"))
    return F.least(low, F.coalesce(turn, low)), F.greatest(high, F.coalesce(turn, high))


def _segment_steps(segments: DataFrame) -> DataFrame:
    each = segments.withColumn("u", F.explode(F.sequence(F.lit(0), F.col("t1") - F.col("t0") - 1)))
    span = (F.col("t1") - F.col("t0")).cast("bigint")
    a, b = F.col("u").cast("bigint"), (F.col("u") + 1).cast("bigint")
    (x0, x1), (y0, y1) = _ends("cx", a, b, span), _ends("cy", a, b, span)
    square = span * span
    return each.select("object_id", "seg_no", (F.col("t0") + F.col("u")).alias("t0"), (F.col("t0") + F.col("u") + 1).alias("t1"), F.floor(x0 / square).cast("bigint").alias("x_lo"), F.ceil(x1 / square).cast("bigint").alias("x_hi"), F.floor(y0 / square).cast("bigint").alias("y_lo"), F.ceil(y1 / square).cast("bigint").alias("y_hi"))


def segment_cells(segments: DataFrame) -> DataFrame:
    """Cells of linear or quadratic movement: the hull over each whole step, interior turning points included."""
    made = _segment_steps(segments)
    return made.select("object_id", (F.col("t0") - F.min("t0").over(W.partitionBy("object_id"))).cast("int").alias("cell_no"), "t0", "t1", *EXTENT)


def boxes_piecewise(segments: DataFrame) -> DataFrame:
    """A box for each linear movement function: a projection."""
    ends = {axis: (F.least(F.col(c)[0], F.col(c)[0] + F.col(c)[1]), F.greatest(F.col(c)[0], F.col(c)[0] + F.col(c)[1])) for axis, c in (("x", "cx"), ("y", "cy"))}
    return segments.select("object_id", F.col("seg_no").cast("int").alias("piece_no"), "t0", "t1", *(v.alias(f"{axis}_{side}") for axis, pair in ends.items() for side, v in zip(("lo", "hi"), pair, strict=True)))


def boxes_of_functions(segments: DataFrame) -> DataFrame:
    """A box for each movement function, linear or of degree 2: the hull of its steps."""
    return with_piece(_segment_steps(segments).groupBy("object_id", F.col("seg_no").cast("int").alias("piece_no")).agg(*hull_aggregates()))


def boxes_of_stretches(cells: DataFrame) -> DataFrame:
    """A box for each movement function under step motion: a stretch of cells with one extent."""
    order = W.partitionBy("object_id").orderBy("cell_no")
    now = F.struct(*EXTENT)
    marked = cells.withColumn("new", F.when(F.lag(now).over(order).isNull() | (F.lag(now).over(order) != now), 1).otherwise(0))
    numbered = marked.withColumn("piece_no", (F.sum("new").over(order) - 1).cast("int"))
    return with_piece(numbered.groupBy("object_id", "piece_no").agg(*hull_aggregates()))


def boxes_from_versions(lifetimes: DataFrame, cells: DataFrame) -> DataFrame:
    """Pieces cut where a tree cut them: hulls of cells by the record lifetimes (object_id, v_from, v_to) of its versions."""
    order = W.partitionBy("object_id").orderBy("v_from")
    numbered = lifetimes.select("object_id", "v_from", "v_to").distinct().withColumn("piece_no", F.row_number().over(order) - 1)
    own = cells.join(numbered, "object_id").where((F.col("t0") >= F.col("v_from")) & (F.col("t0") < F.col("v_to")))
    return with_piece(own.groupBy("object_id", "piece_no").agg(*hull_aggregates()))


def empty_volume(boxes: DataFrame, cells: DataFrame) -> DataFrame:
    """(object_id, box_volume, exact_volume, empty) of each object."""
    out = boxes.groupBy("object_id").agg(F.sum(B.volume()).alias("box_volume"))
    own = cells.groupBy("object_id").agg(F.sum(B.volume()).alias("exact_volume"))
    return out.join(own, "object_id").withColumn("empty", F.col("box_volume") - F.col("exact_volume"))


def lifetimes(cells: DataFrame) -> DataFrame:
    return cells.groupBy("object_id").agg(F.min("t0").alias("t_birth"), F.max("t1").alias("t_death"), F.count("*").alias("n_cells"))


def alive_per_instant(cells: DataFrame) -> DataFrame:
    return cells.groupBy(F.col("t0").alias("t")).agg(F.countDistinct("object_id").alias("alive"))


def functions_per_object(cells: DataFrame) -> DataFrame:
    """Movement functions under step motion: stretches of cells with one extent."""
    order = W.partitionBy("object_id").orderBy("cell_no")
    now = F.struct(*EXTENT)
    return cells.withColumn("new", F.when(F.lag(now).over(order).isNull() | (F.lag(now).over(order) != now), 1).otherwise(0)).groupBy("object_id").agg(F.sum("new").alias("n_functions"))


def archive_stats(cells: DataFrame) -> DataFrame:
    """One row: objects, cells, functions, mean lifetime and alive per instant in hundredths."""
    life = lifetimes(cells).agg(F.count("*").alias("objects"), F.sum("n_cells").alias("cells"), F.expr("sum(t_death - t_birth) * 100 div count(*)").alias("mean_lifetime_x100"))
    alive = alive_per_instant(cells).agg(F.expr("sum(alive) * 100 div count(*)").alias("mean_alive_x100"))
    functions = functions_per_object(cells).agg(F.sum("n_functions").alias("functions"), F.expr("sum(n_functions) * 100 div count(*)").alias("functions_per_object_x100"))
    return life.crossJoin(F.broadcast(alive)).crossJoin(F.broadcast(functions))  # one row each
