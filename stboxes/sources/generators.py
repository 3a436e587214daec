"""Seeded archives in the shape of the three synthetic data sets: road, city, and movement towards goals.

All are arithmetic on spark.range with a hash of (id, step, seed), so any partitioning gives the same rows. They
give movement functions (object_id, seg_no, t0, t1, cx, cy), linear or of degree 2, for represent.segment_cells,
and stand in for benchmarks only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators.represent import to_segments

UNIVERSE, BLOCK = 10_000, 500


def _draw(seed: int, *what, mod: int) -> Column:
    return F.pmod(F.xxhash64(*what, F.lit(seed)), F.lit(mod)).cast("bigint")


def _samples(df: DataFrame) -> DataFrame:
    """Points as samples, reflected at the edges of the universe."""

    def folded(c: str) -> Column:
        turn = F.pmod(F.col(c).cast("bigint"), F.lit(2 * UNIVERSE).cast("bigint"))
        return F.least(turn, F.lit(2 * UNIVERSE).cast("bigint") - turn)

    return df.select("object_id", F.col("t").cast("int").alias("t"), F.lit(0).alias("at"), F.lit(0).alias("seq"), folded("x").alias("x_lo"), folded("x").alias("x_hi"), folded("y").alias("y_lo"), folded("y").alias("y_hi"))


def gen_road(spark: SparkSession, n: int, instants: int = 100, seed: int = 1) -> DataFrame:
    """Objects on a grid of roads: a block of BLOCK units takes an object 3 to 6 instants; at each crossing it goes on, or turns by chance."""
    base = spark.range(n).withColumnRenamed("id", "object_id").withColumn("pace", 3 + _draw(seed, "object_id", mod=4))
    legs = base.withColumn("leg", F.explode(F.sequence(F.lit(0).cast("bigint"), F.expr(f"{instants - 1} div pace"))))
    order = W.partitionBy("object_id").orderBy("leg").rowsBetween(W.unboundedPreceding, 0)
    turn = F.element_at(F.array(F.lit(0), F.lit(0), F.lit(1), F.lit(3)), (1 + _draw(seed + 1, "object_id", "leg", mod=4)).cast("int"))
    headed = legs.withColumn("way", F.pmod(_draw(seed + 2, "object_id", mod=4) + F.sum(turn).over(order), F.lit(4)))
    go = F.when(F.col("leg") == 0, 0).otherwise(BLOCK)
    dx, dy = (F.when(F.col("way") == a, go).when(F.col("way") == a + 2, -go).otherwise(0) for a in (0, 1))
    start = lambda s: BLOCK * (4 + _draw(seed + s, "object_id", mod=12))
    moved = headed.withColumns({"x": start(3) + F.sum(dx).over(order), "y": start(4) + F.sum(dy).over(order), "t": F.col("leg") * F.col("pace")})
    return to_segments(_samples(moved))


def gen_city(spark: SparkSession, n: int, instants: int = 100, seed: int = 2, classes: int = 10) -> DataFrame:
    """Objects of ten classes of speed: a third are there from the start, the others arrive evenly; they move anew at every instant and leave, after 55 instants on average."""
    base = spark.range(n).withColumnRenamed("id", "object_id")
    late = n - n // 3
    born = F.when(F.col("object_id") < n // 3, 0).otherwise(F.expr(f"(object_id - {n // 3}) * {max(1, instants - 45)} div {max(1, late)}"))
    base = base.withColumn("born", born).withColumn("died", F.least(F.lit(instants), F.col("born") + 30 + _draw(seed + 2, "object_id", mod=51)))
    base = base.withColumn("t", F.explode(F.sequence("born", "died")))
    speed = 5 + 8 * F.pmod(F.col("object_id"), F.lit(classes))
    order = W.partitionBy("object_id").orderBy("t").rowsBetween(W.unboundedPreceding, 0)
    step = lambda s: (_draw(seed + s, "object_id", "t", mod=201) - 100) * speed / 100 + (_draw(seed + s + 9, "object_id", mod=201) - 100) * speed / 100
    moved = base.withColumns({c: (_draw(seed + 5 + i, "object_id", mod=10_001) + F.sum(step(i + 3)).over(order)).cast("bigint") for i, c in enumerate("xy")})
    return to_segments(_samples(moved))


def gen_goals(spark: SparkSession, n: int, instants: int = 100, seed: int = 3) -> DataFrame:
    """Objects from a skewed start to one of five goals of fixed chances, which they keep: curved functions of degree 2, a new one about every 30 instants."""
    goals = ((2000, 2000, 40), (8000, 2500, 65), (5000, 5000, 80), (2500, 8500, 92), (9000, 9000, 100))
    base = spark.range(n).withColumnRenamed("id", "object_id").withColumn("step", 25 + _draw(seed + 20, "object_id", mod=21))
    legs = base.withColumn("seg_no", F.explode(F.sequence(F.lit(0).cast("bigint"), F.expr(f"({instants} - 1) div step"))))
    legs = legs.withColumns({"t0": (F.col("seg_no") * F.col("step")).cast("int"), "t1": F.least(F.lit(instants), (F.col("seg_no") + 1) * F.col("step")).cast("int")})
    chance = _draw(seed, "object_id", mod=100)

    def goal(axis: int) -> Column:
        pick = F.lit(goals[-1][axis])
        for g in goals[-2::-1]:
            pick = F.when(chance < g[2], g[axis]).otherwise(pick)
        return pick + _draw(seed + 1 + axis, "object_id", mod=801) - 400

    def at(t: Column, axis: int) -> Column:
        """Place on the way at an instant: the share of the way that has passed, some units to the side."""
        start = 500 + _draw(seed + 11 + 2 * axis, "object_id", mod=91) * _draw(seed + 12 + 2 * axis, "object_id", mod=100)
        aside = F.when((t > 0) & (t < instants), _draw(seed + 30 + axis, "object_id", t, mod=401) - 200).otherwise(0)
        return F.floor(start + (goal(axis) - start) * t / instants).cast("bigint") + aside

    def function(axis: int) -> Column:
        bend = _draw(seed + 40 + axis, "object_id", "seg_no", mod=601) - 300
        return F.array(at(F.col("t0"), axis), at(F.col("t1"), axis) - at(F.col("t0"), axis) - bend, bend)

    return legs.select("object_id", F.col("seg_no").cast("int").alias("seg_no"), "t0", "t1", function(0).alias("cx"), function(1).alias("cy"))


def function_ends(functions: DataFrame) -> DataFrame:
    """Samples (object_id, t, at, seq, extents) where functions begin, and where the last of an object ends."""
    whole = lambda c: F.aggregate(c, F.lit(0).cast("bigint"), lambda a, v: a + v)
    begins = functions.select("object_id", F.col("t0").alias("t"), F.col("cx")[0].alias("x"), F.col("cy")[0].alias("y"))
    last = functions.groupBy("object_id").agg(F.max_by(F.struct(F.col("t1").alias("t"), whole("cx").alias("x"), whole("cy").alias("y")), "t1").alias("p"))
    points = begins.unionByName(last.select("object_id", "p.*"))
    return points.select("object_id", "t", F.lit(0).alias("at"), F.lit(0).alias("seq"), F.col("x").alias("x_lo"), F.col("x").alias("x_hi"), F.col("y").alias("y_lo"), F.col("y").alias("y_hi"))
