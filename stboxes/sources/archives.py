"""Archives on the given tables: samples of moving objects, and their cells.

A sample table has object_id, t (an instant), seq columns that order samples, and an extent x_lo, x_hi,
y_lo, y_hi (a point where both ends agree). A cell is the extent of an object over one instant. Under
step motion it is the hull of the position on entering the instant and of the samples in it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .tables import read_table

UNIVERSE = 10_000
EXTENT = ("x_lo", "x_hi", "y_lo", "y_hi")


def to_instants(df: DataFrame, ts: str, origin: str, step_micros: int) -> DataFrame:
    """Column t: whole steps since origin. Timestamps before it are not expected."""
    micros = F.unix_micros(F.col(ts).cast("timestamp")) - F.unix_micros(F.lit(origin).cast("timestamp"))
    return df.withColumn("__m", micros).withColumn("t", F.expr(f"cast(__m div {step_micros} as int)")).drop("__m")


def to_instants_per_object(df: DataFrame, step: str = "step") -> DataFrame:
    """A coarser instant for each object: t div its own step (agile objects keep fine steps)."""
    return df.withColumn("t", F.expr(f"cast(t div {step} as int)"))


def normalise(samples: DataFrame, universe: int = UNIVERSE) -> DataFrame:
    """Extents on the integer lattice [0, universe], from the least and greatest of the whole archive."""
    ends = samples.agg(F.min("x_lo").alias("a"), F.max("x_hi").alias("b"), F.min("y_lo").alias("c"), F.max("y_hi").alias("d"))
    both = samples.crossJoin(F.broadcast(ends))  # one row
    scaled = {c: F.expr(f"case when {hi} = {lo} then 0L else ({c} - {lo}) * {universe}L div ({hi} - {lo}) end") for c, lo, hi in (("x_lo", "a", "b"), ("x_hi", "a", "b"), ("y_lo", "c", "d"), ("y_hi", "c", "d"))}
    return both.withColumns(scaled).drop("a", "b", "c", "d")


def walk_samples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running sums of two signed steps of every event of a user, by six hours."""
    events = to_instants(read_table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "value", "props"), "ts", "2024-01-01 00:00:00", 6 * 3600 * 10**6)
    order = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, 0)
    step_x = F.round(F.col("value") * 100).cast("bigint") - 5000
    step_y = 2 * F.get_json_object("props", "$.k").cast("bigint") - 99
    walked = events.select("user_id", "t", "ts", "event_id", F.sum(step_x).over(order).alias("x"), F.sum(step_y).over(order).alias("y"))
    return normalise(walked.select(F.col("user_id").alias("object_id"), "t", F.col("ts").cast("timestamp").alias("at"), F.col("event_id").alias("seq"), F.col("x").alias("x_lo"), F.col("x").alias("x_hi"), F.col("y").alias("y_lo"), F.col("y").alias("y_hi")))


def customer_samples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders of a customer: price and total quantity, by 30 days; an order without lines has quantity 0."""
    orders = to_instants(read_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice", "o_orderdate"), "o_orderdate", "1995-01-01 00:00:00", 30 * 86400 * 10**6)
    lines = read_table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.sum("l_quantity").cast("bigint").alias("q"))
    both = orders.join(lines, orders.o_orderkey == lines.l_orderkey, "left")
    x, y = F.expr("cast(round(o_totalprice * 100) as bigint) div 10000"), F.coalesce("q", F.lit(0)).cast("bigint")
    return both.select(F.col("o_custkey").alias("object_id"), "t", F.col("o_orderdate").cast("timestamp").alias("at"), F.col("o_orderkey").alias("seq"), x.alias("x_lo"), x.alias("x_hi"), y.alias("y_lo"), y.alias("y_hi"))


def conversation_samples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns of a conversation: length and number of space-separated words."""
    turns = read_table(spark, sf_dir, "conversations")
    x, y = F.coalesce(F.length("text"), F.lit(0)).cast("bigint"), F.coalesce(F.size(F.split("text", " ")), F.lit(0)).cast("bigint")
    return turns.select(F.col("conv_id").alias("object_id"), F.col("turn").cast("int").alias("t"), F.lit(0).alias("at"), F.col("turn").alias("seq"), x.alias("x_lo"), x.alias("x_hi"), y.alias("y_lo"), y.alias("y_hi"))


def to_cells(samples: DataFrame, motion: str = "step") -> DataFrame:
    """Cells of samples under `step` motion (hull with the entry position) or `extent` (the samples' hull alone).

    One shuffle by object: samples of an instant are combined, the last position is carried on, and
    instants without samples are filled by a sequence. Objects live from their first instant to one past
    their last.
    """
    last = F.max_by(F.struct(*EXTENT), F.struct("at", "seq")) if motion == "step" else F.struct(F.min("x_lo").alias("x_lo"), F.max("x_hi").alias("x_hi"), F.min("y_lo").alias("y_lo"), F.max("y_hi").alias("y_hi"))
    by = samples.groupBy("object_id", "t").agg(F.min("x_lo").alias("x_lo"), F.max("x_hi").alias("x_hi"), F.min("y_lo").alias("y_lo"), F.max("y_hi").alias("y_hi"), last.alias("last"))
    order = W.partitionBy("object_id").orderBy("t")
    seen = by.withColumns({"entry": F.lag("last").over(order), "next_t": F.coalesce(F.lead("t").over(order), F.col("t") + 1), "birth": F.min("t").over(W.partitionBy("object_id"))})
    if motion == "step":
        seen = seen.withColumns({c: (F.least if c.endswith("lo") else F.greatest)(c, f"entry.{c}") for c in EXTENT})
    each = seen.withColumn("tt", F.explode(F.sequence("t", F.col("next_t") - 1)))
    filled = {c: F.when(F.col("tt") == F.col("t"), F.col(c)).otherwise(F.col(f"last.{c}")) for c in EXTENT}
    return each.select("object_id", (F.col("tt") - F.col("birth")).alias("cell_no"), F.col("tt").alias("t0"), (F.col("tt") + 1).alias("t1"), *(v.alias(c) for c, v in filled.items()))


def region_samples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines of a supplier by month: ranges of quantity and price."""
    lines = read_table(spark, sf_dir, "lineitem").select("l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice")
    month = (F.year("l_shipdate") - 1995) * 12 + F.month("l_shipdate") - 1
    x, y = F.col("l_quantity").cast("bigint"), F.expr("cast(round(l_extendedprice * 100) as bigint) div 1000")
    return lines.select(F.col("l_suppkey").alias("object_id"), month.cast("int").alias("t"), F.lit(0).alias("at"), F.lit(0).alias("seq"), x.alias("x_lo"), x.alias("x_hi"), y.alias("y_lo"), y.alias("y_hi"))


def cells_of(spark: SparkSession, sf_dir: str, archive: str) -> DataFrame:
    """Cells of archive walk, customers, regions or conversations."""
    made = {"walk": walk_samples, "customers": customer_samples, "regions": region_samples, "conversations": conversation_samples}[archive](spark, sf_dir)
    return to_cells(made, "extent" if archive == "regions" else "step")


def dims_cells(spark: SparkSession, sf_dir: str, dims: int = 3, scale: int = 1000) -> DataFrame:
    """Vectors of a label as instants of one object in `dims` dimensions: (object_id, cell_no, t0, t1, lo, hi)."""
    vectors = read_table(spark, sf_dir, "embeddings")
    order = W.partitionBy("label").orderBy("vec_id")
    place = F.transform(F.slice("embedding", 1, dims), lambda v: F.floor(v.cast("double") * scale).cast("bigint"))
    cells = vectors.select(F.col("label").cast("bigint").alias("object_id"), (F.row_number().over(order) - 1).alias("cell_no"), place.alias("lo"))
    return cells.select("object_id", "cell_no", F.col("cell_no").alias("t0"), (F.col("cell_no") + 1).alias("t1"), "lo", F.col("lo").alias("hi"))


def static_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as points that live one instant: zero volume, for the candidate filter."""
    docs = read_table(spark, sf_dir, "documents")
    x, y = F.col("n_chars").cast("bigint"), F.coalesce(F.size(F.split("text", " ")), F.lit(0)).cast("bigint")
    return docs.select(F.col("doc_id").alias("object_id"), F.lit(0).alias("cell_no"), F.lit(0).alias("t0"), F.lit(1).alias("t1"), x.alias("x_lo"), x.alias("x_hi"), y.alias("y_lo"), y.alias("y_hi"))
