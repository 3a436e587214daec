"""Historical queries over box tables: range at an instant or over an interval, nearest neighbours, verification.

Queries are (query_id, qx_lo, qx_hi, qy_lo, qy_hi, q1, q2), closed in space and time. Boxes and queries
meet on keys of time slab and space tile; a pair is kept only in the key that owns it (the greater of
the two lower corners), so no pair is made twice and no distinct is needed.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import boxes as B

SLAB, TILE = 16, 2500
#: Groups that sweep an instant's cells for pairs, and pairs that are sent on together.
COPRESENT_PARTS, COPRESENT_ROWS = 2, 1 << 17


def make_queries(spark: SparkSession, n: int, length: int, side: int = 1000, universe: int = 10_000, instants: int = 120, varied: bool = False, t_from: int = 0) -> DataFrame:
    """n queries by integer arithmetic on the id, alike in every engine; `varied` lengths go from 1 to `length`."""
    q = spark.range(n).withColumnRenamed("id", "query_id")
    x = F.expr(f"(query_id * 7919 + 13) % {universe - side}")
    y = F.expr(f"(query_id * 104729 + 71) % {universe - side}")
    span = F.expr(f"1 + query_id % {length}") if varied else F.lit(length)
    t = F.expr(f"{t_from} + (query_id * 31 + 7) % {max(1, instants - length)}")
    return q.select("query_id", x.alias("qx_lo"), (x + side).alias("qx_hi"), y.alias("qy_lo"), (y + side).alias("qy_hi"), t.cast("int").alias("q1"), (t + span - 1).cast("int").alias("q2"))


def _keys(lo: str, hi: str, size: int) -> F.Column:
    return F.sequence(F.expr(f"floor({lo} / {size})").cast("bigint"), F.expr(f"floor({hi} / {size})").cast("bigint"))


def _tiled(df: DataFrame, t0: str, t1: str, x_lo: str, x_hi: str, y_lo: str, y_hi: str, slab: int, tile: int) -> DataFrame:
    out = df.withColumn("ks", F.explode(_keys(t0, t1, slab)))
    out = out.withColumn("kx", F.explode(_keys(x_lo, x_hi, tile)))
    return out.withColumn("ky", F.explode(_keys(y_lo, y_hi, tile)))


def _owned(slab: int, tile: int) -> F.Column:
    return (F.col("ks") == F.floor(F.greatest("t0", "q1") / slab)) & (F.col("kx") == F.floor(F.greatest("x_lo", "qx_lo") / tile)) & (F.col("ky") == F.floor(F.greatest("y_lo", "qy_lo") / tile))


def range_pairs(boxes: DataFrame, queries: DataFrame, slab: int = SLAB, tile: int = TILE) -> DataFrame:
    """Every (query, box) that meet, once."""
    left = _tiled(boxes.withColumn("__end", F.col("t1") - 1), "t0", "__end", "x_lo", "x_hi", "y_lo", "y_hi", slab, tile)
    right = _tiled(queries, "q1", "q2", "qx_lo", "qx_hi", "qy_lo", "qy_hi", slab, tile)
    return left.join(right, ["ks", "kx", "ky"]).where(B.meets("", "") & _owned(slab, tile)).drop("ks", "kx", "ky", "__end")


def range_query(boxes: DataFrame, queries: DataFrame, slab: int = SLAB, tile: int = TILE) -> DataFrame:
    """(query_id, object_id, definite): candidates of each query; definite where a box lies inside the query."""
    pairs = range_pairs(boxes, queries, slab, tile)
    return pairs.groupBy("query_id", "object_id").agg(F.max(B.contained_in("", "")).alias("definite"))


def range_brute(cells: DataFrame, queries: DataFrame) -> DataFrame:
    """The exact answers, by testing every cell against every query (small inputs: a nested loop)."""
    return cells.crossJoin(F.broadcast(queries)).where(B.meets("", "")).select("query_id", "object_id").distinct()


def verify(candidates: DataFrame, cells: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, object_id, answer): definite candidates need no fetch; the others meet their object's cells."""
    open_ = candidates.where(~F.col("definite")).join(queries, "query_id")
    hits = open_.join(cells, "object_id").where(B.meets("", "")).select("query_id", "object_id").distinct().withColumn("hit", F.lit(True))
    joined = candidates.join(hits, ["query_id", "object_id"], "left")
    return joined.select("query_id", "object_id", (F.col("definite") | F.coalesce("hit", F.lit(False))).alias("answer"))


def verify_counts(candidates: DataFrame, cells: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, candidates, definite, answers, false_hits)."""
    told = candidates.join(verify(candidates, cells, queries), ["query_id", "object_id"])
    one = lambda c: F.sum(F.when(c, 1).otherwise(0))
    return told.groupBy("query_id").agg(F.count("*").alias("candidates"), one(F.col("definite")).alias("definite"), one(F.col("answer")).alias("answers"), one(~F.col("answer")).alias("false_hits"))


def nearest(boxes: DataFrame, cells: DataFrame, points: DataFrame, k: int = 1) -> DataFrame:
    """(point_id, rank, object_id, distance2): the k objects nearest to (px, py) at instant pt.

    Boxes alive at the instant meet the points by time slab; the k-th least greatest distance bounds the
    rest, and only objects whose least distance is within it fetch their cell. Ties go to the smaller id.
    """
    slabs = boxes.withColumn("__end", F.col("t1") - 1).withColumn("ks", F.explode(_keys("t0", "__end", SLAB)))
    at = slabs.join(points.withColumn("ks", F.expr(f"floor(pt / {SLAB})").cast("bigint")), "ks").where(B.alive_at(F.col("pt")))
    px, py = F.col("px"), F.col("py")
    near = at.select("point_id", "px", "py", "pt", "object_id", B.min_distance2(px, py).alias("least"), B.max_distance2(px, py).alias("most"))
    # k least bounds of a point: partial lists of k, not a sort of all boxes
    by_point = W.partitionBy("point_id").orderBy("most", "object_id")
    bound = near.withColumn("r", F.row_number().over(by_point)).where(F.col("r") == k).select("point_id", F.col("most").alias("bound"))
    kept = near.join(bound, "point_id", "left").where(F.col("bound").isNull() | (F.col("least") <= F.col("bound")))
    own = kept.select("point_id", "px", "py", "pt", "object_id").join(cells, "object_id").where(B.alive_at(F.col("pt")))
    exact = own.select("point_id", "object_id", B.min_distance2(px, py).alias("distance2"))
    order = W.partitionBy("point_id").orderBy("distance2", "object_id")
    return exact.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("point_id", "rank", "object_id", "distance2")


def position_as_of(samples: DataFrame, points: DataFrame) -> DataFrame:
    """(object_id, at_t, x, y): the last sample of each object at or before an instant (column at_t); none before its first."""
    both = samples.select("object_id", "t", "at", "seq", "x_lo", "y_lo").join(F.broadcast(points.select("at_t")), F.col("t") <= F.col("at_t"))  # few instants
    last = both.groupBy("object_id", "at_t").agg(F.max_by(F.struct("x_lo", "y_lo"), F.struct("t", "at", "seq")).alias("p"))
    return last.select("object_id", "at_t", F.col("p.x_lo").alias("x"), F.col("p.y_lo").alias("y"))


def _met(group: pa.RecordBatch, part: int):
    """Pairs (a, b), a < b, of cells of an instant that meet: those of every COPRESENT_PARTS-th cell by x_lo with the cells after it."""
    own, x_lo, x_hi, y_lo, y_hi = (group.column(c).to_numpy() for c in ("object_id", "x_lo", "x_hi", "y_lo", "y_hi"))
    order = np.lexsort((y_hi, y_lo, x_hi, own, x_lo))
    own, x_lo, x_hi, y_lo, y_hi = (v[order] for v in (own, x_lo, x_hi, y_lo, y_hi))
    upto = np.searchsorted(x_lo, x_hi, "right")
    again = len(np.unique(own)) < len(own)
    a, b, held = [], [], 0
    for i in range(part, len(own), COPRESENT_PARTS):
        others = slice(i + 1, int(upto[i]))
        met = (y_lo[others] <= y_hi[i]) & (y_hi[others] >= y_lo[i])
        if again:
            met &= own[others] != own[i]
        found = own[others][met]
        a.append(np.minimum(found, own[i]))
        b.append(np.maximum(found, own[i]))
        held += len(found)
        if held >= COPRESENT_ROWS:
            yield np.concatenate(a), np.concatenate(b)
            a, b, held = [], [], 0
    if held:
        yield np.concatenate(a), np.concatenate(b)


def copresent(cells: DataFrame, tile: int) -> DataFrame:
    """(t, a, b): objects whose cells of one instant meet, a < b, each pair once.

    The cells of an instant are dealt to COPRESENT_PARTS groups and swept by x there; a group holds its cells, never its
    pairs. Each cell is shuffled so many times however far it reaches, so `tile` has no part in it any more.
    """
    put = cells.dropna(subset=["t0", "object_id", "x_lo", "x_hi", "y_lo", "y_hi"])  # what is not known meets nothing
    put = put.select(F.col("t0").alias("t"), F.explode(F.sequence(F.lit(0), F.lit(COPRESENT_PARTS - 1))).alias("part"), "object_id", "x_lo", "x_hi", "y_lo", "y_hi")
    kind = put.schema["t"].dataType.simpleString()

    def told(group: list[pa.RecordBatch]):
        whole = pa.Table.from_batches(group).combine_chunks().to_batches()[0]
        t, part = whole.column("t")[0], whole.column("part")[0].as_py()
        for a, b in _met(whole, part):
            for lo in range(0, len(a), COPRESENT_ROWS):
                rows = pa.array(a[lo : lo + COPRESENT_ROWS]), pa.array(b[lo : lo + COPRESENT_ROWS])
                yield pa.RecordBatch.from_arrays([pa.repeat(t, len(rows[0])), *rows], ["t", "a", "b"])

    def run(batches):
        now, group = None, []
        for batch in batches:
            t, part = batch.column("t").to_numpy(), batch.column("part").to_numpy()
            edge = np.flatnonzero(np.r_[True, (t[1:] != t[:-1]) | (part[1:] != part[:-1]), True]).tolist() if batch.num_rows else []
            for lo, hi in zip(edge[:-1], edge[1:], strict=True):
                if group and (t[lo], part[lo]) != now:
                    yield from told(group)
                    group = []
                now = t[lo], part[lo]
                group.append(batch.slice(lo, hi - lo))
        if group:
            yield from told(group)

    n = int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return put.repartition(n, "t", "part").sortWithinPartitions("t", "part").mapInArrow(run, f"t {kind}, a bigint, b bigint")


def to_updates(boxes: DataFrame) -> DataFrame:
    """(t, op, object_id, piece_no, extent): 2K updates; at equal times deletes (op 0) stand before inserts (op 1)."""
    extent = ["x_lo", "x_hi", "y_lo", "y_hi"]
    births = boxes.select(F.col("t0").alias("t"), F.lit(1).alias("op"), "object_id", "piece_no", *extent)
    deaths = boxes.select(F.col("t1").alias("t"), F.lit(0).alias("op"), "object_id", "piece_no", *extent)
    return births.unionByName(deaths)
