"""Splitting an object into k time-consecutive boxes of little total volume: exact and greedy.

Cells are dealt by object and sorted once; each task streams whole objects through a numpy kernel. A
kernel sees lower and upper bounds of shape (dimensions, cells) and the weighted duration of each cell,
so extents, any number of dimensions and intervals of interest need no other code. A hull's volume is
its area times the sum of durations. Ties: the smallest cut of the exact method, the leftmost pair of the
greedy one. Budgets above the number of cells mean one box a cell.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import boxes as B
from .represent import hull_aggregates, with_piece

_FAR = np.int64(1) << 62
SPLITS = "object_id bigint, curve array<bigint>, cuts array<array<int>>, nested array<int>"


def _fits(lo: np.ndarray, hi: np.ndarray, span: np.ndarray) -> None:
    """Volumes are 64-bit: the whole object's must be below _FAR, or the archive needs a coarser lattice."""
    size = int(span.sum())
    for a, b in zip(lo.min(1).tolist(), hi.max(1).tolist(), strict=True):
        size *= b - a
    if size >= _FAR:
        raise OverflowError("an object's volume needs more than 62 bits: normalise the archive first")


def optimal_kernel(lo: np.ndarray, hi: np.ndarray, span: np.ndarray, k_max: int) -> tuple[list[int], list[list[int]], None]:
    """Least volumes V_1..V_k and the first cells of the pieces that reach them; O(n * n * k) vectorised over cuts."""
    _fits(lo, hi, span)
    n = lo.shape[1]
    k = min(k_max, n)
    best = np.full((k + 1, n + 1), _FAR, np.int64)
    best[0, 0] = 0
    back = np.zeros((k + 1, n + 1), np.int32)
    upto = np.concatenate([[0], np.cumsum(span)])
    for i in range(1, n + 1):
        low = np.minimum.accumulate(lo[:, i - 1 :: -1], axis=1)[:, ::-1] if i > 1 else lo[:, :1]
        high = np.maximum.accumulate(hi[:, i - 1 :: -1], axis=1)[:, ::-1] if i > 1 else hi[:, :1]
        cost = np.prod(high - low, axis=0) * (upto[i] - upto[:i])
        total = np.minimum(best[:-1, :i], _FAR - cost) + cost
        at = total.argmin(1)
        back[1:, i] = at
        best[1:, i] = total[np.arange(k), at]
    cuts = []
    for pieces in range(1, k + 1):
        i, own = n, []
        for level in range(pieces, 0, -1):
            i = int(back[level, i])
            own.append(i)
        cuts.append(own[::-1])
    return [int(v) for v in best[1:, n]], cuts, None


def nested_cuts(nested: list[int], k: int) -> list[int]:
    """First cells of k pieces, from the order in which they appear as pieces grow."""
    return sorted(nested[:k])


def greedy_kernel(lo: np.ndarray, hi: np.ndarray, span: np.ndarray, k_max: int | None) -> tuple[list[int], None, list[int]]:
    """The nested curve of bottom-up merging, always the adjacent pair that adds least volume; O(n log n) time, O(n) memory.

    (V_1..V_k, None, first cells of pieces): k pieces begin at the first k of these. k_max None means all cells.
    """
    _fits(lo, hi, span)
    n = lo.shape[1]
    k_max = n if k_max is None else k_max
    low, high, length = [list(map(int, c)) for c in lo.T], [list(map(int, c)) for c in hi.T], list(map(int, span))
    after, before, version = list(range(1, n + 1)), list(range(-1, n - 1)), [0] * n

    def size(a, b, d):
        v = d
        for p, q in zip(a, b, strict=True):
            v *= q - p
        return v

    vol = [size(low[i], high[i], length[i]) for i in range(n)]

    def joined(i, j):
        a, b = [min(p) for p in zip(low[i], low[j], strict=True)], [max(p) for p in zip(high[i], high[j], strict=True)]
        return a, b, size(a, b, length[i] + length[j])

    def entry(i, j):
        return joined(i, j)[2] - vol[i] - vol[j], i, j, version[i], version[j]

    heap = [entry(i, i + 1) for i in range(n - 1)]
    heapq.heapify(heap)
    total, alive = sum(vol), n
    curve, gone = [total], []
    while alive > 1:
        gain, i, j, vi, vj = heapq.heappop(heap)
        if version[i] != vi or version[j] != vj or vol[i] is None or vol[j] is None:
            continue
        low[i], high[i], merged = joined(i, j)
        total += gain
        vol[i], vol[j] = merged, None
        length[i] += length[j]
        version[i] += 1
        after[i] = after[j]
        if after[i] < n:
            before[after[i]] = i
            heapq.heappush(heap, entry(i, after[i]))
        if before[i] >= 0:
            heapq.heappush(heap, entry(before[i], i))
        gone.append(j)
        alive -= 1
        curve.append(total)
    k = min(k_max, n)
    return curve[::-1][:k], None, [0, *gone[::-1]][:k]


def per_object(cells: DataFrame, kernel: Callable, out: str, schema: pa.Schema) -> DataFrame:
    """kernel(lo, hi, span) -> columns, for each object of cells (object_id, cell_no, span, lo, hi arrays)."""

    def objects(batches):
        held = None
        for batch in batches:
            t = pa.Table.from_batches([batch])
            held = t if held is None else pa.concat_tables([held, t])
            ids = held["object_id"].to_numpy()
            last = int(np.searchsorted(ids != ids[-1], False, "left")) if len(ids) and ids[0] == ids[-1] else int(np.flatnonzero(ids != ids[-1])[-1] + 1) if len(ids) else 0
            if last:
                yield from split(held.slice(0, last))
                held = held.slice(last)
        if held is not None and len(held):
            yield from split(held)

    def split(t):
        t = t.combine_chunks()
        ids = t["object_id"].to_numpy()
        dims = len(t["lo"][0])
        lo, hi = (t[c].combine_chunks().flatten().to_numpy().reshape(-1, dims).T for c in ("lo", "hi"))
        span = t["span"].to_numpy()
        edge = np.flatnonzero(np.r_[True, ids[1:] != ids[:-1], True])
        for a, b in zip(edge[:-1], edge[1:], strict=True):
            yield int(ids[a]), kernel(lo[:, a:b], hi[:, a:b], span[a:b])

    def run(batches):
        rows = []
        for object_id, result in objects(batches):
            rows.append((object_id, *result))
            if len(rows) >= 500:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)
                rows = []
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    n = int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return cells.repartition(n, "object_id").sortWithinPartitions("object_id", "cell_no").mapInArrow(run, out)


_SCHEMA = pa.schema([("object_id", pa.int64()), ("curve", pa.list_(pa.int64())), ("cuts", pa.list_(pa.list_(pa.int32()))), ("nested", pa.list_(pa.int32()))])


def _shaped(cells: DataFrame) -> DataFrame:
    span = F.col("span") if "span" in cells.columns else B.duration()
    lo, hi = ("lo", "hi") if "lo" in cells.columns else (F.array("x_lo", "y_lo").alias("lo"), F.array("x_hi", "y_hi").alias("hi"))
    return cells.select(F.col("object_id").cast("bigint").alias("object_id"), F.col("cell_no").cast("bigint").alias("cell_no"), span.cast("bigint").alias("span"), lo, hi)


def weigh(cells: DataFrame, intervals: list[tuple[int, int]]) -> DataFrame:
    """Column span: the part of each cell's duration inside the half-open intervals, so volume counts there alone."""
    inside = sum((F.greatest(F.lit(0), F.least("t1", F.lit(b)) - F.greatest("t0", F.lit(a))) for a, b in intervals), F.lit(0))
    return cells.withColumn("span", inside.cast("bigint"))


def split_optimal(cells: DataFrame, k_max: int, interest: list[tuple[int, int]] | None = None) -> DataFrame:
    """(object_id, curve V_1.., cuts) by dynamic programming; k_max bounds the pieces of an object."""
    made = _shaped(weigh(cells, interest) if interest else cells)
    return per_object(made, lambda lo, hi, span: optimal_kernel(lo, hi, span, k_max), SPLITS, _SCHEMA)


def split_greedy(cells: DataFrame, k_max: int | None = None, interest: list[tuple[int, int]] | None = None) -> DataFrame:
    """(object_id, curve, nested) by merging: the cuts for k are the first k of nested; k_max None bounds no object."""
    made = _shaped(weigh(cells, interest) if interest else cells)
    return per_object(made, lambda lo, hi, span: greedy_kernel(lo, hi, span, k_max), SPLITS, _SCHEMA)


def split_optimal_sql(cells: DataFrame, k: int) -> DataFrame:
    """The same recurrence in relational form, for short objects: (object_id, k, volume) for 1..k."""
    a, b = cells.select("object_id", F.col("cell_no").alias("j"), F.col("t0").alias("start")), cells.withColumn("i", F.col("cell_no") + 1)
    from pyspark.sql import Window as W

    w = W.partitionBy("object_id", "j").orderBy("i")
    pairs = a.join(b, "object_id").where("i > j")
    spread = [F.max(f"{c}_hi").over(w) - F.min(f"{c}_lo").over(w) for c in "xy"]
    one = pairs.select("object_id", "j", "i", (spread[0] * spread[1] * (F.col("t1") - F.col("start"))).cast("bigint").alias("v"))
    level = one.where("j = 0").select("object_id", "i", "v")
    ends = cells.groupBy("object_id").agg((F.max("cell_no") + 1).alias("n"))
    out = []
    for pieces in range(1, k + 1):
        if pieces > 1:
            left = level.select("object_id", F.col("i").alias("j"), F.col("v").alias("u"))
            level = left.join(one, ["object_id", "j"]).groupBy("object_id", "i").agg(F.min(F.col("u") + F.col("v")).alias("v"))
        out.append(level.join(ends, "object_id").where("i = n").select("object_id", F.lit(pieces).alias("k"), F.col("v").alias("volume")))
    whole = out[0]
    for x in out[1:]:
        whole = whole.unionByName(x)
    return whole


def curve_rows(splits: DataFrame) -> DataFrame:
    """(object_id, k, volume)."""
    return splits.select("object_id", F.posexplode("curve").alias("p", "volume")).select("object_id", (F.col("p") + 1).alias("k"), "volume")


def materialise(cells: DataFrame, splits: DataFrame, assignment: DataFrame) -> DataFrame:
    """Boxes of the assignment (object_id, k): each cell finds its piece among the cuts for k; one join and one aggregation."""
    chosen = splits.join(assignment, "object_id").select("object_id", F.coalesce(F.element_at("cuts", F.least("k", F.size("curve")).cast("int")), F.slice("nested", F.lit(1), F.least("k", F.size("curve")).cast("int"))).alias("cut"))
    piece = F.size(F.filter("cut", lambda c: c <= F.col("cell_no"))) - 1
    return with_piece(cells.join(chosen, "object_id").withColumn("piece_no", piece).groupBy("object_id", "piece_no").agg(*hull_aggregates()))
