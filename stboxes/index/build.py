"""Trees as tables: a tree for each shard of a box table, its pages as rows, and page accesses of queries.

A page is (shard, page, level, root_from, root_to, entries of (ref, piece, t0, t1, x_lo, x_hi, y_lo, y_hi)); roots have
the time range in which they are the root, and open ends are the largest int. An entry of a leaf refers to an
object and a piece, one of an inner page to a page (piece is null). Shards are tiles of space, by the lower
corner of each box, and a shard should fit in a task; a query reads nothing of shards it does not meet.
"""

from __future__ import annotations

import random
from collections import OrderedDict

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .compiled import kernel, map_partitions
from .mvtree import MvTree
from .rtree import RStarTree, pack

FOREVER = 2**31 - 1
ENTRY = "struct<ref:bigint,piece:int,t0:int,t1:int,x_lo:bigint,x_hi:bigint,y_lo:bigint,y_hi:bigint>"
_SEARCHED = ("ref", "t0", "t1", "x_lo", "x_hi", "y_lo", "y_hi")
PAGES = f"shard int, page bigint, level int, root_from int, root_to int, entries array<{ENTRY}>"


def entries_in(page_bytes: int = 4096, entry_bytes: int = 56) -> int:
    """Records of a page: six numbers and an id."""
    return page_bytes // entry_bytes


def sharded(boxes: DataFrame, shards: int, universe: int = 10_000) -> DataFrame:
    """boxes with the shard of their tile: the greatest square grid of at most `shards` tiles."""
    grid = max(1, int(shards**0.5))
    tile = lambda c: F.expr(f"greatest(0, least({grid - 1}, cast({c} * {grid} div {universe} as int)))")
    return boxes.withColumn("shard", tile("x_lo") * grid + tile("y_lo"))


def _named(level: int, ref: int, names: list[tuple[int, int]]) -> dict:
    """A leaf's entry refers to a box by its number in the shard: its object and piece."""
    return dict(ref=int(ref), piece=None) if level else dict(ref=names[ref][0], piece=names[ref][1])


def _rows(shard, pages, root, names, scale=1.0):
    out = []
    for page, level, entries in pages:
        rows = [dict(**_named(level, r, names), t0=int(round(a[2] / scale)), t1=int(round(b[2] / scale)), x_lo=int(a[0]), x_hi=int(b[0]), y_lo=int(a[1]), y_hi=int(b[1])) for r, a, b in entries]
        out.append((shard, page, level, 0 if page == root else None, FOREVER if page == root else None, rows))
    return pd.DataFrame(out, columns=["shard", "page", "level", "root_from", "root_to", "entries"])


def build(boxes: DataFrame, kind: str = "mv", capacity: int = 73, shards: int = 8, universe: int = 10_000, instants: int = 120, seed: int = 7, **params) -> DataFrame:
    """Pages of trees over boxes. kind: `mv` (multi-version), `rstar` (3-D R*, random insertion order), `packed`.

    R*-trees are those of rtree.RStarTree, made by a compiled kernel.
    """
    scale = universe / instants
    if kind == "rstar":
        return _rstar(sharded(boxes, shards, universe), RStarTree(capacity, **params), scale, seed)

    def run(key, pdf):
        shard = int(key[0])
        pdf = pdf.sort_values(["object_id", "piece_no"])
        names = list(zip(pdf["object_id"].tolist(), pdf["piece_no"].tolist(), strict=True))
        ref = list(range(len(names)))
        if kind == "mv":
            rects = pdf[["x_lo", "x_hi", "y_lo", "y_hi"]].values.tolist()
            steps = sorted([(t, 1, r, x) for t, r, x in zip(pdf["t0"], ref, rects, strict=True)] + [(t, 0, r, x) for t, r, x in zip(pdf["t1"], ref, rects, strict=True)], key=lambda u: u[:3])
            tree = MvTree(capacity, **params).apply(steps)
            roots = {n: (a, b if b is not None else FOREVER) for a, b, n in tree.roots}
            out = []
            for n in tree.nodes.values():
                rows = [dict(**_named(n.level, e.ref, names), t0=int(e.t_ins), t1=int(e.t_del if e.t_del is not None else (n.t_to if n.t_to is not None else FOREVER)), x_lo=int(e.rect[0]), x_hi=int(e.rect[1]), y_lo=int(e.rect[2]), y_hi=int(e.rect[3])) for e in n.entries]
                out.append((shard, n.id, n.level, *roots.get(n.id, (None, None)), rows))
            return pd.DataFrame(out, columns=["shard", "page", "level", "root_from", "root_to", "entries"])
        lo = np.column_stack([pdf["x_lo"], pdf["y_lo"], pdf["t0"] * scale]).astype(float)
        hi = np.column_stack([pdf["x_hi"], pdf["y_hi"], pdf["t1"] * scale]).astype(float)
        root, pages = pack(ref, lo, hi, capacity)
        return _rows(shard, pages, root, names, scale)

    return sharded(boxes, shards, universe).groupBy("shard").applyInPandas(run, PAGES)


def _rstar(boxes: DataFrame, tree: RStarTree, scale: float, seed: int) -> DataFrame:
    """Pages of an R*-tree for each shard; a task holds a shard's boxes as numbers (60 bytes each) and its nodes."""
    kinds = dict(shard="int", object_id="bigint", piece_no="int", t0="int", t1="int", x_lo="bigint", x_hi="bigint", y_lo="bigint", y_hi="bigint")
    n = int(boxes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = boxes.select(*(F.col(c).cast(k) for c, k in kinds.items())).repartition(n, "shard").sortWithinPartitions("shard", "object_id", "piece_no")
    state = np.array(random.Random(seed).getstate()[1], ">u4").tobytes()
    made = kernel(boxes.sparkSession, "RStarPages")
    return map_partitions(rows, getattr(made, "with")(tree.capacity, tree.least, tree.reinsert, scale, state), PAGES)


def _narrow(column: pa.Array) -> np.ndarray:
    """A copy, of half the bytes where numbers allow: a view would keep its whole batch in memory."""
    v = column.to_numpy()
    return v.astype(np.int32) if not len(v) or -(2**31) <= v.min() and v.max() < 2**31 else v.copy()


def _decoded(batch: pa.RecordBatch) -> dict[str, np.ndarray]:
    """Pages as flat arrays: numbers of the pages, and their entries one after another."""
    entries = batch.column("entries")
    each = entries.flatten()
    out = {c: batch.column(c).to_numpy().copy() for c in ("page", "level")} | {"n": pc.list_value_length(entries).to_numpy().copy()}
    top = batch.filter(pc.is_valid(batch.column("root_from")))
    out["roots"] = np.column_stack([top.column(c).to_numpy().astype(np.int64) for c in ("root_from", "root_to", "page")])
    return out | {c: _narrow(pc.struct_field(each, [c])) for c in _SEARCHED}


class _Stored:
    """The pages of a shard: entries first[i]..first[i + 1] - 1 are those of the i-th page by number."""

    def __init__(self, chunks: list[dict[str, np.ndarray]]):
        self.page, self.level, n, self.roots = (np.concatenate([c.pop(k) for c in chunks]) for k in ("page", "level", "n", "roots"))
        self.first = np.concatenate([[0], np.cumsum(n)])
        self.column = {k: np.concatenate([c.pop(k) for c in chunks]) for k in _SEARCHED}
        self.order = np.argsort(self.page, kind="stable")
        self.sorted = self.page[self.order]

    def at(self, pages: np.ndarray) -> np.ndarray:
        return self.order[np.searchsorted(self.sorted, pages)]

    def hits(self, at: np.ndarray, query: tuple) -> tuple[np.ndarray, np.ndarray]:
        """(page, entry) of the entries of some pages that the query meets, in the pages' order."""
        _, q1, q2, x0, x1, y0, y1 = query
        n = self.first[at + 1] - self.first[at]
        entry = np.repeat(self.first[at] - np.cumsum(n) + n, n) + np.arange(n.sum())
        owner = np.repeat(at, n)
        for c, end, least in (("t0", q2, False), ("t1", q1 + 1, True), ("x_lo", x1, False), ("x_hi", x0, True), ("y_lo", y1, False), ("y_hi", y0, True)):
            v = self.column[c][entry]
            met = v >= end if least else v <= end
            entry, owner = entry[met], owner[met]
        return owner, entry


def _replayed(shard: int, stored: _Stored, queries: list[tuple], buffer_pages: int):
    """What each query that meets the shard reads of it, some queries a batch."""
    c = stored.column
    ends = [c[k].min() if i % 2 == 0 else c[k].max() for i, k in enumerate(_SEARCHED[1:])] if len(c["ref"]) else None
    roots = sorted(map(tuple, stored.roots.tolist()))
    out, size = [], 0
    for query in queries:
        qid, q1, q2, x0, x1, y0, y1 = query
        if ends is None or ends[0] > q2 or ends[1] <= q1 or ends[2] > x1 or ends[3] < x0 or ends[4] > y1 or ends[5] < y0:
            continue
        top = [p for a, b, p in roots if a <= q2 and b > q1]
        down: dict[int, list[int]] = {}
        objects, leaves = [np.empty(0, np.int64)], 0
        front = seen = np.unique(np.array(top, np.int64))
        while len(front):
            at = stored.at(front)
            owner, entry = stored.hits(at, query)
            ref = c["ref"][entry]
            leaf = stored.level[owner] == 0
            objects.append(ref[leaf])
            leaves += len(np.unique(owner[leaf]))
            below, under = ref[~leaf], stored.page[owner[~leaf]]
            cut = np.flatnonzero(np.r_[True, under[1:] != under[:-1], True]).tolist() if len(under) else []
            down.update((int(under[i]), below[i:j].tolist()) for i, j in zip(cut[:-1], cut[1:], strict=True))
            front = np.setdiff1d(below, seen)  # pages of a multi-version tree can be met by several ways
            seen = np.concatenate([seen, front])
        objects = np.unique(np.concatenate(objects))
        out.append((qid, _reads(top, down, buffer_pages), objects, leaves))
        size += len(objects)
        if size > 1 << 16:
            yield _answers(shard, out)
            out, size = [], 0
    if out:
        yield _answers(shard, out)


def _reads(stack: list[int], down: dict[int, list[int]], buffer_pages: int) -> int:
    """Pages read by a search in depth, from its roots and what it meets below each page."""
    buffer: OrderedDict[int, None] = OrderedDict()
    reads, seen = 0, set()
    while stack:
        p = stack.pop()
        if p in buffer:
            buffer.move_to_end(p)
        else:
            reads += 1
            buffer[p] = None
            if len(buffer) > buffer_pages:
                buffer.popitem(last=False)
        if p not in seen:
            seen.add(p)
            stack += down.get(p, ())
    return reads


def _answers(shard: int, rows: list[tuple]) -> pa.RecordBatch:
    qid, reads, objects, leaves = zip(*rows, strict=True)
    ends = np.concatenate([[0], np.cumsum([len(o) for o in objects])]).astype(np.int32)
    listed = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(objects)))
    return pa.RecordBatch.from_arrays([pa.array([shard] * len(rows), pa.int32()), pa.array(qid, pa.int64()), pa.array(reads, pa.int64()), listed, pa.array(leaves, pa.int64())], ["shard", "query_id", "reads", "objects", "leaf_reads"])


def replay_accesses(pages: DataFrame, queries: DataFrame, buffer_pages: int = 10) -> DataFrame:
    """(query_id, reads, objects, leaf_reads): pages read by each query in each shard after a least-recently-used buffer, emptied for each query.

    leaf_reads are the distinct leaves with a record that the query meets: where the objects' own data lie beside
    their leaf (cluster_leaves), checking the answers reads one stretch for each. The queries are a stated set,
    sent to every shard in one broadcast of at most 100,000 rows.
    """
    rows = queries.select("query_id", "q1", "q2", "qx_lo", "qx_hi", "qy_lo", "qy_hi").limit(100_001).collect()
    if len(rows) > 100_000:
        raise ValueError("replay queries in blocks of at most 100,000")
    held = pages.sparkSession.sparkContext.broadcast([tuple(r) for r in rows])

    def run(batches):
        now, chunks = None, []
        for batch in batches:
            shard = batch.column("shard").to_numpy()
            edge = np.flatnonzero(np.r_[True, shard[1:] != shard[:-1], True]).tolist() if batch.num_rows else []
            for lo, hi in zip(edge[:-1], edge[1:], strict=True):
                if chunks and shard[lo] != now:
                    yield from _replayed(now, _Stored(chunks), held.value, buffer_pages)
                    chunks = []
                now = int(shard[lo])
                chunks.append(_decoded(batch.slice(lo, hi - lo)))
        if chunks:
            yield from _replayed(now, _Stored(chunks), held.value, buffer_pages)

    n = int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = pages.select("shard", "page", "level", "root_from", "root_to", "entries").repartition(n, "shard").sortWithinPartitions("shard")
    per = dealt.mapInArrow(run, "shard int, query_id bigint, reads bigint, objects array<bigint>, leaf_reads bigint")
    met = per.groupBy("query_id").agg(F.sum("reads").alias("reads"), F.flatten(F.collect_list("objects")).alias("objects"), F.sum("leaf_reads").alias("leaf_reads"))
    # queries that meet no shard read nothing
    told = queries.select("query_id").join(met, "query_id", "left")
    return told.select("query_id", F.coalesce("reads", F.lit(0)).alias("reads"), F.coalesce("objects", F.array().cast("array<bigint>")).alias("objects"), F.coalesce("leaf_reads", F.lit(0)).alias("leaf_reads"))


def descend(pages: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, object_id): the same search as joins, a level a join; pages met twice are read once."""
    top = pages.where("root_from is not null").join(F.broadcast(queries), (F.col("root_from") <= F.col("q2")) & (F.col("root_to") > F.col("q1")))
    front = top.select("query_id", "q1", "q2", "qx_lo", "qx_hi", "qy_lo", "qy_hi", "shard", "page", "level", "entries")
    height = pages.agg(F.max("level")).head()[0] or 0
    found = None
    for _ in range(height + 1):
        e = front.withColumn("e", F.explode("entries")).where("e.t0 <= q2 and e.t1 > q1 and e.x_lo <= qx_hi and e.x_hi >= qx_lo and e.y_lo <= qy_hi and e.y_hi >= qy_lo")
        hits = e.where("level = 0").select("query_id", F.col("e.ref").alias("object_id"))
        found = hits if found is None else found.unionByName(hits)
        down = e.where("level > 0").select("query_id", "q1", "q2", "qx_lo", "qx_hi", "qy_lo", "qy_hi", "shard", F.col("e.ref").alias("page")).distinct()
        front = down.join(pages.select("shard", "page", "level", "entries"), ["shard", "page"])
    return found.distinct()


def cluster_leaves(pages: DataFrame, cells: DataFrame, path: str) -> None:
    """Cells of the objects of each leaf, written together: by leaf, object and time, so a leaf's data is one read."""
    leaf = pages.where("level = 0").select("shard", "page", F.explode("entries").alias("e")).select("shard", "page", F.col("e.ref").alias("object_id"), F.col("e.t0").alias("v0"), F.col("e.t1").alias("v1"))
    rows = leaf.join(cells, "object_id").where("t0 < v1 and t1 > v0").drop("v0", "v1")
    n = int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows.repartitionByRange(n, "shard", "page").sortWithinPartitions("shard", "page", "object_id", "cell_no").write.mode("overwrite").parquet(path)


def write_versioned(boxes: DataFrame, path: str, slab: int = 16, tile: int = 1250) -> DataFrame:
    """The scalable analogue of version splits: boxes by time slab, copied into each slab they cross, Z-ordered inside. One row: boxes, copies."""
    from ..functions.boxes import z_key

    each = boxes.withColumn("slab", F.explode(F.sequence(F.expr(f"cast(floor(t0 / {slab}) as bigint)"), F.expr(f"cast(floor((t1 - 1) / {slab}) as bigint)"))))
    keyed = each.withColumn("z", z_key(F.expr(f"x_lo div {tile}"), F.expr(f"y_lo div {tile}"), 4))
    keyed.repartition("slab", F.expr("z div 16")).sortWithinPartitions("slab", "z").write.mode("overwrite").partitionBy("slab").parquet(path)
    return each.agg(F.count("*").alias("copies"), F.countDistinct("object_id", "piece_no").alias("boxes"))


def read_versioned(spark, path: str, q1: int, q2: int, slab: int = 16) -> DataFrame:
    """Boxes of the slabs that meet [q1, q2]: partition pruning reads no other folder."""
    return spark.read.parquet(path).where((F.col("slab") >= q1 // slab) & (F.col("slab") <= q2 // slab))
