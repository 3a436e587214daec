"""R*-trees of the compiled kernel, and page reads, at sizes where a step of the interpreter for each record is too slow."""

import random
import time
from collections import OrderedDict

import numpy as np
import pytest
from pyspark.sql import functions as F
from stboxes.index import build as I
from stboxes.index.rtree import RStarTree
from stboxes.operators import query as Q
from stboxes.streaming import packing

BOX = "object_id bigint, piece_no int, t0 int, t1 int, x_lo bigint, x_hi bigint, y_lo bigint, y_hi bigint"


def boxes_of(seed, n, step):
    """Boxes on a grid of `step`: coarse ones have many equal boxes."""
    rng, rows = random.Random(seed), []
    for i in range(n):
        x, y, t = rng.randrange(0, 10_000, step), rng.randrange(0, 10_000, step), rng.randrange(118)
        rows.append((i // 3, i % 3, t, t + rng.randrange(1, 9), x, x + rng.randrange(0, 500, min(step, 100)), y, y + rng.randrange(0, 500, min(step, 100))))
    return rows


def one_by_one(rows, capacity, instants=119, seed=7):
    rows, scale = sorted(rows), 10_000 / instants
    order = list(range(len(rows)))
    random.Random(seed).shuffle(order)
    tree = RStarTree(capacity)
    for i in order:
        _, _, t0, t1, x0, x1, y0, y1 = rows[i]
        tree.insert(i, np.array([x0, y0, t0 * scale]), np.array([x1, y1, t1 * scale]))
    told = []
    for page, level, entries in tree.pages():
        own = [((r, None) if level else rows[r][:2]) + (round(a[2] / scale), round(b[2] / scale), int(a[0]), int(b[0]), int(a[1]), int(b[1])) for r, a, b in entries]
        told.append((page, level, 0 if page == tree.root else None, I.FOREVER if page == tree.root else None, own))
    return sorted(told, key=lambda p: p[0])


@pytest.mark.parametrize(("capacity", "step", "n"), [(4, 100, 700), (16, 1, 1500), (16, 2000, 1500), (73, 1, 1500), (180, 50, 900), (16, 1, 3)])
def test_pages_are_those_of_the_tree_built_one_by_one(spark, capacity, step, n):
    rows = boxes_of(capacity, n, step)
    pages = I.build(spark.createDataFrame(rows, BOX).repartition(3), "rstar", capacity, 1, instants=119).collect()
    got = sorted(((p["page"], p["level"], p["root_from"], p["root_to"], [tuple(e) for e in p["entries"]]) for p in pages), key=lambda p: p[0])
    assert got == one_by_one(rows, capacity)


def test_each_shard_has_its_own_tree(spark):
    rows = boxes_of(1, 900, 1)
    pages = I.build(spark.createDataFrame(rows, BOX), "rstar", 8, 4, instants=119).collect()
    for shard in range(4):
        own = [r for r in rows if min(1, r[4] // 5000) * 2 + min(1, r[6] // 5000) == shard]
        got = sorted(((p["page"], p["level"], p["root_from"], p["root_to"], [tuple(e) for e in p["entries"]]) for p in pages if p["shard"] == shard), key=lambda p: p[0])
        assert own and got == one_by_one(own, 8)


def test_a_tree_of_many_boxes_is_built_in_seconds(spark):
    i = F.col("id")
    x, y, t = (i * 7919) % 9_800, (i * 104_729) % 9_800, ((i * 31) % 117).cast("int")
    boxes = spark.range(300_000).select(i.alias("object_id"), F.lit(0).alias("piece_no"), t.alias("t0"), (t + 2).alias("t1"), x.alias("x_lo"), (x + i % 200).alias("x_hi"), y.alias("y_lo"), (y + i % 190).alias("y_hi"))
    began = time.time()
    pages = I.build(boxes, "rstar", 16, 1, instants=119)
    assert pages.where("level = 0").agg(F.sum(F.size("entries"))).head()[0] == 300_000
    assert time.time() - began < 40  # 242,374 of them took 60 s one record at a time in Python


def plain_reads(pages, query, buffer_pages):
    qid, x0, x1, y0, y1, q1, q2 = query
    nodes = {p["page"]: p for p in pages}
    stack = [p for _, _, p in sorted((p["root_from"], p["root_to"], p["page"]) for p in pages if p["root_from"] is not None) if nodes[p]["root_from"] <= q2 and nodes[p]["root_to"] > q1]
    buffer, seen, reads, objects, leaves = OrderedDict(), set(), 0, set(), 0
    while stack:
        p = stack.pop()
        if p in buffer:
            buffer.move_to_end(p)
        else:
            reads += 1
            buffer[p] = None
            if len(buffer) > buffer_pages:
                buffer.popitem(last=False)
        if p in seen:
            continue
        seen.add(p)
        hit = [e["ref"] for e in nodes[p]["entries"] if e["t0"] <= q2 and e["t1"] > q1 and e["x_lo"] <= x1 and e["x_hi"] >= x0 and e["y_lo"] <= y1 and e["y_hi"] >= y0]
        if nodes[p]["level"]:
            stack += hit
        elif hit:
            objects.update(hit)
            leaves += 1
    return qid, reads, sorted(objects), leaves


@pytest.mark.parametrize("kind", ["mv", "rstar", "packed"])
def test_reads_are_those_of_a_search_page_by_page(spark, kind):
    rows = boxes_of(3, 1200, 1)
    pages = I.build(spark.createDataFrame(rows, BOX), kind, 6, 1, instants=119).cache()
    queries = Q.make_queries(spark, 60, 25, 2500, varied=True)
    held = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    try:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "11")
        got = {r["query_id"]: (r["query_id"], r["reads"], r["objects"], r["leaf_reads"]) for r in I.replay_accesses(pages, queries, 3).collect()}
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", held)
    stored = pages.collect()
    assert got == {q["query_id"]: plain_reads(stored, tuple(q), 3) for q in queries.collect()}


def test_single_pieces_leave_the_buffer_as_they_are(monkeypatch):
    def refused(*_):
        raise AssertionError("there is nothing to join")

    monkeypatch.setattr(packing, "greedy_kernel", refused)
    b = packing.Buffer(10)
    for i in range(9):
        b.add(i, 0, i, 2 * i)
        b.add(i, 1 + i % 3, 5, 7)
    out = b.flush(final=True)
    assert sorted(r[1:8] for r in out) == [(i, 0, 1 + i % 3, min(i, 5), max(i, 5), min(2 * i, 7), max(2 * i, 7)) for i in range(9)]
    b.add(50, 20, 0, 0)
    b.add(50, 21, 2**31, 2**31)
    with pytest.raises(OverflowError):
        b.flush(final=True)


def test_packing_does_not_depend_on_batches(spark, data):
    from stboxes.sources import archives

    samples = archives.walk_samples(spark, data)
    held = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    whole = sorted(map(tuple, packing.online_pack(samples, 50, 3).collect()))
    try:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "13")
        assert sorted(map(tuple, packing.online_pack(samples, 50, 3).collect())) == whole
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", held)
    shards = {r[0] for r in whole}
    assert shards == {0, 1, 2}
    for shard in shards:
        buffer, rows = packing.Buffer(50), []
        own = packing.routed(samples, 3).where(F.col("shard") == shard).orderBy("t", "at", "seq", "object_id")
        for r in own.collect():
            rows += buffer.add(r["object_id"], r["t"], r["x"], r["y"])
        rows += buffer.flush(final=True)
        assert sorted((shard, *r) for r in rows) == [r for r in whole if r[0] == shard]
