"""Trees: the version-split trace, node invariants, answers equal a scan."""

import random

import pytest
from stboxes.index import build as I
from stboxes.index.mvtree import MvTree
from stboxes.operators import query as Q
from stboxes.operators import represent as R
from stboxes.sources import archives

PLACE = {1: [0, 0, 0, 0], 2: [1, 1, 1, 1], 3: [0, 0, 1, 1], 4: [2, 2, 1, 1], 5: [1, 1, 2, 2], 6: [90, 90, 90, 90], 7: [91, 91, 91, 91]}
TRACE = [(0, 1, 1), (4, 1, 2), (5, 1, 3), (12, 0, 3), (13, 0, 1), (15, 1, 4), (20, 1, 5), (21, 1, 6), (25, 1, 7), (26, 0, 5)]


def test_version_split_trace():
    tree = MvTree(4, 0.5, 0.5, 0.75).apply([(t, op, r, PLACE[r]) for t, op, r in TRACE])
    leaves = [(n.t_from, n.t_to, {e.ref for e in n.entries}) for n in tree.nodes.values() if not n.level]
    assert leaves == [(0, 20, {1, 2, 3, 4}), (20, 25, {2, 4, 5, 6}), (25, None, {2, 4, 5}), (25, None, {6, 7})]
    before = len(tree.nodes)
    tree.delete(27, 6)  # one live record would stay: a merge
    assert len(tree.nodes) > before and tree.stats["merges"] == 1


@pytest.mark.parametrize("seed", range(5))
def test_nodes_and_answers(seed):
    rng = random.Random(seed)
    records = []
    for i in range(250):
        t0 = rng.randrange(100)
        x, y = rng.randrange(1000), rng.randrange(1000)
        records.append((t0, t0 + rng.randrange(1, 40), i, [x, x + rng.randrange(60), y, y + rng.randrange(60)]))
    steps = sorted([(a, 1, i, r) for a, b, i, r in records] + [(b, 0, i, r) for a, b, i, r in records], key=lambda u: u[:3])
    tree = MvTree(8, 0.22, 0.4, 0.8)
    for t, op, ref, rect in steps:
        tree.apply([(t, op, ref, rect)])
        for n in tree.nodes.values():
            assert len(n.entries) <= 8
            if n.t_to is None and n.parent is not None:
                assert len(n.live()) >= 8 * 0.22
    ends = [(a, b) for a, b, _ in tree.roots]
    assert all(a < b for a, b in ends if b is not None)
    assert all(x[1] <= y[0] for x, y in zip(ends, ends[1:], strict=False))
    for _ in range(60):
        q1 = rng.randrange(140)
        q2, x, y = q1 + rng.randrange(8), rng.randrange(900), rng.randrange(900)
        area = [x, x + 200, y, y + 200]
        want = {i for a, b, i, r in records if a <= q2 and b > q1 and r[0] <= area[1] and r[1] >= area[0] and r[2] <= area[3] and r[3] >= area[2]}
        assert tree.search(q1, q2, area)[0] == want


def test_clustered_and_versioned_layouts(spark, data, tmp_path):
    cells = archives.cells_of(spark, data, "walk")
    boxes = R.boxes_uniform(cells, 4).cache()
    pages = I.build(boxes, "mv", 8, 2).cache()
    I.cluster_leaves(pages, cells, str(tmp_path / "leaves"))
    assert spark.read.parquet(str(tmp_path / "leaves")).select("object_id", "cell_no").distinct().count() == cells.count()
    told = I.write_versioned(boxes, str(tmp_path / "versioned")).head()
    assert told["copies"] >= told["boxes"] == boxes.count()
    queries = Q.make_queries(spark, 50, 5)
    whole = set(map(tuple, Q.range_query(boxes, queries).collect()))
    pruned = I.read_versioned(spark, str(tmp_path / "versioned"), 0, 1000).select(*boxes.columns).distinct()
    assert set(map(tuple, Q.range_query(pruned, queries).collect())) == whole
    plan = I.read_versioned(spark, str(tmp_path / "versioned"), 40, 50)._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(slab" in plan


@pytest.mark.parametrize("kind", ["mv", "rstar", "packed"])
def test_pieces_and_ids_without_limit(spark, kind):
    far = 2**52
    box = spark.createDataFrame([(1, 4096, 0, 9, 0, 5, 0, 5), (2, 0, 0, 9, 9000, 9005, 9000, 9005), (far, 70_000, 0, 9, 0, 5, 9000, 9005)], "object_id bigint, piece_no int, t0 int, t1 int, x_lo bigint, x_hi bigint, y_lo bigint, y_hi bigint")
    rows = [(0, 0, 10, 0, 10, 1, 2), (1, 8999, 9999, 8999, 9999, 1, 2), (2, 0, 10, 8999, 9999, 1, 2), (3, 4000, 4100, 0, 10, 1, 2)]
    queries = spark.createDataFrame(rows, "query_id bigint, qx_lo bigint, qx_hi bigint, qy_lo bigint, qy_hi bigint, q1 int, q2 int")
    for shards in (1, 4):
        pages = I.build(box, kind, 4, shards).cache()
        found = {r["query_id"]: (r["objects"], r["leaf_reads"]) for r in I.replay_accesses(pages, queries).collect()}
        assert found == {0: ([1], 1), 1: ([2], 1), 2: ([far], 1), 3: ([], 0)}
        assert set(map(tuple, I.descend(pages, queries).collect())) == {(0, 1), (1, 2), (2, far)}


def test_edges_of_queries(spark):
    box = spark.createDataFrame([(1, 0, 2, 5, 10, 20, 10, 20)], "object_id bigint, piece_no int, t0 int, t1 int, x_lo bigint, x_hi bigint, y_lo bigint, y_hi bigint")
    rows = [(0, 20, 30, 20, 30, 4, 4), (1, 20, 30, 20, 30, 5, 9), (2, 0, 100, 0, 100, 0, 9), (3, 21, 30, 0, 99, 2, 3)]
    queries = spark.createDataFrame(rows, "query_id bigint, qx_lo bigint, qx_hi bigint, qy_lo bigint, qy_hi bigint, q1 int, q2 int")
    found = {r["query_id"]: r["definite"] for r in Q.range_query(box, queries).collect()}
    assert found == {0: False, 2: True}  # touching edges count; the instant of death does not
