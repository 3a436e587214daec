"""Kernels against brute force over all cuts; invariants of curves and boxes."""

from itertools import combinations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from stboxes.functions import boxes as B
from stboxes.operators import represent as R
from stboxes.operators import split as S
from stboxes.sources import archives


def brute(lo, hi, span, k):
    n = lo.shape[1]
    best = None
    for cuts in combinations(range(1, n), min(k, n) - 1):
        edges = [0, *cuts, n]
        v = sum(int(np.prod(hi[:, a:b].max(1) - lo[:, a:b].min(1)) * span[a:b].sum()) for a, b in zip(edges, edges[1:], strict=False))
        best = v if best is None else min(best, v)
    return best


objects = st.integers(1, 7).flatmap(lambda n: st.lists(st.tuples(*[st.integers(0, 9)] * 4, st.integers(1, 3)), min_size=n, max_size=n))


def shaped(cells):
    a = np.array(cells, np.int64)
    lo = np.stack([np.minimum(a[:, 0], a[:, 1]), np.minimum(a[:, 2], a[:, 3])])
    hi = np.stack([np.maximum(a[:, 0], a[:, 1]), np.maximum(a[:, 2], a[:, 3])])
    return lo, hi, a[:, 4]


@settings(max_examples=150, deadline=None)
@given(objects)
def test_optimal_is_least_and_greedy_is_nested(cells):
    lo, hi, span = shaped(cells)
    n = lo.shape[1]
    curve, cuts, _ = S.optimal_kernel(lo, hi, span, n + 2)
    greedy, _, nested = S.greedy_kernel(lo, hi, span, None)
    assert len(curve) == len(greedy) == n  # budgets above the cells mean a box a cell
    for k in range(1, n + 1):
        assert curve[k - 1] == brute(lo, hi, span, k)
        assert len(cuts[k - 1]) == k and cuts[k - 1][0] == 0
        assert greedy[k - 1] >= curve[k - 1]
        if k > 1:
            assert curve[k - 1] <= curve[k - 2] and greedy[k - 1] <= greedy[k - 2]
        starts = [*S.nested_cuts(nested, k), n]
        assert len(starts) == k + 1 and starts[0] == 0
        assert greedy[k - 1] == sum(int(np.prod(hi[:, a:b].max(1) - lo[:, a:b].min(1)) * span[a:b].sum()) for a, b in zip(starts, starts[1:], strict=False))
    assert curve[n - 1] == greedy[n - 1] == int((np.prod(hi - lo, axis=0) * span).sum())


def test_volumes_that_do_not_fit_are_refused():
    lo, hi = np.zeros((2, 3), np.int64), np.full((2, 3), 1 << 31)
    for kernel in (S.optimal_kernel, S.greedy_kernel):
        with pytest.raises(OverflowError):
            kernel(lo, hi, np.ones(3, np.int64), 2)


def test_three_dimensions():
    rng = np.random.default_rng(1)
    lo = rng.integers(0, 5, (3, 6))
    hi = lo + rng.integers(0, 5, (3, 6))
    span = np.ones(6, np.int64)
    assert S.optimal_kernel(lo, hi, span, 4)[0][3] == brute(lo, hi, span, 4)


def test_motion_along_an_axis_has_no_volume():
    lo = np.array([[0, 1, 2], [5, 5, 5]])
    assert S.optimal_kernel(lo, lo + np.array([[1], [0]]), np.ones(3, np.int64), 3)[0] == [0, 0, 0]


def test_boxes_tile_the_lifetime(spark, data):
    cells = archives.cells_of(spark, data, "walk").cache()
    made = S.split_optimal(cells, 4)
    boxes = S.materialise(cells, made, made.select("object_id", F.lit(4).alias("k")))
    total = made.agg(F.sum(F.element_at("curve", 4))).head()[0]
    assert boxes.agg(F.sum(B.volume())).head()[0] == total
    life = {r["object_id"]: (r["t_birth"], r["t_death"]) for r in R.lifetimes(cells).collect()}
    by = {}
    for r in boxes.orderBy("object_id", "t0").collect():
        by.setdefault(r["object_id"], []).append((r["t0"], r["t1"]))
    for i, spans in by.items():
        assert spans[0][0] == life[i][0] and spans[-1][1] == life[i][1]
        assert all(a[1] == b[0] for a, b in zip(spans, spans[1:], strict=False))


def test_same_under_any_partitioning(spark, data):
    cells = archives.cells_of(spark, data, "regions")
    one = sorted(map(str, S.split_greedy(cells.coalesce(1), 6).collect()))
    many = sorted(map(str, S.split_greedy(cells.repartition(17), 6).collect()))
    assert one == many


def test_quadratic_cells_hold_the_turning_point(spark):
    # x = 4u(4 - u) over four instants rises to 16 at u = 2
    seg = spark.createDataFrame([(1, 0, 0, 4, [0, 64, -64], [0, 4])], "object_id bigint, seg_no int, t0 int, t1 int, cx array<bigint>, cy array<bigint>")
    cells = R.segment_cells(seg).orderBy("t0").collect()
    assert [(c["x_lo"], c["x_hi"]) for c in cells] == [(0, 12), (12, 16), (12, 16), (0, 12)]
    odd = spark.createDataFrame([(1, 0, 0, 1, [0, 100, -100], [0, 0])], "object_id bigint, seg_no int, t0 int, t1 int, cx array<bigint>, cy array<bigint>")
    c = R.segment_cells(odd).head()
    assert (c["x_lo"], c["x_hi"]) == (0, 25)  # inside one instant
