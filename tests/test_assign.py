"""Assignments against brute force, the look-ahead example, and invariants."""

from itertools import product

import numpy as np
import pytest
from stboxes.operators import assign as A
from stboxes.operators import budget as U

TOY = [(1, [100, 99, 0]), (2, [20, 15, 14]), (3, [20, 16, 15])]


def frame(spark, rows):
    return spark.createDataFrame(rows, "object_id bigint, curve array<bigint>")


def volume(rows, k):
    return sum(c[k[i] - 1] for i, c in rows)


def result(df):
    return {r["object_id"]: r["k"] for r in df.collect()}


def test_lookahead_example(spark):
    df = frame(spark, TOY)
    assert result(A.assign_greedy(df, 2)) == {1: 1, 2: 2, 3: 2}
    for mode in ("sequential", "rounds"):
        k = result(A.assign_lookahead(df, 2, mode=mode))
        assert k == {1: 3, 2: 1, 3: 1} and volume(TOY, k) == 40
    assert result(A.assign_optimal(df, 2)) == {1: 3, 2: 1, 3: 1}


@pytest.mark.parametrize("seed", range(6))
def test_against_brute_force(spark, seed):
    rng = np.random.default_rng(seed)
    rows = []
    for i in range(4):
        drops = rng.integers(0, 30, rng.integers(0, 5))
        curve = np.r_[120 + drops.sum(), 120 + drops.sum() - np.cumsum(drops)] if len(drops) else np.array([int(rng.integers(1, 99))])
        rows.append((i, [int(v) for v in curve]))
    df = frame(spark, rows)
    extra = 4
    best = min(volume(rows, dict(enumerate(k))) for k in product(*[range(1, len(c) + 1) for _, c in rows]) if sum(k) - len(rows) <= extra)
    exact = result(A.assign_optimal(df, extra, fan=2))
    greedy, look = result(A.assign_greedy(df, extra)), result(A.assign_lookahead(df, extra))
    assert volume(rows, exact) == best
    assert best <= volume(rows, look) <= volume(rows, greedy)
    assert sum(look.values()) == sum(greedy.values())
    assert A.assignment_bound(df, extra) <= best + 1e-6
    assert sum(exact.values()) <= len(rows) + extra


def queue_greedy(rows, extra):
    k = {i: 1 for i, _ in rows}
    for _ in range(extra):
        gains = [(c[k[i] - 1] - c[k[i]], -i) for i, c in rows if k[i] < len(c)]
        if not gains:
            break
        k[-max(gains)[1]] += 1
    return k


@pytest.mark.parametrize("seed", range(4))
def test_ranking_equals_a_queue(spark, seed):
    rng = np.random.default_rng(100 + seed)
    rows = [(i, [int(v) for v in np.r_[50, 50 - np.cumsum(rng.integers(0, 4, 8))]]) for i in range(12)]
    df = frame(spark, rows)
    ranking = A.ranked(A.marginals(df)).cache()
    for extra in (0, 1, 7, 30, 500):
        assert result(A.assign_greedy(df, extra, ranking=ranking)) == queue_greedy(rows, extra)


@pytest.mark.parametrize("depth, receivers, mode", [(2, "top", "sequential"), (3, "top", "sequential"), (2, "any", "sequential"), (2, "top", "rounds")])
def test_lookahead_is_that_of_all_objects(spark, depth, receivers, mode):
    """Many archives in one: the passes over chosen objects end where exchanges among all objects do."""
    rng = np.random.default_rng(depth)
    for _ in range(12):
        rows = []
        for i in range(int(rng.integers(3, 10))):
            drops = rng.integers(0, 40, int(rng.integers(1, 7)))
            rows.append((i, [int(v) for v in np.r_[200, 200 - np.cumsum(drops)]]))
        extra, df = int(rng.integers(2, 9)), frame(spark, rows)
        start = result(A.assign_greedy(df, extra))
        whole, _ = A.exchange(dict(rows), dict(start), depth, receivers)
        k = result(A.assign_lookahead(df, extra, depth, mode, receivers, batch=2))
        assert volume(rows, k) <= volume(rows, start) and sum(k.values()) == sum(start.values())
        assert A.exchange(dict(rows), dict(k), depth, receivers)[1] == 0
        if mode == "sequential":
            assert k == whole


def test_lookahead_passes_equal_one(monkeypatch):
    """The choice of objects, its bounds and the passes, without an engine: thousands of random archives."""
    rng = np.random.default_rng(9)
    for _ in range(3000):
        n = int(rng.integers(3, 10))
        curves = {i: [int(v) for v in np.r_[300, 300 - np.cumsum(rng.integers(0, 40, int(rng.integers(1, 7))))]] for i in range(n)}
        rows = list(curves.items())
        k = queue_greedy(rows, int(rng.integers(2, 9)))
        for receivers in ("top", "any"):
            whole, _ = A.exchange(curves, dict(k), 2, receivers)
            now = dict(k)
            while True:
                gain = {i: g for i, c in rows if (g := A._gain(c, now[i], 2)) is not None}
                last = {i: c[now[i] - 2] - c[now[i] - 1] for i, c in rows if now[i] > 1}
                least = sum(sorted(last.values())[:2])
                if not gain or len(last) < 2 or max(gain.values()) <= least:
                    break
                able = [i for i in curves if gain.get(i, -1) > least or last.get(i, 10**9) < max(gain.values())]
                new, done = A.exchange({i: curves[i] for i in able}, {i: now[i] for i in able}, 2, receivers, gain_above=least, last_below=max(gain.values()))
                now |= new
                if not done:
                    break
            assert volume(rows, now) == volume(rows, whole) and now == whole


def test_unspent_and_dear_budgets(spark, monkeypatch):
    df = frame(spark, TOY)
    assert A.unspent(df, A.assign_greedy(df, 99), 99) == 93
    monkeypatch.setattr(A, "MAX_STEPS", 3)
    with pytest.raises(ValueError):
        A.assign_optimal(df, 4)


def test_budgets_at_the_ends(spark):
    df = frame(spark, TOY)
    assert set(result(A.assign_greedy(df, 0)).values()) == {1}
    assert set(result(A.assign_greedy(df, 99)).values()) == {3}
    assert set(result(A.assign_optimal(df, 99)).values()) == {3}
    assert A.extra_boxes(10, total_boxes=13) == 3 and A.extra_boxes(10, extra_pct=25) == 2


def test_empty_archive(spark):
    df = frame(spark, TOY).limit(0)
    assert A.assign_greedy(df, 3).count() == A.assign_optimal(df, 3).count() == A.assign_lookahead(df, 3).count() == 0


def test_reduction_by_each_method(spark):
    df = frame(spark, TOY)
    curves = {m: [r["volume"] for r in U.reduction_curve(df, [0, 2, 4, 6], m).orderBy("extra").collect()] for m in ("greedy", "lookahead", "optimal")}
    assert all(o <= x <= g for o, x, g in zip(curves["optimal"], curves["lookahead"], curves["greedy"], strict=True))
    assert U.choose_budget(U.reduction_curve(df, [0, 2, 4, 6]), rule="max_chord").count() == 1


def least_volume(rows, extra):
    """Least volume with exactly so many extra boxes, or all that the curves have, by a plain table over objects."""
    best = {0: 0}
    for _, c in rows:
        now = {}
        for have, v in best.items():
            for x, w in enumerate(c):
                now[have + x] = min(now.get(have + x, v + w), v + w)
        best = now
    return best[min(extra, max(best))]


def test_settled_deviations_equal_all_sums():
    """Deviations from the hulls against plain tables, without an engine: bumpy curves, ties and copies."""
    rng = np.random.default_rng(5)
    for case in range(400):
        made = []
        for _ in range(int(rng.integers(1, 6))):
            c = [int(v) for v in np.r_[400, 400 - np.cumsum(rng.choice([0, 1, 3, 30, 60], int(rng.integers(0, 6))))]]
            made += [c] * (1 + case % 3)
        rows = list(enumerate(made))
        edges = sorted((*A._slope(d, drop), i, a, d, drop) for i, c in rows for a, d, drop in A.hull_edges(c))
        extra, told = int(rng.integers(0, sum(len(c) - 1 for c in made) + 1)), 0
        for *first, d, drop in edges:
            if told + d > extra:
                break
            told += d
        else:
            continue
        base = [A._hull_extra(c, i, tuple(first)) for i, c in rows]
        assert sum(base) == told
        options = [{x - b: d * (v - c[b]) + drop * (x - b) for x, v in enumerate(c) if x != b} for b, (_, c) in zip(base, rows, strict=True)]
        assert all(v >= 0 for o in options for v in o.values())
        steps = A._settle(options, extra - told)
        assert sum(base) + sum(steps) == extra
        assert sum(c[b + s] for b, s, (_, c) in zip(base, steps, rows, strict=True)) == least_volume(rows, extra)


@pytest.mark.parametrize("seed", range(3))
def test_deviations_equal_sums(spark, seed):
    rng = np.random.default_rng(50 + seed)
    rows = [(i, [int(v) for v in np.r_[900, 900 - np.cumsum(rng.choice([0, 2, 5, 70], int(rng.integers(0, 12))))]]) for i in range(60)]
    df = frame(spark, rows)
    for extra in (1, 37, 90, 10_000):
        k = result(A.assign_by_deviations(df, extra))
        assert set(k) == set(range(60)) and sum(k.values()) == 60 + min(extra, sum(len(c) - 1 for _, c in rows))
        assert volume(rows, k) == volume(rows, result(A.assign_optimal(df, extra))) == least_volume(rows, extra)


def test_exact_budget_above_the_sums(spark):
    """More extra boxes than a tree of sums takes: settled exactly, not refused."""
    n = 60_000
    df = spark.range(n).selectExpr("id AS object_id", "CASE WHEN id = 7 THEN array(100, 99, 40) ELSE array(100, 99, 0) END AS curve").selectExpr("object_id", "cast(curve AS array<bigint>) AS curve")
    end = A.assign_optimal(df, extra_pct=199)
    # 119,400 extra boxes: two each for all but 300 objects, of which the one that saves least is one
    row = A.assignment_volume(df, end).head()
    assert (row["objects"], row["boxes"], row["volume"]) == (n, n + 119_400, 300 * 100)
    odd = A.assignment_volume(df, A.assign_optimal(df, extra=119_399)).head()
    assert (odd["boxes"], odd["volume"]) == (n + 119_399, 300 * 100 + 99)


@pytest.mark.parametrize("depth, receivers", [(2, "top"), (3, "top"), (2, "any")])
def test_lookahead_of_few_objects_a_pass(spark, depth, receivers):
    """More objects can take part than a pass takes: the same exchanges, ties between copies included."""
    rng = np.random.default_rng(70 + depth)
    for _ in range(2):
        made = [[int(v) for v in np.r_[400, 400 - np.cumsum(rng.choice([0, 1, 8, 30, 60], int(rng.integers(1, 7))))]] for _ in range(12)]
        rows = list(enumerate(made * 2))
        df = frame(spark, rows)
        start = result(A.assign_greedy(df, 20))
        whole, done = A.exchange(dict(rows), dict(start), depth, receivers)
        assert done
        end = A.assign_lookahead(df, 20, depth, receivers=receivers, max_objects=8)
        assert result(end) == whole
        assert A.exchange_helps(df, frame(spark, rows).select("object_id").join(A.assign_greedy(df, 20), "object_id"), depth) and not A.exchange_helps(df, end, depth)
