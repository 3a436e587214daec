"""Every registered query of the engine: against SQL where there is some, experiments against what they should show, else that it gives rows."""

import pytest
from conftest import same_rows
from stboxes.plans import catalog
from stboxes.plans import experiments as X

EXPERIMENTS = [n for n in catalog.QUERIES if n.startswith("experiment_")]


@pytest.mark.parametrize("name", sorted(catalog.ORACLE_SQL))
def test_against_sql(spark, duck, data, name):
    same_rows(catalog.QUERIES[name](spark, data), duck, catalog.ORACLE_SQL[name])


@pytest.mark.parametrize("name", sorted(set(catalog.QUERIES) - set(catalog.ORACLE_SQL) - set(EXPERIMENTS)))
def test_runs(spark, data, name):
    assert catalog.QUERIES[name](spark, data).count() > 0


def test_splits_and_assignments_compared(spark, data):
    rows = X.split_compare(spark, data, "walk", (50, 300)).collect()
    volume = {(r["split"], r["extra_pct"]): r["volume"] for r in rows}
    assert all(volume["optimal", p] <= volume["greedy", p] for p in (50, 300))
    assert all(volume[m, 300] < volume[m, 50] for m in ("optimal", "greedy"))
    gaps = {(r["assign"], r["extra_pct"]): r["gap_pct"] for r in X.assign_compare(spark, data, "customers", (100, 300)).collect()}
    assert all(gaps["optimal", p] == 0 <= gaps["lookahead", p] <= min(5, gaps["greedy", p]) for p in (100, 300))


@pytest.mark.parametrize("archive", ["road", "goals"])
def test_indexes_compared(spark, data, archive):
    rows = X.index_compare(spark, data, archive, (0, 300), (2, 30), 16, 100, 40).collect()
    at = {(r["boxes"], r["tree"], r["length"]): r for r in rows}
    assert len(rows) == 12 and all(r["n_boxes"] == (40 if r["boxes"] == "tuned 0%" else 160) for r in rows if r["boxes"] != "piecewise")
    assert at["tuned 300%", "mv", 2]["volume"] < at["tuned 0%", "mv", 2]["volume"]
    for tree in ("mv", "rstar"):
        assert at["tuned 0%", tree, 2]["mean_reads"] <= at["tuned 0%", tree, 30]["mean_reads"]  # longer queries read more
        assert at["tuned 300%", tree, 2]["pages"] > at["tuned 0%", tree, 2]["pages"]
    assert all(r["leaf_reads"] <= r["mean_reads"] for r in rows)
    base = at["tuned 0%", "rstar", 2]
    assert base["space_ratio"] == 1 and base["io_gain_pct"] == 0
    if archive == "road":  # many functions an object: the piecewise trees are the largest
        assert all(at["piecewise", t, 2]["space_ratio"] > at["tuned 300%", t, 2]["space_ratio"] for t in ("mv", "rstar"))


def test_reduction_follows_reads(spark, data):
    rows = X.reduction_against_reads(spark, data, "road", (0, 100, 300), n_queries=200, n_objects=60).collect()
    saved = [r["reduction_x100"] for r in sorted(rows, key=lambda r: r["extra_pct"])]
    assert saved == sorted(saved) and saved[0] == 0 and -1 <= rows[0]["correlation"] <= 1


def test_online_compared(spark, data):
    rows = {r["method"]: r for r in X.online_compare(spark, data, "city", (64, 512), n_queries=100, n_objects=40).collect()}
    assert rows["buffer 512"]["n_boxes"] < rows["buffer 64"]["n_boxes"] < rows["piecewise"]["n_boxes"]  # fewer with a larger buffer
    assert rows["buffer 512"]["pages"] < rows["piecewise"]["pages"]
    assert rows["buffer 64"]["volume"] >= rows["piecewise"]["volume"]


def test_filter_and_scaling(spark, data):
    rows = {r["filter"]: r for r in X.filter_compare(spark, data, "road", n_objects=60).collect()}
    assert rows["filtered"]["objects"] < rows["all"]["objects"] == 60
    assert X.scaling(spark, (20, 40), 8).count() == 4


def test_flagship(spark, data):
    rows = catalog.flagship(spark, data).collect()
    assert rows and all(r["volume_after"] <= r["volume_before"] for r in rows)
    assert sum(r["k"] for r in rows) == 2 * len(rows)


def test_online_trees_are_built_side_by_side(spark, data, monkeypatch):
    """A tree of one shard is one task, so the methods' trees must not wait for each other."""
    import threading

    together, build = threading.Barrier(3, timeout=120), X.I.build

    def waits(*a, **k):
        together.wait()
        return build(*a, **k)

    monkeypatch.setattr(X.I, "build", waits)
    rows = X.online_compare(spark, data, "city", (64, 512), n_queries=20, n_objects=10).collect()
    assert [r["method"] for r in rows] == ["piecewise", "buffer 64", "buffer 512"]
