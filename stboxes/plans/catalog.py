"""The registered queries of the engine: a callable for each method, variant, baseline, measure and workload."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pyspark.sql import functions as F

from ..functions import boxes as B
from ..index import build as I
from ..operators import assign as A
from ..operators import budget as U
from ..operators import candidates as C
from ..operators import measures as M
from ..operators import query as Q
from ..operators import represent as R
from ..operators import split as S
from ..session import cut
from ..sources import archives, generators
from ..sources.tables import read_table
from ..streaming import packing, windows
from . import catalog_sql as L
from . import experiments as X
from .approximate import approximate


def _cells(archive: str):
    return lambda spark, d: archives.cells_of(spark, d, archive)


def _on(archive: str, f):
    return lambda spark, d: f(archives.cells_of(spark, d, archive))


def _boxes4(spark, d) -> DataFrame:
    return R.boxes_uniform(archives.cells_of(spark, d, "walk"), 4)


def _range(length: int, varied: bool, n: int, side: int = 1000):
    return lambda spark, d: Q.range_query(_boxes4(spark, d), Q.make_queries(spark, n, length, side, varied=varied))


def _verify(spark, d) -> DataFrame:
    queries = Q.make_queries(spark, 100, 10, 2000)
    return Q.verify_counts(cut(Q.range_query(_boxes4(spark, d), queries), "candidates"), archives.cells_of(spark, d, "walk"), queries)


def _points(spark) -> DataFrame:
    return spark.range(40).selectExpr("id AS point_id", "(id * 7919 + 5) % 10000 AS px", "(id * 104729 + 3) % 10000 AS py", "cast((id * 31) % 100 + 5 AS int) AS pt")


def _curves(spark, d, archive: str, k: int, method=S.split_optimal) -> DataFrame:
    return cut(method(archives.cells_of(spark, d, archive), k).select("object_id", "curve"), "curves")


def _totals(spark, d, archive: str) -> DataFrame:
    return R.boxes_single(archives.cells_of(spark, d, archive)).select("object_id", B.volume().alias("volume"))


def _located(spark, d) -> DataFrame:
    t = _totals(spark, d, "customers").join(read_table(spark, d, "customer"), F.col("c_custkey") == F.col("object_id"))
    t = t.join(read_table(spark, d, "nation"), F.col("n_nationkey") == F.col("c_nationkey"))
    return t.join(read_table(spark, d, "region"), F.col("r_regionkey") == F.col("n_regionkey"))


_SUMS = lambda: [F.count("*").alias("objects"), F.sum("volume").alias("volume")]


def _topk(spark, d) -> DataFrame:
    cells = archives.cells_of(spark, d, "customers")
    return R.empty_volume(R.boxes_single(cells), cells).orderBy(F.desc("empty"), "object_id").limit(20).select("object_id", "empty")


def _heaviest(spark, d) -> DataFrame:
    t = _totals(spark, d, "regions").join(read_table(spark, d, "supplier"), F.col("s_suppkey") == F.col("object_id")).join(read_table(spark, d, "nation"), F.col("n_nationkey") == F.col("s_nationkey"))
    return t.groupBy("n_name").agg(F.max_by("object_id", F.struct("volume", -F.col("object_id"))).alias("object_id"), F.max("volume").alias("volume"))


def _queried(how: str):
    def run(spark, d):
        objects = archives.cells_of(spark, d, "walk").select("object_id").distinct()
        return objects.join(Q.range_query(_boxes4(spark, d), Q.make_queries(spark, 20, 10)), "object_id", how)

    return run


def _setops(spark, d) -> DataFrame:
    queries = Q.make_queries(spark, 2, 60, 4000)
    found = cut(Q.range_query(_boxes4(spark, d), queries).select("query_id", "object_id"), "found")
    exact = Q.range_brute(archives.cells_of(spark, d, "walk"), queries)
    both = found.where("query_id = 0").select("object_id").intersect(found.where("query_id = 1").select("object_id"))
    missed = found.exceptAll(exact.select("query_id", "object_id")).select("object_id")
    return both.select(F.lit("both").alias("kind"), "object_id").unionByName(missed.select(F.lit("false hit").alias("kind"), "object_id"))


def _measures(spark, d) -> DataFrame:
    return _boxes4(spark, d).agg(F.count("*").alias("boxes"), F.sum(B.volume()).alias("volume"), F.sum(B.surface()).alias("surface"), F.sum(B.margin()).alias("margin"))


def _predict(spark, d) -> DataFrame:
    p = U.predict_accesses(_boxes4(spark, d), 1000, 2)
    return p.select("pages", *(F.round(c, 6).alias(c) for c in ("accesses", "volume_part", "surface_part")))


def _updates_of(spark, d) -> DataFrame:
    return windows.event_updates(read_table(spark, d, "events"))


def _plain_time(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("start", "stop")})


def _dims(spark, d) -> DataFrame:
    cells = archives.dims_cells(spark, d)
    low, high = [F.min(F.col("lo")[i]) for i in range(3)], [F.max(F.col("hi")[i]) for i in range(3)]
    hull = cells.groupBy("object_id").agg(F.count("*").alias("n_cells"), *[x.alias(f"{a}_{s}") for i, a in enumerate("abc") for s, x in (("lo", low[i]), ("hi", high[i]))])
    return hull.withColumn("volume", ((F.col("a_hi") - F.col("a_lo")) * (F.col("b_hi") - F.col("b_lo")) * (F.col("c_hi") - F.col("c_lo")) * F.col("n_cells")).cast("bigint"))


def _static(spark, d) -> DataFrame:
    s = archives.static_objects(spark, d)
    return s.agg(F.count("*").alias("objects"), F.sum(F.when(B.volume() == 0, 1).otherwise(0)).alias("zero_volume"), F.sum("x_lo").alias("x_sum"), F.sum("y_lo").alias("y_sum"))


def _pages(kind: str):
    def run(spark, d):
        pages = cut(I.build(_boxes4(spark, d), kind, 16, 4), "pages")
        return pages.groupBy("shard", "level").agg(F.count("*").alias("pages"), F.sum(F.size("entries")).alias("entries"), F.max(F.size("entries")).alias("fullest"))

    return run


def _tree_answers(kind: str):
    """Candidates by page search; the same rows as a scan of the boxes."""

    def run(spark, d):
        pages = cut(I.build(_boxes4(spark, d), kind, 16, 4), "pages")
        found = I.replay_accesses(pages, Q.make_queries(spark, 200, 10))
        return found.select("query_id", F.explode("objects").alias("object_id")).distinct()

    return run


_ANSWERS = f"WITH {L.CELLS['walk']}, {L.BOXES4}, {L.queries_cte(200, 10, False, 120)} SELECT DISTINCT query_id, object_id FROM boxes, q WHERE {L._MEETS}"


def _descend(spark, d) -> DataFrame:
    return I.descend(cut(I.build(_boxes4(spark, d), "mv", 16, 4), "pages"), Q.make_queries(spark, 200, 10))


def _from_versions(spark, d) -> DataFrame:
    """Pieces as a multi-version tree over single boxes would cut them."""
    cells = archives.cells_of(spark, d, "customers")
    pages = cut(I.build(R.boxes_single(cells), "mv", 16, 4), "pages")
    records = pages.where("level = 0").select(F.explode("entries").alias("e")).select(F.col("e.ref").alias("object_id"), F.col("e.t0").alias("v_from"), F.col("e.t1").alias("v_to"))
    return R.boxes_from_versions(records, cells)


def _tree_measures(spark, d) -> DataFrame:
    cells = archives.cells_of(spark, d, "walk")
    rows = None
    for kind in ("mv", "rstar", "packed"):
        one = M.index_size(I.build(R.boxes_uniform(cells, 4), kind, 16, 4)).withColumn("tree", F.lit(kind))
        rows = one if rows is None else rows.unionByName(one)
    return rows


def _generated(name: str):
    """Statistics of a generated archive, its movement functions counted."""

    def run(spark, d):
        made = cut(getattr(generators, f"gen_{name}")(spark, 300), "functions")
        per = made.agg((F.count("*") * 100 / F.countDistinct("object_id")).cast("bigint").alias("functions_per_object_x100"), F.count("*").alias("functions"))
        return R.archive_stats(cut(R.segment_cells(made), "cells")).drop("functions", "functions_per_object_x100").crossJoin(F.broadcast(per))  # one row each

    return run


def _optimal_total(spark, d) -> DataFrame:
    curves = _curves(spark, d, "walk", 4)
    return A.assignment_volume(curves, A.assign_optimal(curves, extra_pct=100)).select("objects", F.col("boxes").cast("bigint").alias("boxes"), F.col("volume").cast("bigint").alias("volume"))


def _lookahead_holds(mode: str, depth: int):
    """Whether look-ahead keeps the boxes, is no worse than greedy and ends where no exchange on all objects helps."""

    def run(spark, d):
        curves = _curves(spark, d, "customers", 12)
        n = curves.count()
        start, end = A.assign_greedy(curves, extra=3 * n), cut(A.assign_lookahead(curves, extra=3 * n, mode=mode, depth=depth), "lookahead")
        more = A.exchange_helps(curves, end, depth)
        a, b = (A.assignment_volume(curves, x).head() for x in (start, end))
        return spark.createDataFrame([(a["objects"], a["boxes"] == b["boxes"], b["volume"] <= a["volume"], not more)], "objects bigint, same_boxes boolean, no_worse boolean, fixpoint boolean")

    return run


def _large_pieces(spark, d) -> DataFrame:
    """Boxes whose objects have more than 4,096 pieces and ids near 2**52: the same answers by pages and by a scan."""
    one = spark.range(6000).selectExpr("cast(id % 2 + 4503599627370400 AS bigint) AS object_id", "cast(id div 2 + 3000 AS int) AS piece_no", "cast(id div 60 AS int) AS t0", "cast(id div 60 + 1 AS int) AS t1", "(id * 7919) % 9000 AS x_lo", "(id * 7919) % 9000 + 50 AS x_hi", "(id * 104729) % 9000 AS y_lo", "(id * 104729) % 9000 + 50 AS y_hi")
    found = I.replay_accesses(cut(I.build(one, "packed", 16, 4), "pages"), Q.make_queries(spark, 200, 10))
    return found.select("query_id", F.explode("objects").alias("object_id")).distinct()


_LARGE = f"""WITH {L.queries_cte(200, 10, False, 120)}, boxes AS (SELECT CAST(id % 2 + 4503599627370400 AS BIGINT) AS object_id, id // 60 AS t0, id // 60 + 1 AS t1, (id * 7919) % 9000 AS x_lo, (id * 7919) % 9000 + 50 AS x_hi, (id * 104729) % 9000 AS y_lo, (id * 104729) % 9000 + 50 AS y_hi FROM range(6000) r(id))
SELECT DISTINCT query_id, object_id FROM boxes, q WHERE {L._MEETS}"""
_HOLDS = f"WITH {L.CELLS['customers']} SELECT count(DISTINCT object_id) AS objects, true AS same_boxes, true AS no_worse, true AS fixpoint FROM cells"


def _approximated(split: str, assign: str):
    return lambda spark, d: approximate(archives.cells_of(spark, d, "customers"), split, assign, 12, extra_pct=100)


BUDGETS = [0, 50, 100, 200, 300]
ENTRIES: dict[str, tuple] = {
    **{f"cells_{a}": (_cells(a), L.cells(a)) for a in L.CELLS},
    **{f"archive_stats_{a}": (_on(a, R.archive_stats), L.stats(a)) for a in L.CELLS},
    "lifetimes": (_on("walk", R.lifetimes), L.lifetimes("walk")),
    "alive_per_instant": (_on("customers", R.alive_per_instant), L.alive("customers")),
    "boxes_single": (_on("customers", R.boxes_single), L.single("customers")),
    "boxes_exact": (_on("regions", R.boxes_exact), L.exact("regions")),
    "boxes_uniform": (_boxes4, L.uniform("walk")),
    "boxes_piecewise": (lambda s, d: R.boxes_piecewise(R.to_segments(archives.walk_samples(s, d))), L.PIECEWISE),
    "empty_volume": (_on("walk", lambda c: R.empty_volume(R.boxes_single(c), c)), L.empty("walk")),
    "box_measures": (_measures, L.MEASURES),
    "dims3_boxes": (_dims, L.DIMS),
    "static_objects": (_static, L.STATIC),
    "split_optimal_walk_k4": (_on("walk", lambda c: S.curve_rows(S.split_optimal(c, 4))), L.optimal_curve("walk", 4)),
    "split_optimal_regions_k3": (_on("regions", lambda c: S.curve_rows(S.split_optimal(c, 3))), L.optimal_curve("regions", 3)),
    "split_optimal_relational_k3": (_on("walk", lambda c: S.split_optimal_sql(c, 3)), L.optimal_curve("walk", 3)),
    "split_interest_k2": (_on("walk", lambda c: S.curve_rows(S.split_optimal(c, 2, [(20, 40), (80, 90)]))), L.optimal_curve("walk", 2, "greatest(0, least(b.t1, 40) - greatest(b.t0, 20)) + greatest(0, least(b.t1, 90) - greatest(b.t0, 80))")),
    "split_greedy_walk": (_on("walk", lambda c: S.curve_rows(S.split_greedy(c, 200))), L.greedy_curve("walk", 200)),
    "split_greedy_regions": (_on("regions", lambda c: S.curve_rows(S.split_greedy(c, 24))), L.greedy_curve("regions", 24)),
    "curve_marginals": (lambda s, d: A.ranked(A.marginals(_curves(s, d, "walk", 4))), L.marginals("walk", 4)),
    "assign_greedy_walk": (lambda s, d: A.assign_greedy(_curves(s, d, "walk", 4), extra_pct=100), L.greedy_assignment("walk", 4, 100)),
    "assign_greedy_regions": (lambda s, d: A.assign_greedy(_curves(s, d, "regions", 3), extra_pct=50), L.greedy_assignment("regions", 3, 50)),
    "assign_optimal_volumes": (lambda s, d: A.optimal_volumes(_curves(s, d, "walk", 4), extra_pct=100), L.optimal_volumes("walk", 4, 100)),
    "assign_optimal": (lambda s, d: A.assign_optimal(_curves(s, d, "customers", 12), extra_pct=100), None),
    "assign_uniform": (lambda s, d: A.assign_uniform(_curves(s, d, "walk", 4), 3), f"WITH {L.CELLS['walk']} SELECT object_id, CAST(least(3, count(*)) AS INTEGER) AS k FROM cells GROUP BY 1"),
    "assign_lookahead": (lambda s, d: A.assign_lookahead(_curves(s, d, "customers", 12), extra_pct=300), None),
    "assign_lookahead_rounds": (lambda s, d: A.assign_lookahead(_curves(s, d, "regions", 12), extra_pct=100, mode="rounds", batch=200), None),
    "assign_optimal_total": (_optimal_total, f"WITH c AS ({L.optimal_volumes('walk', 4, 100)}) SELECT extra AS objects, 2 * extra AS boxes, volume FROM c ORDER BY extra DESC LIMIT 1"),
    "assign_lookahead_fixpoint": (_lookahead_holds("sequential", 2), _HOLDS),
    "assign_lookahead_fixpoint_rounds": (_lookahead_holds("rounds", 2), _HOLDS),
    "assign_lookahead_fixpoint_depth3": (_lookahead_holds("sequential", 3), _HOLDS),
    "tree_answers_many_pieces": (_large_pieces, _LARGE),
    "reduction_curve": (lambda s, d: U.reduction_curve(_curves(s, d, "walk", 4), BUDGETS), L.curve_of_budgets("walk", 4, BUDGETS)),
    "choose_budget": (lambda s, d: U.choose_budget(U.reduction_curve(_curves(s, d, "walk", 4), BUDGETS), 500), f"WITH c AS ({L.curve_of_budgets('walk', 4, BUDGETS)}), n AS (SELECT *, lead(pct_x100) OVER (ORDER BY extra) - pct_x100 AS g FROM c) SELECT extra, total_boxes, volume, pct_x100 FROM n WHERE g <= 500 OR g IS NULL ORDER BY extra LIMIT 1"),
    "predict_accesses": (_predict, L.PREDICT),
    "object_signals": (_on("customers", C.object_signals), L.signals("customers")),
    "select_candidates": (_on("customers", lambda c: C.select_candidates(C.object_signals(c), 200, tau_lifetime=0.5, seed=3)), L.candidates("customers", 200, 3, 0.5)),
    "select_candidates_conversations": (_on("conversations", lambda c: C.select_candidates(C.object_signals(c), 50, tau_lifetime=0.8)), L.candidates("conversations", 50, 1, 0.8)),
    "restrict_intervals": (_on("customers", lambda c: C.restrict_to_intervals(c, [(2, 6)])), L.restricted("customers", 2, 6)),
    "updates_sequence": (lambda s, d: Q.to_updates(_boxes4(s, d)), L.UPDATES),
    "snapshot_range": (_range(1, False, 200), L.range_candidates(1, False, 200)),
    "period_range_small": (_range(2, True, 1000), L.range_candidates(2, True, 1000)),
    "period_range_medium": (_range(10, False, 300), L.range_candidates(10, False, 300)),
    "period_range_large": (_range(30, False, 300), L.range_candidates(30, False, 300)),
    "definite_answers": (_range(60, False, 100, 5000), L.range_candidates(60, False, 100, 5000)),
    "verify_counts": (_verify, L.verified(10, 100, 2000)),
    "nearest_at_instant": (lambda s, d: Q.nearest(_boxes4(s, d), archives.cells_of(s, d, "walk"), _points(s), 3), L.NEAREST),
    "asof_position": (lambda s, d: Q.position_as_of(archives.walk_samples(s, d), s.createDataFrame([(10,), (60,), (110,)], "at_t int")), L.AS_OF),
    "copresent_pairs": (_on("regions", lambda c: Q.copresent(c, 4000)), L.COPRESENT),
    "volume_rollup": (lambda s, d: _located(s, d).rollup("r_name", "n_name").agg(*_SUMS()), L.ROLLUP),
    "volume_cube": (lambda s, d: _located(s, d).cube("r_name", "c_mktsegment").agg(*_SUMS()), L.CUBE),
    "topk_empty_volume": (_topk, L.TOPK),
    "volume_quantiles": (lambda s, d: _totals(s, d, "customers").agg(*[F.round(F.expr(f"percentile(volume, {q / 100})"), 3).alias(f"q{q}") for q in (25, 50, 75)]), L.QUANTILES),
    "objects_per_slab": (_on("walk", lambda c: c.groupBy(F.expr("cast(t0 as bigint) div 16").alias("slab")).agg(F.countDistinct("object_id").alias("objects"))), L.PER_SLAB),
    "box_texts": (lambda s, d: _boxes4(s, d).select(F.concat_ws("-", F.col("object_id").cast("string"), F.col("piece_no").cast("string")).alias("piece"), F.to_json(F.struct("t0", "t1")).alias("box")).withColumn("n", F.length("piece")), L.TEXTS),
    "curve_lookup": (lambda s, d: _curves(s, d, "walk", 2).select("object_id", F.map_from_arrays(F.sequence(F.lit(1), F.size("curve")), "curve")[2].alias("v2")).where("v2 is not null"), L.LOOKUP),
    "heaviest_per_nation": (_heaviest, L.HEAVIEST),
    "semi_queried": (_queried("left_semi"), L.SEMI),
    "anti_queried": (_queried("left_anti"), L.ANTI),
    "setops_answers": (_setops, L.SETOPS),
    "tumbling_hull": (lambda s, d: _plain_time(windows.tumbling(_updates_of(s, d))), L.TUMBLING),
    "sliding_hull": (lambda s, d: _plain_time(windows.sliding(_updates_of(s, d))), L.SLIDING),
    "session_hull": (lambda s, d: _plain_time(windows.session(_updates_of(s, d))), L.SESSION),
    "mv_tree_answers": (_tree_answers("mv"), _ANSWERS),
    "rstar_tree_answers": (_tree_answers("rstar"), _ANSWERS),
    "packed_tree_answers": (_tree_answers("packed"), _ANSWERS),
    "mv_tree_descent": (_descend, _ANSWERS),
    "mv_tree_pages": (_pages("mv"), None),
    "rstar_tree_pages": (_pages("rstar"), None),
    "packed_tree_pages": (_pages("packed"), None),
    "online_piecewise": (lambda s, d: packing.online_piecewise(archives.walk_samples(s, d)), L.ONLINE_PIECEWISE),
    "online_pack": (lambda s, d: packing.online_pack(archives.walk_samples(s, d), 512), None),
    "online_pack_versioned": (lambda s, d: packing.online_pack(archives.walk_samples(s, d), 512, 4, "versioned", pin_span=0), None),
    **{f"approximate_{a}_{b}": (_approximated(a, b), None) for a in ("optimal", "greedy") for b in ("optimal", "greedy", "lookahead")},
    "boxes_from_versions": (_from_versions, None),
    "tree_sizes": (_tree_measures, None),
    "volume_reduction": (lambda s, d: M.volume_reduction(approximate(archives.cells_of(s, d, "walk"), extra_pct=100), R.boxes_single(archives.cells_of(s, d, "walk"))), None),
    "excluded_objects": (_on("customers", lambda c: M.excluded(C.select_candidates(C.object_signals(c), 200))), L.excluded("customers", 200, 1)),
    "assignment_bound": (lambda s, d: s.createDataFrame([(A.assignment_bound(_curves(s, d, "walk", 8), 100),)], "bound double"), None),
    "online_measures": (lambda s, d: packing.online_measures(packing.online_pack(archives.walk_samples(s, d), 512), packing.online_piecewise(archives.walk_samples(s, d))), None),
    **{f"generated_{n}": (_generated(n), None) for n in ("road", "city", "goals")},
    "experiment_scaling": (lambda s, d: X.scaling(s, (200, 800)), None),
    "experiment_split_compare": (lambda s, d: X.split_compare(s, d, "walk", (10, 50, 100, 200, 300)), None),
    "experiment_assign_compare": (lambda s, d: X.assign_compare(s, d, "customers", (10, 50, 100, 200, 300)), None),
    **{f"experiment_index_{a}": (lambda s, d, a=a: X.index_compare(s, d, a, (0, 50, 100, 300), (2, 10, 30), 16, 1000, 150), None) for a in ("road", "city", "goals")},
    "experiment_filter_compare": (lambda s, d: X.filter_compare(s, d), None),
    "experiment_filter_compare_road": (lambda s, d: X.filter_compare(s, d, "road"), None),
    **{f"experiment_reduction_against_reads_{a}": (lambda s, d, a=a: X.reduction_against_reads(s, d, a, n_objects=150), None) for a in ("walk", "road", "city", "goals")},
    **{f"experiment_online_compare_{a}": (lambda s, d, a=a: X.online_compare(s, d, a, (64, 512, 4096), n_objects=200), None) for a in ("walk", "city", "goals")},
    "experiment_dataset_statistics": (lambda s, d: X.dataset_statistics(s, d), " UNION ALL ".join(f"SELECT '{a}' AS archive, * FROM ({L.stats(a)})" for a in ("walk", "customers", "regions", "conversations"))),
}
QUERIES = {name: f for name, (f, _) in ENTRIES.items()}
ORACLE_SQL = {name: sql for name, (_, sql) in ENTRIES.items() if sql}


def flagship(spark: SparkSession, sf_dir: str, k_max: int = 8) -> DataFrame:
    """(object_id, k, volume_before, volume_after): walk objects, split optimally, with as many extra boxes as objects."""
    cells = archives.cells_of(spark, sf_dir, "walk")
    made = cut(S.split_optimal(cells, k_max), "splits")
    share = A.assign_greedy(made, extra_pct=100)
    return made.join(share, "object_id").select("object_id", "k", F.element_at("curve", 1).alias("volume_before"), F.element_at("curve", F.least("k", F.size("curve"))).alias("volume_after"))
