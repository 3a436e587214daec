"""The experiment workloads X1 to X9 on the archives of the given tables; each returns a small table of measures."""

from __future__ import annotations

import statistics
import time
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.boxes import volume
from ..index import build as I
from ..operators import assign as A
from ..operators import budget as U
from ..operators import measures as M
from ..operators import query as Q
from ..operators import represent as R
from ..operators import split as S
from ..operators.candidates import object_signals, select_candidates
from ..session import cut
from ..sources import archives, generators
from ..streaming import packing


GENERATED = {"road": generators.gen_road, "city": generators.gen_city, "goals": generators.gen_goals}


def _cells(spark: SparkSession, sf_dir: str, archive: str, n: int = 500) -> DataFrame:
    """Cells of an archive; generated ones have n objects."""
    if archive in GENERATED:
        return cut(R.segment_cells(cut(GENERATED[archive](spark, n), "functions")), "cells")
    return cut(archives.cells_of(spark, sf_dir, archive), "cells")


def _function_boxes(spark: SparkSession, cells: DataFrame, archive: str, n: int) -> DataFrame:
    """The piecewise baseline: a box for each movement function."""
    return R.boxes_of_functions(GENERATED[archive](spark, n)) if archive in GENERATED else R.boxes_of_stretches(cells)


def _lattice(cells: DataFrame) -> DataFrame:
    return archives.normalise(cells)


def split_compare(spark, sf_dir, archive="walk", pcts=(10, 50, 100, 200, 300), k_max=24) -> DataFrame:
    """X1: greedy against optimal splits, both shared out exactly: seconds of the split and percent reduction."""
    cells, rows = _cells(spark, sf_dir, archive), []
    for name, method in (("optimal", S.split_optimal), ("greedy", S.split_greedy)):
        began = time.time()
        made = cut(method(cells, k_max), "splits")
        took = time.time() - began
        n, v1 = made.agg(F.count("*"), F.sum(F.element_at("curve", 1))).head()
        for pct in pcts:
            v = A.assignment_volume(made, A.assign_optimal(made, extra=n * pct // 100)).head()["volume"]
            rows.append((archive, name, pct, n, v, round(100 * (v1 - v) / v1, 3), round(took, 3)))
    return spark.createDataFrame(rows, "archive string, split string, extra_pct int, objects bigint, volume bigint, reduction_pct double, split_s double")


def assign_compare(spark, sf_dir, archive="customers", pcts=(10, 50, 100, 200, 300), k_max=12) -> DataFrame:
    """X2: exact, greedy and look-ahead assignment on optimal splits: gap to the exact volume, seconds."""
    made = cut(S.split_optimal(_cells(spark, sf_dir, archive), k_max), "splits")
    n, rows = made.count(), []
    for pct in pcts:
        best = None
        for name, method in (("optimal", A.assign_optimal), ("greedy", A.assign_greedy), ("lookahead", A.assign_lookahead)):
            began = time.time()
            v = A.assignment_volume(made, method(made, extra=n * pct // 100)).head()["volume"]
            best = best if best is not None else v
            rows.append((archive, name, pct, v, round(100 * (v - best) / best, 4) if best else 0.0, round(time.time() - began, 3)))
    return spark.createDataFrame(rows, "archive string, assign string, extra_pct int, volume bigint, gap_pct double, assign_s double")


def index_compare(spark, sf_dir, archive="city", pcts=(0, 100, 300), lengths=(2, 10, 30), capacity=73, n_queries=1000, n=500, shards=1) -> DataFrame:
    """X3 and X4: pages and mean accesses of the multi-version and R* trees over single, tuned and piecewise boxes.

    leaf_reads are the further reads where answers are checked on data beside the leaves. space_ratio and
    io_gain_pct compare with the R*-tree over single boxes, the smallest structure, for queries of the same length.
    """
    cells = _cells(spark, sf_dir, archive, n)
    if archive in ("customers", "regions"):
        cells = cut(_lattice(cells), "cells")
    span = cells.agg(F.min("t0"), F.max("t1")).head()
    made = cut(S.split_greedy(cells), "splits")
    objects, rows = made.count(), []
    boxes = {f"tuned {p}%": S.materialise(cells, made, A.assign_lookahead(made, extra=objects * p // 100)) for p in pcts}
    boxes["piecewise"] = _function_boxes(spark, cells, archive, n)
    for name, table in boxes.items():
        table = cut(table, "boxes")
        count, vol = table.agg(F.count("*"), F.sum(volume())).head()
        for kind in ("mv", "rstar"):
            pages = cut(I.build(table, kind, capacity, shards, instants=span[1] - span[0]), "pages")
            size = pages.count()
            for length in lengths:
                queries = Q.make_queries(spark, n_queries, length, instants=span[1] - span[0], varied=length <= 2, t_from=span[0])
                told = I.replay_accesses(pages, queries).agg(F.avg("reads"), F.avg("leaf_reads")).head()
                rows.append((archive, name, kind, length, count, vol, size, round(told[0], 3), round(told[1], 3)))
    plain = {r[3]: r for r in rows if r[1] == f"tuned {pcts[0]}%" and r[2] == "rstar"}
    rows = [(*r, round(r[6] / plain[r[3]][6], 3), round(M.io_gain(r[7], plain[r[3]][7]), 2)) for r in rows]
    return spark.createDataFrame(rows, "archive string, boxes string, tree string, length int, n_boxes bigint, volume bigint, pages bigint, mean_reads double, leaf_reads double, space_ratio double, io_gain_pct double")


def filter_compare(spark, sf_dir, archive="customers", pct=100, k_max=12, n_objects=500) -> DataFrame:
    """X5: all objects against those of at least average volume, with the same boxes: objects split, seconds, reduction."""
    cells, rows = _cells(spark, sf_dir, archive, n_objects), []
    signals = cut(object_signals(cells), "signals")
    n, v1 = signals.agg(F.count("*"), F.sum("volume")).head()
    for name in ("all", "filtered"):
        began = time.time()
        kept = signals.select("object_id") if name == "all" else select_candidates(signals, n).where("kept").select("object_id")
        made = cut(S.split_optimal(cells.join(kept, "object_id", "left_semi"), k_max), "splits")
        took = time.time() - began
        own = made.agg(F.sum(F.element_at("curve", 1))).head()[0]
        v = A.assignment_volume(made, A.assign_greedy(made, extra=n * pct // 100)).head()["volume"]
        rows.append((archive, name, made.count(), round(100 * (own - v) / v1, 3), round(took, 3)))
    return spark.createDataFrame(rows, "archive string, filter string, objects bigint, reduction_pct double, split_s double")


def reduction_against_reads(spark, sf_dir, archive="walk", pcts=(0, 25, 50, 100, 200, 300), capacity=16, n_queries=1000, n_objects=500) -> DataFrame:
    """X6: the reduction curve beside page accesses of the multi-version tree, over the same budgets, and their correlation."""
    cells = _cells(spark, sf_dir, archive, n_objects)
    made = cut(S.split_greedy(cells), "splits")
    n, rows = made.count(), []
    span = cells.agg(F.min("t0"), F.max("t1")).head()
    queries = Q.make_queries(spark, n_queries, 2, instants=span[1] - span[0], varied=True, t_from=span[0])
    curve = {r["extra"]: r["pct_x100"] for r in U.reduction_curve(made, [n * p // 100 for p in pcts]).collect()}
    for p in pcts:
        boxes = cut(S.materialise(cells, made, A.assign_greedy(made, extra=n * p // 100)), "boxes")
        pages = cut(I.build(boxes, "mv", capacity, 1, instants=span[1] - span[0]), "pages")
        rows.append((archive, p, curve[n * p // 100], round(I.replay_accesses(pages, queries).agg(F.avg("reads")).head()[0], 3), pages.count()))
    saved, reads = ([float(r[i]) for r in rows] for i in (2, 3))
    together = statistics.correlation(saved, reads) if len(set(saved)) > 1 and len(set(reads)) > 1 else 0.0
    return spark.createDataFrame([(*r, round(together, 4)) for r in rows], "archive string, extra_pct int, reduction_x100 bigint, mean_reads double, pages bigint, correlation double")


def online_compare(spark, sf_dir, archive="walk", buffers=(64, 256, 1024, 4096), capacity=16, n_queries=1000, n_objects=500) -> DataFrame:
    """X7: packing with growing buffers against a box an update: boxes, volume, pages, accesses of an R*-tree, and gains in percent."""
    made = {"walk": archives.walk_samples, "customers": lambda s, d: archives.normalise(archives.customer_samples(s, d))}
    samples = cut(generators.function_ends(GENERATED[archive](spark, n_objects)) if archive in GENERATED else made[archive](spark, sf_dir), "samples")
    first, last = samples.agg(F.min("t"), F.max("t")).head()
    queries = Q.make_queries(spark, n_queries, 2, instants=last - first, varied=True, t_from=first)
    from pyspark.sql import Window as W

    def measured(name, boxes):
        order = W.partitionBy("object_id").orderBy("t0")
        boxes = cut(boxes.select("object_id", (F.row_number().over(order) - 1).alias("piece_no"), "t0", "t1", *R.EXTENT), "boxes")
        count, vol = boxes.agg(F.count("*"), F.sum(volume())).head()
        pages = cut(I.build(boxes, "rstar", capacity, 1, instants=last - first), "pages")
        return archive, name, count, vol, pages.count(), round(I.replay_accesses(pages, queries).agg(F.avg("reads")).head()[0], 3)

    methods = [("piecewise", packing.online_piecewise(samples)), *((f"buffer {b}", packing.online_pack(samples, b)) for b in buffers)]
    with ThreadPoolExecutor(len(methods)) as side_by_side:  # a tree is one task: those of all methods are built at once
        rows = list(side_by_side.map(lambda m: measured(*m), methods))
    rows = [(*r, round(r[4] / rows[0][4], 3), round(M.io_gain(r[5], rows[0][5]), 2)) for r in rows]
    return spark.createDataFrame(rows, "archive string, method string, n_boxes bigint, volume bigint, pages bigint, mean_reads double, space_ratio double, io_gain_pct double")


def scaling(spark, sizes=(200, 400, 800), k_max=16, pct=100) -> DataFrame:
    """X8: seconds of split and assignment as the number of objects grows."""
    rows = []
    for n in sizes:
        cells = _cells(spark, "", "road", n)
        for name, method in (("optimal", S.split_optimal), ("greedy", S.split_greedy)):
            began = time.time()
            made = cut(method(cells, k_max), "splits")
            split_s = time.time() - began
            began = time.time()
            A.assignment_volume(made, A.assign_greedy(made, extra=n * pct // 100)).head()
            rows.append((n, name, round(split_s, 3), round(time.time() - began, 3)))
    return spark.createDataFrame(rows, "objects int, split string, split_s double, assign_s double")


def dataset_statistics(spark, sf_dir, archive_names=("walk", "customers", "regions", "conversations")) -> DataFrame:
    """X9: objects, cells, lifetimes, objects alive and functions of each archive."""
    out = None
    for name in archive_names:
        row = R.archive_stats(archives.cells_of(spark, sf_dir, name)).select(F.lit(name).alias("archive"), "*")
        out = row if out is None else out.unionByName(row)
    return out
