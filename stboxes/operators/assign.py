"""Sharing a budget of boxes among all objects: exact, greedy, greedy with look-ahead exchanges, uniform; a lower bound.

Curves are (object_id, curve), curve[k-1] the volume of an object in k boxes. Every object has a box, so
a budget is the extra boxes E, given as such, as total boxes or as percent of objects. Ties go to the
smaller object_id, then the smaller k.

Greedy needs no queue: giving out boxes one by one by largest next reduction is the order of all marginal
rows by (running least reduction descending, object, k), so one window and one range sort rank every
budget at once.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import cut


def extra_boxes(n_objects: int, extra: int | None = None, total_boxes: int | None = None, extra_pct: float | None = None) -> int:
    if extra is not None:
        return max(0, extra)
    if total_boxes is not None:
        return max(0, total_boxes - n_objects)
    return int(n_objects * (extra_pct or 0) // 100)


def marginals(curves: DataFrame) -> DataFrame:
    """(object_id, k, m, e) for k >= 2: the reduction of the k-th box and the least reduction so far. No shuffle."""
    m = F.transform(F.slice("curve", 2, F.greatest(F.lit(0), F.size("curve") - 1)), lambda v, i: F.element_at("curve", (i + 1).cast("int")) - v)
    # running least: arrays stay in the row
    e = F.transform(F.col("m"), lambda v, i: F.array_min(F.slice("m", F.lit(1), i + 1)))
    rows = curves.select("object_id", m.alias("m")).where(F.size("m") > 0)
    zipped = rows.select("object_id", F.posexplode(F.arrays_zip("m", e.alias("e"))).alias("p", "z"))
    return zipped.select("object_id", (F.col("p") + 2).alias("k"), F.col("z.m").alias("m"), F.col("z.e").alias("e"))


def ranked(marg: DataFrame) -> DataFrame:
    """Marginal rows with `rank` from 1 in giving order and `saved`, the volume saved by all rows up to it.

    A range sort, then offsets of each sorted partition (their counts and sums, a row a partition) meet a
    running count and sum inside it: no step puts all rows in one task.
    """
    order = marg.sort(F.desc("e"), "object_id", "k").withColumn("mid", F.monotonically_increasing_id())
    rows = cut(order, "marginals").withColumn("part", F.shiftright("mid", 33))
    parts = sorted(rows.groupBy("part").agg(F.count("*").alias("n"), F.sum("m").alias("s")).collect())
    before, told = [], (0, 0)
    for p in parts:
        before.append((p["part"], told[0], told[1]))
        told = (told[0] + p["n"], told[1] + p["s"])
    offsets = marg.sparkSession.createDataFrame(before, "part bigint, n0 bigint, s0 bigint")
    run = W.partitionBy("part").orderBy("mid").rowsBetween(W.unboundedPreceding, 0)
    both = rows.withColumn("in_part", F.sum("m").over(run)).join(F.broadcast(offsets), "part")  # a row a partition
    return both.select("object_id", "k", "m", "e", (F.col("mid").bitwiseAND(F.lit((1 << 33) - 1)) + F.col("n0") + 1).alias("rank"), (F.col("in_part") + F.col("s0")).alias("saved"))


def assign_greedy(curves: DataFrame, extra: int | None = None, ranking: DataFrame | None = None, **budget) -> DataFrame:
    """(object_id, k): the first E rows of the ranking, counted by object."""
    e = extra if extra is not None else extra_boxes(curves.count(), **budget)
    given = (ranking if ranking is not None else ranked(marginals(curves))).where(F.col("rank") <= e).groupBy("object_id").agg(F.count("*").alias("more"))
    return curves.select("object_id").join(given, "object_id", "left").select("object_id", (F.coalesce("more", F.lit(0)) + 1).cast("int").alias("k"))


def assign_uniform(curves: DataFrame, k: int) -> DataFrame:
    return curves.select("object_id", F.least(F.lit(k), F.size("curve")).alias("k"))


def assignment_volume(curves: DataFrame, assignment: DataFrame) -> DataFrame:
    """One row: objects, boxes, volume."""
    return curves.join(assignment, "object_id").agg(F.count("*").alias("objects"), F.sum("k").alias("boxes"), F.sum(F.element_at("curve", F.least("k", F.size("curve")).cast("int"))).alias("volume"))


def _convolve(tables: list[np.ndarray], most: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """Min-plus sum of tables over 0..most extra boxes, and for each total what each table but the first took."""
    total, choices = tables[0], []
    for t in tables[1:]:
        size = min(most + 1, len(total) + len(t) - 1)
        out = np.full(size, np.iinfo(np.int64).max)
        took = np.zeros(size, np.int32)
        for x in range(len(t)):
            span = min(len(total), size - x)
            if span <= 0:
                break
            v = total[:span] + t[x]
            better = v < out[x : x + span]
            out[x : x + span] = np.where(better, v, out[x : x + span])
            took[x : x + span] = np.where(better, x, took[x : x + span])
        total = out
        choices.append(took)
    return total, choices


def _sums(curves: DataFrame, e: int, fan: int) -> tuple[list[DataFrame], DataFrame]:
    """The tree of min-plus sums: written tables of each level above the leaves, and the rows of the top."""
    spark = curves.sparkSession
    order = cut(curves.select(F.col("object_id").alias("node"), "curve").sort("node").withColumn("mid", F.monotonically_increasing_id()), "leaves")
    parts = sorted(order.groupBy(F.shiftright("mid", 33).alias("part")).count().collect())
    starts = np.cumsum([0, *(p["count"] for p in parts)])
    offsets = spark.createDataFrame([(p["part"], int(s)) for p, s in zip(parts, starts, strict=False)], "part bigint, n0 bigint")
    placed = order.withColumn("part", F.shiftright("mid", 33)).join(F.broadcast(offsets), "part").withColumn("pos", F.col("mid").bitwiseAND(F.lit((1 << 33) - 1)) + F.col("n0"))
    level = placed.select("node", "pos", F.slice("curve", 1, e + 1).alias("best"))
    levels = []

    def combine(key, pdf):
        pdf = pdf.sort_values("pos")
        total, choices = _convolve([np.array(b, np.int64) for b in pdf["best"]], e)
        import pandas as pd

        return pd.DataFrame({"node": [key[0]], "pos": [key[0]], "best": [total], "members": [list(pdf["node"])], "took": [[c.tolist() for c in choices]]})

    width = int(starts[-1])
    while width > 1:
        grouped = level.withColumn("up", F.expr(f"pos div {fan}")).groupBy("up").applyInPandas(combine, "node bigint, pos bigint, best array<bigint>, members array<bigint>, took array<array<int>>")
        made = cut(grouped, "sums")
        levels.append(made)
        level = made.select("node", "pos", "best")
        width = -(-width // fan)
    return levels, level


#: Most steps of one sum of two curves; numpy takes some 10**9 a second.
MAX_STEPS = 10**11


def unspent(curves: DataFrame, assignment: DataFrame, extra: int) -> int:
    """Extra boxes that were not given out, because curves end before the budget does."""
    given = curves.join(assignment, "object_id").agg(F.sum(F.least("k", F.size("curve")) - 1)).head()[0] or 0
    return extra - int(given)


def _exact_budget(curves: DataFrame, extra: int | None, max_extra: int, budget: dict) -> tuple[int, int]:
    n = curves.count()
    e = extra if extra is not None else extra_boxes(n, **budget)
    if e > max_extra:
        raise ValueError(f"{e} extra boxes: above {max_extra} use assign_greedy or assign_lookahead")
    # steps of the top sum, the dearest of all: two tables of at most e + 1 entries each for each of its nodes
    most = curves.agg(F.sum(F.least(F.size("curve") - 1, F.lit(e)))).head()[0] or 0
    if min(e, most) ** 2 > MAX_STEPS:
        raise ValueError(f"about {min(e, most) ** 2} steps in one task: above {MAX_STEPS} use assign_greedy or assign_lookahead")
    return n, e


def optimal_volumes(curves: DataFrame, extra: int | None = None, fan: int = 64, max_extra: int = 100_000, **budget) -> DataFrame:
    """(extra, volume): the least total volume with exactly so many extra boxes, for every number up to E that the curves allow."""
    _, e = _exact_budget(curves, extra, max_extra, budget)
    _, level = _sums(curves, e, fan)
    return level.select(F.posexplode("best").alias("p", "volume")).select(F.col("p").cast("bigint").alias("extra"), "volume")


#: Most steps of the largest group of sums; dearer budgets are settled by deviations from the hulls.
SUM_STEPS = 10**10


def hull_edges(curve: list[int]) -> list[tuple[int, int, int]]:
    """(first extra box, boxes, reduction) of each edge of a curve's lower convex hull; even slopes stay apart."""
    at: list[int] = []
    for x, v in enumerate(curve):
        while len(at) > 1 and (curve[at[-1]] - curve[at[-2]]) * (x - at[-1]) > (v - curve[at[-1]]) * (at[-1] - at[-2]):
            at.pop()
        at.append(x)
    return [(a, b - a, curve[a] - curve[b]) for a, b in zip(at, at[1:], strict=False)]


def _slope(boxes: int, drop: int) -> tuple[int, float]:
    """Reduction a box, greatest first: the whole part, and a fraction of a small denominator, which doubles tell apart."""
    return -(drop // boxes), -(drop % boxes / boxes)


def _hull_extra(curve: list[int], object_id: int, first: tuple) -> int:
    """Extra boxes that an object has by hull edges before the edge `first` of the giving order."""
    return sum(d for a, d, drop in hull_edges(curve) if (*_slope(d, drop), object_id, a) < first)


def _first_left(curves: DataFrame, e: int) -> tuple[tuple, int, int, int] | None:
    """The first hull edge that does not fit into e extra boxes: its place in the order, boxes, reduction, and the boxes left over."""

    def edges(batches):
        for batch in batches:
            rows = [(*_slope(d, drop), i, a, d, drop) for i, c in zip(*(x.to_pylist() for x in batch.columns), strict=True) for a, d, drop in hull_edges(c)]
            kinds = (pa.int64(), pa.float64(), pa.int64(), pa.int32(), pa.int32(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], t) for j, t in enumerate(kinds)], ["whole", "part", "object_id", "a", "d", "drop"])

    made = curves.select("object_id", "curve").mapInArrow(edges, "whole bigint, part double, object_id bigint, a int, d int, drop bigint")
    order = cut(made.sort("whole", "part", "object_id", "a").withColumn("mid", F.monotonically_increasing_id()), "edges").withColumn("shard", F.shiftright("mid", 33))
    before = 0
    for shard, d in sorted(tuple(r) for r in order.groupBy("shard").agg(F.sum("d")).collect()):
        if before + d > e:
            upto = F.sum("d").over(W.partitionBy("shard").orderBy("mid").rowsBetween(W.unboundedPreceding, 0))
            r = order.where(F.col("shard") == shard).withColumn("upto", upto).where(F.col("upto") > e - before).orderBy("mid").head()
            return (r["whole"], r["part"], r["object_id"], r["a"]), r["d"], r["drop"], e - before - (r["upto"] - r["d"])
        before += d
    return None


def _settle(options: list[dict[int, int]], left: int) -> list[int]:
    """A step of each object (0 or one of its options) of sum `left` and least total cost. Costs are not negative; one option is `left`."""
    cap = min((o[left] for o in options if left in o), default=0) if left else 0
    if not cap:
        done = next((n for n, o in enumerate(options) if o.get(left) == 0), -1) if left else -1
        return [left if n == done else 0 for n in range(len(options))]
    options = [{s: c for s, c in o.items() if c <= cap} for o in options]
    far = max(abs(s) for o in options for s in o)
    reach = (far + max(far, left) - 1) * far  # of any order of so many steps
    size = 2 * reach + 1
    if (steps := size * sum(map(len, options))) > MAX_STEPS:
        raise ValueError(f"about {steps} steps on the driver: above {MAX_STEPS} give curves a lower cap")
    kind = np.int64 if cap < _TOP // 4 else object
    best = np.full(size, cap + 1, kind)
    best[reach] = 0
    took = []
    for o in options:
        now, own = best.copy(), np.zeros(size, np.int32)
        for s, c in sorted(o.items()):
            source, target = slice(max(0, -s), size - max(0, s)), slice(max(0, s), size - max(0, -s))
            v = best[source] + c
            better = v < now[target]
            now[target] = np.where(better, v, now[target])
            own[target][better] = s
        best = now
        took.append(own)
    at, out = reach + left, []
    for own in reversed(took):
        out.append(int(own[at]))
        at -= out[-1]
    return out[::-1]


_TOP = 2**62


def assign_by_deviations(curves: DataFrame, extra: int) -> DataFrame:
    """(object_id, k) of least total volume for any number of objects and extra boxes.

    Objects take the edges of their convex hulls in the order of reduction a box while they fit; fewer boxes
    than the next edge has are left over. At that edge's price a box, every other number of boxes of an
    object costs nothing or more, and the least total volume is the least total cost of deviations that
    use up the rest. With steps of at most D boxes a best set of deviations can be put in an order whose
    running sums stay in 2D values and never repeat (what lies between two equal sums can be dropped at no
    cost), so it has fewer than 2D of them, and of each step only the 2D cheapest objects can be in it.
    Those few objects, found by every task for its own rows, are settled exactly on the driver.
    """
    spark = curves.sparkSession
    found = _first_left(curves, extra)
    if found is None:
        return curves.select("object_id", F.size("curve").alias("k"))
    first, boxes, drop, left = found
    whole = curves.select("object_id", "curve")

    def base(batches):
        for batch in batches:
            ids, lists = (c.to_pylist() for c in batch.columns)
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([_hull_extra(c, i, first) + 1 for i, c in zip(ids, lists, strict=True)], pa.int32())], ["object_id", "k"])

    start = whole.mapInArrow(base, "object_id bigint, k int")
    if not left:
        return start
    most = 2 * (whole.agg(F.max(F.size("curve"))).head()[0] - 1)

    def cheapest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: dict[int, list] = {}  # heaps with the dearest on top
        for batch in batches:
            for i, c in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                b = _hull_extra(c, i, first)
                for x, v in enumerate(c):
                    if x == b:
                        continue
                    row, heap = (-(boxes * (v - c[b]) + drop * (x - b)), -i), kept.setdefault(x - b, [])
                    if len(heap) < most:
                        heapq.heappush(heap, row)
                    elif row > heap[0]:
                        heapq.heapreplace(heap, row)
        rows = [(s, -i, -c) for s, heap in kept.items() for c, i in heap]
        # costs in text: they may need more than 64 bits
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.int64()), pa.array([str(r[2]) for r in rows], pa.string())], ["step", "object_id", "cost"])

    near = whole.mapInArrow(cheapest, "step int, object_id bigint, cost string").withColumn("cost", F.col("cost").cast("decimal(38,0)"))
    by_step = W.partitionBy("step").orderBy("cost", "object_id")
    options: dict[int, dict[int, int]] = {}
    for i, s, c in near.withColumn("n", F.row_number().over(by_step)).where(F.col("n") <= most).select("object_id", "step", "cost").collect():
        options.setdefault(i, {})[s] = int(c)
    ids = sorted(options)
    steps = [(i, s) for i, s in zip(ids, _settle([options[i] for i in ids], left), strict=True) if s]
    moved = F.broadcast(spark.createDataFrame(steps, "object_id bigint, step int"))  # fewer than 2D rows
    return start.join(moved, "object_id", "left").select("object_id", (F.col("k") + F.coalesce("step", F.lit(0))).cast("int").alias("k"))


def assign_optimal(curves: DataFrame, extra: int | None = None, fan: int = 64, max_extra: int = 100_000, **budget) -> DataFrame:
    """(object_id, k) of least total volume, by a tree of min-plus sums, or by deviations from the hulls where sums are dear.

    Sums of two curves are associative, so groups of `fan` nodes are combined level by level, each level a
    written table; then the budget is handed down the tree. A group's table has at most E + 1 entries, so a
    group takes up to fan * E * E steps: above max_extra extra boxes or SUM_STEPS, assign_by_deviations takes over.
    """
    n = curves.count()
    e = extra if extra is not None else extra_boxes(n, **budget)
    if e > max_extra or min(fan, n) * e**2 > SUM_STEPS:
        return assign_by_deviations(curves, e)
    _exact_budget(curves, e, max_extra, {})
    if not n:
        return curves.select("object_id", F.lit(1).alias("k"))
    levels, level = _sums(curves, e, fan)
    top = level.select("node", F.least(F.lit(e), F.size("best") - 1).alias("have"))

    def hand_down(batches):
        for batch in batches:
            nodes, have = [], []
            for members, took, left in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                own = []
                for t in reversed(took):
                    x = t[left]
                    own.append(x)
                    left -= x
                nodes += members
                have += [left, *own[::-1]]
            yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(have, pa.int32())], ["node", "have"])

    for made in reversed(levels):
        top = cut(made.join(top, "node").select("members", "took", "have").mapInArrow(hand_down, "node bigint, have int"), "shares")
    return top.select(F.col("node").alias("object_id"), (F.col("have") + 1).alias("k"))


def _gain(v: list[int], k: int, depth: int) -> int | None:
    """Reduction of `depth` more boxes."""
    return v[k - 1] - v[k - 1 + depth] if k - 1 + depth < len(v) else None


def exchange(curves: dict[int, list[int]], k: dict[int, int], depth: int = 2, receivers: str = "top", max_exchanges: int = 1_000_000, gain_above: int | None = None, last_below: int | None = None, gain_next: tuple[int, int] | None = None, last_next: tuple[int, int] | None = None) -> tuple[dict[int, int], int]:
    """Look-ahead exchanges on the driver: `depth` donors give their last box to the object that gains most from as many.

    Where other objects stand by, none of them gains more than gain_above nor gives less than last_below: an
    exchange that they could have a part in is not made. gain_next and last_next say the same of others that can take
    part: the first of them by (-gain, object) and by (last reduction, object); what would come after them is left for later.
    """
    gain = [(-g, i) for i, v in curves.items() if (g := _gain(v, k[i], depth)) is not None]
    last = [(curves[i][k[i] - 2] - curves[i][k[i] - 1], i) for i in curves if k[i] > 1]
    heapq.heapify(gain)
    heapq.heapify(last)
    done = 0

    def fresh(heap, value):
        while heap and value(heap[0][1]) != heap[0][0]:
            heapq.heappop(heap)

    def gain_now(i):
        g = _gain(curves[i], k[i], depth)
        return None if g is None else -g

    def last_now(i):
        return curves[i][k[i] - 2] - curves[i][k[i] - 1] if k[i] > 1 else None

    while done < max_exchanges:
        put_back, moved = [], False
        fresh(gain, gain_now)
        while gain:
            g, to = gain[0]
            if gain_above is not None and -g <= gain_above:
                break
            if gain_next is not None and (g, to) > gain_next:
                break
            donors, kept = [], []
            while len(donors) < depth:
                fresh(last, last_now)
                if not last:
                    break
                x = heapq.heappop(last)
                kept.append(x)
                if x[1] != to and x[1] not in [d for _, d in donors]:
                    donors.append(x)
            for x in kept:
                heapq.heappush(last, x)
            if last_next is not None and (len(donors) < depth or donors[-1] > last_next):
                break
            # donors at or above the bound cost more than a gain within it; above it others may be cheaper
            bound = last_below is not None and (len(donors) < depth or donors[-1][0] >= last_below)
            if bound and -g > last_below:
                break
            if not bound and len(donors) == depth and -g > sum(d for d, _ in donors):
                k[to] += depth
                for _, d in donors:
                    k[d] -= 1
                for i in (to, *(d for _, d in donors)):
                    if (x := gain_now(i)) is not None:
                        heapq.heappush(gain, (x, i))
                    if (y := last_now(i)) is not None:
                        heapq.heappush(last, (y, i))
                done, moved = done + 1, True
                break
            if receivers == "top":
                break
            put_back.append(heapq.heappop(gain))
            fresh(gain, gain_now)
        for x in put_back:
            heapq.heappush(gain, x)
        if not moved:
            break
    return k, done


def _before(value, end: tuple[int, int] | None):
    """Rows before (value, object_id) of `end`; all where there is none."""
    return F.lit(True) if end is None else (value < end[0]) | (value == end[0]) & (F.col("object_id") < end[1])


def _changes(depth: int):
    """What an object gains from `depth` more boxes, and what its last box saves; null where it has none to take or give."""
    gain = F.when(F.col("k") + depth <= F.size("curve"), F.element_at("curve", F.col("k")) - F.element_at("curve", F.col("k") + depth))
    last = F.when(F.col("k") > 1, F.element_at("curve", F.greatest(F.col("k") - 1, F.lit(1))) - F.element_at("curve", F.col("k")))
    return gain, last


def exchange_helps(curves: DataFrame, assignment: DataFrame, depth: int = 2) -> bool:
    """Whether the next look-ahead exchange among all objects lowers the volume: that of the largest gain and the least last reductions."""
    gain, last = _changes(depth)
    can = curves.join(assignment, "object_id").select("object_id", gain.alias("gain"), last.alias("last"))
    top = can.where("gain is not null").orderBy(F.desc("gain"), "object_id").head()
    if top is None:
        return False
    donors = can.where((F.col("last").isNotNull()) & (F.col("object_id") != top["object_id"])).orderBy("last", "object_id").limit(depth).select("last").collect()
    return len(donors) == depth and top["gain"] > sum(r[0] for r in donors)


def assign_lookahead(curves: DataFrame, extra: int | None = None, depth: int = 2, mode: str = "sequential", receivers: str = "top", max_objects: int = 200_000, batch: int = 1000, max_rounds: int = 1000, **budget) -> DataFrame:
    """(object_id, k): greedy, then exchanges while they lower the volume.

    `sequential` makes them one by one on the driver, for objects that can give or take (those whose gain exceeds
    the least last reductions, or whose last reduction is below the largest gain), where more than max_objects can for the
    first of them by gain and by last reduction, as long as no other object could have a part in the next one; then the
    objects are chosen anew, until none of all objects can take part. The exchanges are those of the method on all objects.
    `rounds` makes up to `batch` disjoint exchanges at once from ranked donors and receivers; only those
    rows reach the driver. Both keep the number of boxes, lower the volume with each exchange and end when
    the best exchange does not.
    """
    spark = curves.sparkSession
    start = cut(curves.join(assign_greedy(curves, extra, **budget), "object_id"), "greedy")
    gain, last = _changes(depth)
    if mode == "sequential":
        made: dict[int, int] = {}
        for _ in range(max_rounds):
            # exchanges so far: at most those among max_objects objects a pass
            steps = spark.createDataFrame(list(made.items()), "object_id bigint, new_k int")
            now = start.join(F.broadcast(steps), "object_id", "left").select("object_id", "curve", F.coalesce("new_k", "k").alias("k"))
            can = now.withColumns({"gain": gain, "last": last})
            most = can.agg(F.max("gain")).head()[0]
            least = sorted(r[0] for r in can.where("last is not null").orderBy("last").limit(depth).select("last").collect())
            if most is None or len(least) < depth or most <= sum(least):
                return now.select("object_id", "k")
            able = can.where((F.col("gain") > sum(least)) | (F.col("last") < most))
            gain_next = last_next = None
            if able.count() > max_objects:
                each = max(max_objects // 2, depth + 1)
                by_gain = able.where(F.col("gain") > sum(least)).select((-F.col("gain")).alias("v"), "object_id").orderBy("v", "object_id").offset(each).head()
                by_last = able.where(F.col("last") < most).select(F.col("last").alias("v"), "object_id").orderBy("v", "object_id").offset(each).head()
                gain_next, last_next = (tuple(r) if r else None for r in (by_gain, by_last))
                able = able.where(_before(-F.col("gain"), gain_next) & (F.col("gain") > sum(least)) | _before(F.col("last"), last_next) & (F.col("last") < most))
            rows = able.select("object_id", "curve", "k").collect()
            curve_of, k_of = {r[0]: r[1] for r in rows}, {r[0]: r[2] for r in rows}
            new, done = exchange(curve_of, dict(k_of), depth, receivers, gain_above=sum(least), last_below=most, gain_next=gain_next, last_next=last_next)
            made |= {i: k for i, k in new.items() if k != k_of[i]}
            if not done:
                return now.select("object_id", "k")
        raise RuntimeError(f"exchanges go on after {max_rounds} passes")
    else:
        state = start
        for _ in range(max_rounds):
            can = state.withColumns({"gain": gain, "last": last})
            takers = [(r["object_id"], r["gain"]) for r in can.where("gain > 0").orderBy(F.desc("gain"), "object_id").limit(batch).collect()]
            givers = [(r["object_id"], r["last"]) for r in can.where("last is not null").orderBy("last", "object_id").limit(depth * batch + depth).collect()]
            used: set[int] = set()
            moves: dict[int, int] = {}
            at = 0
            for to, g in takers:
                if to in used:
                    continue
                own, spot = [], at
                while spot < len(givers) and len(own) < depth:
                    if givers[spot][0] != to and givers[spot][0] not in used:
                        own.append(givers[spot])
                    spot += 1
                if len(own) < depth or g <= sum(x for _, x in own):
                    break
                at = spot
                used |= {to, *(i for i, _ in own)}
                moves[to] = depth
                moves |= {i: -1 for i, _ in own}
            if not moves:
                break
            steps = spark.createDataFrame(list(moves.items()), "object_id bigint, step int")
            state = cut(state.join(F.broadcast(steps), "object_id", "left").withColumn("k", (F.col("k") + F.coalesce("step", F.lit(0))).cast("int")).drop("step"), "exchange")
        return state.select("object_id", "k")


def assignment_bound(curves: DataFrame, extra: int, rounds: int = 40) -> float:
    """A lower bound on the volume of any assignment: the best Lagrangian value found by bisection, an aggregation a step."""
    low, high = 0.0, float(curves.agg(F.max(F.element_at("curve", 1))).head()[0] or 0) + 1.0
    best = -np.inf
    for _ in range(rounds):
        price = (low + high) / 2
        priced = F.transform("curve", lambda v, i: v + price * i)
        least = F.array_min(priced)
        row = curves.select(least.alias("v"), (F.array_position(priced, least) - 1).alias("boxes")).agg(F.sum("v").alias("v"), F.sum("boxes").alias("b")).head()
        if row["v"] is None:
            return 0.0
        best = max(best, row["v"] - price * extra)
        low, high = (price, high) if row["b"] > extra else (low, price)
    return float(best)
