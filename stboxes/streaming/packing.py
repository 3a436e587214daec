"""Online packing of an update stream: a buffer joins the pieces of each object before they are stored.

Every update closes the piece since the object's last one: a box over [last t, t) that spans both
positions. Without packing that box is stored at once. With it, pieces wait in a buffer; when it is full,
objects whose pieces span fewer than pin_span instants are pinned and the others share a budget, a
fraction of the instants they span, by greedy splits and greedy assignment, and leave the buffer. If
pinned pieces hold more than purge_ratio of the buffer, pinned objects are packed too. A target that
must be filled in time order allows no pinning. A shard of objects has a buffer of its own.

A late update, before its object's last one, widens the buffered piece it falls in and leaves the object's
last position as it is; where that piece has left the buffer, the update is refused and counted (`refused`). With
`idle`, objects without an update for so many instants are forgotten at a flush; a later update starts anew.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterable
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.split import _FAR, greedy_kernel, nested_cuts

PACKED = "shard int, flush_id int, object_id bigint, t0 int, t1 int, x_lo bigint, x_hi bigint, y_lo bigint, y_hi bigint, updates bigint, objects bigint, boxes bigint, pinned bigint, purged boolean"
_NAMES = [c.split()[0] for c in PACKED.split(", ")]
_KINDS = [{"int": pa.int32(), "bigint": pa.int64(), "boolean": pa.bool_()}[c.split()[1]] for c in PACKED.split(", ")]
_MOST = int(_FAR)
#: Boxes that are sent on together.
PACKED_ROWS = 1 << 14


@dataclass
class Buffer:
    """The state of one shard."""

    capacity: int
    fraction: float = 0.05
    pin_span: int = 10
    purge_ratio: float = 0.5
    min_update_ratio: float = 0.0
    last: dict = field(default_factory=dict)
    pieces: dict = field(default_factory=dict)
    held: int = 0
    flushes: int = 0
    now: int = -(2**31)
    idle: int = 0
    refused: int = 0

    def add(self, object_id: int, t: int, x: int, y: int) -> list[tuple]:
        """Boxes that leave the buffer before this update: a full buffer is flushed when time moves on, so no piece that left grows."""
        out = self.flush() if t > self.now and self.held >= self.capacity else []
        if t > self.now:
            self.now = t
        before = self.last.get(object_id)
        if before is not None:
            t0, x0, y0 = before
            if t < t0:
                self._late(object_id, t, x, y)
                return out
            own = self.pieces.get(object_id)
            if t > t0:
                piece = (t0, t, x0 if x0 < x else x, x if x0 < x else x0, y0 if y0 < y else y, y if y0 < y else y0)
                if own is None:
                    self.pieces[object_id] = [piece]
                else:
                    own.append(piece)
                self.held += 1
            elif own is not None:  # a second update of an instant widens the piece that ends there
                a = own[-1]
                own[-1] = (a[0], a[1], min(a[2], x), max(a[3], x), min(a[4], y), max(a[5], y))
        self.last[object_id] = (t, x, y)
        return out

    def _late(self, object_id: int, t: int, x: int, y: int) -> None:
        own, widened = self.pieces.get(object_id, []), False
        for i, a in enumerate(own):
            if a[0] <= t <= a[1]:  # an instant between two pieces belongs to both
                own[i], widened = (a[0], a[1], min(a[2], x), max(a[3], x), min(a[4], y), max(a[5], y)), True
        self.refused += not widened

    def flush(self, final: bool = False) -> list[tuple]:
        span = {i: p[-1][1] - p[0][0] for i, p in self.pieces.items()}
        pinned = set() if final else {i for i, s in span.items() if s < self.pin_span}
        purged = sum(len(self.pieces[i]) for i in pinned) > self.purge_ratio * self.held
        if purged or len(pinned) == len(self.pieces):
            pinned = set()
        ready = sorted(i for i in self.pieces if i not in pinned)
        if not ready:
            return []
        updates = sum(len(self.pieces[i]) for i in ready)
        if updates <= self.min_update_ratio * len(ready):  # about one update an object: nothing to join
            chosen = {i: list(range(len(self.pieces[i]))) for i in ready}
        else:
            chosen = self._assign(ready, max(len(ready), int(np.ceil(self.fraction * sum(span[i] for i in ready)))))
        rows = []
        self.held -= updates
        for i in ready:
            own = self.pieces.pop(i)
            if len(own) == 1:
                rows.append((i, *own[0]))
                continue
            for a, b in zip(chosen[i], [*chosen[i][1:], len(own)], strict=True):
                part = own[a:b]
                rows.append((i, part[0][0], part[-1][1], min(p[2] for p in part), max(p[3] for p in part), min(p[4] for p in part), max(p[5] for p in part)))
        told = (updates, len(ready), len(rows), len(pinned), purged)
        self.flushes += 1
        if self.idle:
            self.last = {i: p for i, p in self.last.items() if i in self.pieces or p[0] >= self.now - self.idle}
        return [(self.flushes, *r, *told) for r in rows]

    def _assign(self, ready: list[int], total: int) -> dict[int, list[int]]:
        """First pieces of the boxes of each object; one with a single piece has nothing to share and is left out."""
        rows, cuts = [], {}
        for i in ready:
            own = self.pieces[i]
            if len(own) == 1:
                t0, t1, x0, x1, y0, y1 = own[0]
                if (t1 - t0) * (x1 - x0) * (y1 - y0) >= _MOST:
                    raise OverflowError("an object's volume needs more than 62 bits: normalise the archive first")
                continue
            p = np.array(own, np.int64)
            curve, _, cuts[i] = greedy_kernel(p[:, [2, 4]].T, p[:, [3, 5]].T, p[:, 1] - p[:, 0], len(p))
            least = None
            for k in range(1, len(curve)):
                m = curve[k - 1] - curve[k]
                least = m if least is None else min(least, m)
                rows.append((-least, i, k))
        more = dict.fromkeys(cuts, 0)
        for _, i, _ in sorted(rows)[: total - len(ready)]:
            more[i] += 1
        return {i: nested_cuts(cuts[i], more[i] + 1) for i in cuts}


def routed(samples: DataFrame, shards: int) -> DataFrame:
    """Updates (object_id, t, at, seq, x, y) with the shard of their object."""
    return samples.select("object_id", "t", "at", "seq", F.col("x_lo").alias("x"), F.col("y_lo").alias("y"), F.pmod(F.hash("object_id"), F.lit(shards)).alias("shard"))


def online_piecewise(samples: DataFrame) -> DataFrame:
    """A box for each update, as it comes."""
    from pyspark.sql import Window as W

    ends = samples.groupBy("object_id", "t").agg(F.max_by(F.struct("x_lo", "y_lo"), F.struct("at", "seq")).alias("p"), F.min("x_lo").alias("x0"), F.max("x_lo").alias("x1"), F.min("y_lo").alias("y0"), F.max("y_lo").alias("y1"))
    order = W.partitionBy("object_id").orderBy("t")
    pair = ends.withColumns({"t0": F.lag("t").over(order), "o": F.lag("p").over(order)}).where("t0 is not null")
    return pair.select("object_id", "t0", F.col("t").alias("t1"), F.least("x0", "o.x_lo").alias("x_lo"), F.greatest("x1", "o.x_lo").alias("x_hi"), F.least("y0", "o.y_lo").alias("y_lo"), F.greatest("y1", "o.y_lo").alias("y_hi"))


def _check(target: str, pin_span: int) -> None:
    if target == "versioned" and pin_span:
        raise ValueError("a versioned target is filled in time order: pin_span must be 0")


def online_pack(samples: DataFrame, capacity: int, shards: int = 1, target: str = "spatial", **policy) -> DataFrame:
    """Boxes of the whole stream in time order, a task for each shard; the rest is flushed at the end.

    A task streams its shards' sorted updates and holds a buffer and each object's last position.
    """
    _check(target, policy.get("pin_span", 10))

    def run(batches):
        now, buffer, rows = None, None, []
        for batch in batches:
            for shard, i, t, x, y in zip(*(_listed(batch.column(c)) for c in ("shard", "object_id", "t", "x", "y")), strict=True):
                if shard != now:
                    if buffer:
                        rows += [(now, *r) for r in buffer.flush(final=True)]
                    now, buffer = shard, Buffer(capacity, **policy)
                left = buffer.add(i, t, x, y)
                if left:
                    rows += [(now, *r) for r in left]
                    if len(rows) >= PACKED_ROWS:
                        yield from _batches(rows)
                        rows = []
        if buffer:
            rows += [(now, *r) for r in buffer.flush(final=True)]
        yield from _batches(rows)

    n = int(samples.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    order = (F.col(c).asc_nulls_last() for c in ("shard", "t", "at", "seq", "object_id"))
    return routed(samples, shards).repartition(n, "shard").sortWithinPartitions(*order).mapInArrow(run, PACKED)


def _listed(column: pa.Array) -> list:
    return column.to_pylist() if column.null_count else column.to_numpy().tolist()


def _batches(rows: list[tuple]):
    for lo in range(0, len(rows), PACKED_ROWS):
        columns = zip(*rows[lo : lo + PACKED_ROWS], strict=True)
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, _KINDS, strict=True)], _NAMES)


def stream_pack(updates: DataFrame, capacity: int, target: str = "spatial", close_after_ms: int | None = None, **policy) -> DataFrame:
    """The same on a stream of (shard, object_id, t, x, y, at timestamp), with the buffer in the state of its shard.

    Updates of a micro-batch are put in time order; late rows are treated as the buffer treats them. A
    processing-time timeout flushes the rest of a shard that has gone quiet for close_after_ms; without it (a stream
    that is read to its end once) the rest stays in the state.
    """
    from pyspark.sql.streaming.state import GroupStateTimeout

    _check(target, policy.get("pin_span", 10))

    def run(key, frames: Iterable[pd.DataFrame], state):
        if state.hasTimedOut:
            (raw,) = state.get
            state.remove()
            yield pd.DataFrame([(int(key[0]), *r) for r in pickle.loads(raw).flush(final=True)], columns=_NAMES)
            return
        buffer = pickle.loads(state.get[0]) if state.exists else Buffer(capacity, **policy)
        pdf = pd.concat(list(frames))
        rows = []
        for i, t, x, y in pdf.sort_values(["t", "at", "object_id"])[["object_id", "t", "x", "y"]].itertuples(index=False):
            rows += buffer.add(int(i), int(t), int(x), int(y))
        state.update((pickle.dumps(buffer),))
        if close_after_ms:
            state.setTimeoutDuration(close_after_ms)
        yield pd.DataFrame([(int(key[0]), *r) for r in rows], columns=_NAMES)

    timeout = GroupStateTimeout.ProcessingTimeTimeout if close_after_ms else GroupStateTimeout.NoTimeout
    return updates.groupBy("shard").applyInPandasWithState(run, PACKED, "buffer binary", "append", timeout)


def sink_by_flush(path: str):
    """A foreachBatch writer that writes each batch to a folder of its own, so a repeated batch replaces itself."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return write


def online_measures(packed: DataFrame, piecewise: DataFrame) -> DataFrame:
    """One row: boxes and volume of both, and their ratios in percent."""
    from ..functions.boxes import volume

    a = packed.agg(F.count("*").alias("boxes"), F.sum(volume()).alias("volume"))
    b = piecewise.agg(F.count("*").alias("piecewise_boxes"), F.sum(volume()).alias("piecewise_volume"))
    return a.crossJoin(F.broadcast(b)).withColumns({"boxes_pct": F.round(100 * F.col("boxes") / F.col("piecewise_boxes"), 2), "volume_pct": F.round(100 * F.col("volume") / F.col("piecewise_volume"), 2)})  # one row each
