"""Online packing: coverage, limits, the stream against the batch."""

import pytest
from pyspark.sql import functions as F
from stboxes.sources import archives
from stboxes.sources.tables import replay_stream
from stboxes.streaming import packing, windows


def test_packed_boxes_cover_the_pieces(spark, data):
    samples = archives.walk_samples(spark, data).cache()
    pieces = packing.online_piecewise(samples).cache()
    packed = packing.online_pack(samples, 100, 3).cache()
    own = packed.select("object_id", *(F.col(c).alias(f"p_{c}") for c in ("t0", "t1", "x_lo", "x_hi", "y_lo", "y_hi")))
    inside = pieces.join(own, "object_id").where("t0 >= p_t0 and t1 <= p_t1 and x_lo >= p_x_lo and x_hi <= p_x_hi and y_lo >= p_y_lo and y_hi <= p_y_hi")
    assert inside.select("object_id", "t0").distinct().count() == pieces.count()
    assert packed.count() < pieces.count()
    told = packing.online_measures(packed, pieces).head()
    assert told["volume"] >= told["piecewise_volume"]


def test_a_full_budget_keeps_every_piece(spark, data):
    samples = archives.walk_samples(spark, data).cache()
    packed = packing.online_pack(samples, 10**9, 1, fraction=10.0)
    assert packed.count() == packing.online_piecewise(samples).count()


def test_versioned_target_refuses_pins(spark, data):
    samples = archives.walk_samples(spark, data)
    with pytest.raises(ValueError):
        packing.online_pack(samples, 100, target="versioned")


def test_pins_and_purge():
    b = packing.Buffer(4, pin_span=10, purge_ratio=0.9)
    for i, t in ((1, 0), (1, 1), (1, 2), (2, 27), (2, 30), (1, 30)):
        assert not b.add(i, t, t, t)
    out = b.add(3, 31, 0, 0)
    assert {r[1] for r in out} == {1} and b.held == 1 and 2 in b.pieces  # the short one stays
    assert b.flush(final=True)[0][1] == 2
    c = packing.Buffer(2, pin_span=10, purge_ratio=0.5)
    for i, t in ((1, 0), (2, 0), (1, 1), (2, 1)):
        c.add(i, t, t, t)
    assert {r[1] for r in c.add(1, 2, 2, 2)} == {1, 2}  # all pinned: purged


def test_late_updates_widen_or_are_refused():
    b = packing.Buffer(100, pin_span=0)
    for t in (0, 10):
        b.add(1, t, t, t)
    b.add(1, 5, 50, 0)  # inside the piece [0, 10)
    b.add(1, 12, 12, 12)
    b.add(1, 10, 70, 70)  # where two pieces meet: both
    assert b.pieces[1] == [(0, 10, 0, 70, 0, 70), (10, 12, 10, 70, 10, 70)] and b.last[1] == (12, 12, 12)
    b.flush(final=True)
    b.add(1, 3, 0, 0)
    assert b.refused == 1 and b.last[1][0] == 12 and not b.pieces
    b.idle, b.now = 5, 40
    b.add(2, 41, 0, 0)
    b.add(2, 42, 1, 1)
    b.flush(final=True)
    assert set(b.last) == {2}


def test_late_updates_leave_pieces_apart():
    import random

    rng = random.Random(3)
    for _ in range(200):
        b, out = packing.Buffer(6, pin_span=3, fraction=0.4), []
        steps = [(rng.randrange(3), t + rng.choice((0, 0, 0, -4, -9))) for t in range(10, 60)]
        for i, t in steps:
            out += b.add(i, t, rng.randrange(100), rng.randrange(100))
        out += b.flush(final=True)
        for i in range(3):
            own = sorted(r[2:4] for r in out if r[1] == i)
            assert all(x[1] == y[0] for x, y in zip(own, own[1:], strict=False))  # neither gaps nor overlaps


def test_stream_equals_batch(spark, data, tmp_path):
    samples = packing.routed(archives.walk_samples(spark, data), 2)
    samples.orderBy("t", "at", "seq").coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(samples.schema).parquet(str(tmp_path / "in"))
    out = packing.stream_pack(stream, 60)
    run = out.writeStream.foreachBatch(packing.sink_by_flush(str(tmp_path / "out"))).option("checkpointLocation", str(tmp_path / "check")).trigger(availableNow=True).start()
    run.awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out"))
    whole = packing.online_pack(archives.walk_samples(spark, data), 60, 2)
    key = ["shard", "flush_id", "object_id", "t0", "t1", "x_lo", "x_hi", "y_lo", "y_hi"]
    a, b = set(map(tuple, got.select(*key).collect())), set(map(tuple, whole.select(*key).collect()))
    assert a and a <= b  # the batch also flushes what is left


def test_windows_on_a_stream(spark, data, tmp_path):
    events = spark.read.parquet(f"{data}/events.parquet")
    events.orderBy("ts").coalesce(1).write.parquet(str(tmp_path / "events"))
    updates = windows.event_updates(replay_stream(spark, str(tmp_path / "events")))
    run = windows.tumbling(updates, late="1 hour").writeStream.format("memory").queryName("hulls").outputMode("append").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c")).start()
    run.awaitTermination()
    batch = set(map(tuple, windows.tumbling(windows.event_updates(events)).collect()))
    got = set(map(tuple, spark.sql("select * from hulls").collect()))
    assert got and got <= batch


def test_late_rows_are_counted(spark):
    rows = spark.sql("select 1L object_id, timestamp'2024-01-05' ts, 0 seq union all select 1L, timestamp'2024-01-01', 1 union all select 1L, timestamp'2024-01-06', 2")
    assert tuple(windows.late_counts(rows).head()) == (1, 2, 1)
