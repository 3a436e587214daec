import random

from stboxes.operators import query as Q

FIELDS = "object_id bigint, t0 int, t1 int, x_lo bigint, x_hi bigint, y_lo bigint, y_hi bigint"


def plain(rows):
    known = [r for r in rows if None not in r]
    return sorted((a[1], a[0], b[0]) for a in known for b in known if a[1] == b[1] and a[0] < b[0] and a[3] <= b[4] and a[4] >= b[3] and a[5] <= b[6] and a[6] >= b[5])


def test_cells_of_any_reach_meet_once(spark, monkeypatch):
    monkeypatch.setattr(Q, "COPRESENT_ROWS", 7)
    rng = random.Random(4)
    rows = []
    for i in range(60):
        for t in range(3):
            x, y = rng.randrange(-40, 40), rng.randrange(-40, 40)
            rows.append((i, t, t + 1, x, x + rng.randrange(12), y, y + rng.randrange(12)))
    rows += [(100, 1, 2, -(10**12), 10**12, -(10**12), 10**12), (101, 1, 2, 0, 10**15, 0, 0), (102, 1, 2, None, 3, 0, 0), (5, 1, 2, -40, 40, -40, 40), (103, 9, 10, 0, 0, 0, 0)]
    cells = spark.createDataFrame(rows, FIELDS)
    for df in (cells, cells.repartition(5)):
        assert sorted(map(tuple, Q.copresent(df, 4).collect())) == plain(rows)
    assert Q.copresent(cells.where("t0 = 9"), 4).count() == 0 == Q.copresent(cells.limit(0), 4).count()
