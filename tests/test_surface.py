"""Sources, sinks, SQL functions, plans."""

import pytest
from pyspark.sql import functions as F
from stboxes.functions import boxes as B
from stboxes.functions.registered import hull_nd, register
from stboxes.index import build as I
from stboxes.operators import measures as M
from stboxes.operators import query as Q
from stboxes.operators import represent as R
from stboxes.operators import split as S
from stboxes.sources import archives, generators, tables
from stboxes.sources.pages_source import BoxSlabs, PushingBoxSlabs


@pytest.fixture(scope="module")
def boxes(spark, data):
    return R.boxes_uniform(archives.cells_of(spark, data, "walk"), 4).cache()


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json", "csv"])
def test_box_formats(spark, boxes, tmp_path, fmt):
    path = str(tmp_path / fmt)
    boxes.write.format(fmt).save(path)
    key = ["object_id", "piece_no", "t0", "t1", "x_lo", "x_hi", "y_lo", "y_hi"]
    assert set(map(tuple, tables.read_boxes(spark, path, fmt).select(key).collect())) == set(map(tuple, boxes.select(key).collect()))


def test_slabs_and_buckets(spark, data, boxes, tmp_path):
    tables.write_boxes(boxes, str(tmp_path / "slabs"))
    back = spark.read.parquet(str(tmp_path / "slabs"))
    assert back.count() == boxes.count() and "slab" in back.columns
    tables.write_cells_bucketed(archives.cells_of(spark, data, "walk"), "bucketed_cells", 4)
    cells = spark.table("bucketed_cells")
    plan = cells.groupBy("object_id").agg(F.count("*"))._jdf.queryExecution().toString()
    assert "Exchange" not in plan.split("== Physical Plan ==")[1]
    spark.sql("drop table bucketed_cells")


def test_data_source_prunes(spark, boxes, tmp_path):
    I.write_versioned(boxes, str(tmp_path / "v"))
    spark.dataSource.register(BoxSlabs)
    read = spark.read.format("box_slabs").option("path", str(tmp_path / "v")).option("q1", 40).option("q2", 50).load()
    want = I.read_versioned(spark, str(tmp_path / "v"), 40, 50)
    assert read.count() == want.count() and {r[0] for r in read.select("slab").distinct().collect()} == {2, 3}
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(PushingBoxSlabs)
    pushed = spark.read.format("box_slabs_pushing").option("path", str(tmp_path / "v")).load().where("slab >= 2 and slab <= 3")
    assert pushed.count() == want.count() and pushed.rdd.getNumPartitions() < 8


def test_sql_functions(spark, boxes):
    register(spark)
    boxes.createOrReplaceTempView("boxes")
    a = spark.sql("select sum(box_volume(t0, t1, x_lo, x_hi, y_lo, y_hi)) v, sum(box_surface(t0, t1, x_lo, x_hi, y_lo, y_hi)) s from boxes").head()
    b = boxes.agg(F.sum(B.volume()), F.sum(B.surface())).head()
    assert tuple(a) == tuple(b)
    cells = spark.sql("select * from cells_of(3, 5, 0, 3, 9, 9)").collect()
    assert [tuple(c) for c in cells] == [(3, 4, 0, 2, 9, 9), (4, 5, 1, 3, 9, 9)]


def test_hull_of_vectors(spark, data):
    cells = archives.dims_cells(spark, data, 2)
    hull = hull_nd()
    got = {r[0]: list(r[1]) for r in cells.groupBy("object_id").agg(hull(F.col("lo"))).collect()}
    want = cells.groupBy("object_id").agg(*[f(F.col("lo")[i]) for f in (F.min, F.max) for i in (0, 1)]).collect()
    assert got == {r[0]: list(r)[1:] for r in want}


def test_box_algebra(spark):
    df = spark.sql("select 0 a_t0, 4 a_t1, 0L a_x_lo, 10L a_x_hi, 0L a_y_lo, 10L a_y_hi, 2 b_t0, 6 b_t1, 5L b_x_lo, 20L b_x_hi, 8L b_y_lo, 9L b_y_hi")
    got = df.select(B.volume("a_"), B.surface("a_"), B.margin("a_"), B.overlap("a_", "b_"), B.hull_volume("a_", "b_"), B.enlargement("a_", "b_"), B.merge_increase("a_", "b_"), B.min_distance2(F.lit(13), F.lit(14), "a_"), B.max_distance2(F.lit(13), F.lit(14), "a_")).head()
    assert tuple(got) == (400, 360, 24, 10, 1200, 800, 740, 25, 365)


def test_figure_of_three_objects(spark):
    """One object moving through four places, one shrinking over [1, 5), one from 2 on: at 3 only the first lies in the area."""
    rows = [(1, 0, 1, 2, 1, 1, 1, 1), (1, 1, 2, 4, 3, 3, 3, 3), (1, 2, 4, 5, 5, 5, 4, 4), (1, 3, 5, 6, 6, 6, 6, 6), (2, 0, 1, 3, 7, 9, 7, 9), (2, 1, 3, 5, 7, 8, 7, 8), (3, 0, 2, 9, 9, 9, 1, 1)]
    boxes = spark.createDataFrame(rows, tables.BOX)
    query = spark.createDataFrame([(0, 2, 4, 2, 4, 3, 3)], "query_id bigint, qx_lo bigint, qx_hi bigint, qy_lo bigint, qy_hi bigint, q1 int, q2 int")
    assert [r["object_id"] for r in Q.range_query(boxes, query).collect()] == [1]


def test_plans_at_scale(spark, data):
    """No nested loop where keys exist, one shuffle for a split, filters and columns in the scan."""
    cells = archives.cells_of(spark, data, "walk")
    plan = Q.range_query(R.boxes_uniform(cells, 4), Q.make_queries(spark, 10, 5))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan
    flat = spark.createDataFrame([], tables.CELL)
    assert M.exchanges_in(S.split_greedy(flat, 4)) == 1
    scan = archives.customer_samples(spark, data)._jdf.queryExecution().toString()
    assert "l_comment" not in scan and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double>" in scan


def test_generators_repeat(spark):
    for f in (generators.gen_road, generators.gen_city, generators.gen_goals):
        a = set(map(str, f(spark, 20).collect()))
        assert a == set(map(str, f(spark, 20).repartition(7).collect())) and len(a) > 20


def test_generated_archives_have_the_published_shape(spark):
    """Functions an object near 22, 55 and 3; cells follow one another; a box of a function covers its cells."""
    for f, low, high in ((generators.gen_road, 18, 27), (generators.gen_city, 48, 62), (generators.gen_goals, 2.1, 4.0)):
        made = f(spark, 120).cache()
        objects, functions = made.select("object_id").distinct().count(), made.count()
        assert objects == 120 and low <= functions / objects <= high
        cells = R.segment_cells(made).cache()
        life = cells.groupBy("object_id").agg(F.count("*").alias("n"), (F.max("t1") - F.min("t0")).alias("life"))
        assert life.where("n <> life").count() == 0
        boxes = R.boxes_of_functions(made)
        assert boxes.count() == functions
        own = cells.join(boxes.select("object_id", *(F.col(c).alias(f"b_{c}") for c in ("t0", "t1", "x_lo", "x_hi", "y_lo", "y_hi"))), "object_id")
        inside = own.where("t0 >= b_t0 and t1 <= b_t1 and x_lo >= b_x_lo and x_hi <= b_x_hi and y_lo >= b_y_lo and y_hi <= b_y_hi")
        assert inside.select("object_id", "cell_no").distinct().count() == cells.count()
        moving = cells.where("x_lo < x_hi or y_lo < y_hi").count()
        assert moving > 0.9 * cells.count()


def test_curved_cells_hold_their_function(spark):
    """Degree 2 against points of the function at many fractions of each step."""
    made = generators.gen_goals(spark, 10).collect()
    cells = {(r["object_id"], r["t0"]): r for r in R.segment_cells(spark.createDataFrame(made)).collect()}
    for s in made:
        for i in range(8 * (s["t1"] - s["t0"]) + 1):
            u = i / 8 / (s["t1"] - s["t0"])
            x, y = (c[0] + c[1] * u + c[2] * u * u for c in (s["cx"], s["cy"]))
            r = cells[s["object_id"], min(s["t1"] - 1, s["t0"] + i // 8)]
            assert r["x_lo"] - 1e-6 <= x <= r["x_hi"] + 1e-6 and r["y_lo"] - 1e-6 <= y <= r["y_hi"] + 1e-6


def test_measures(spark, boxes, data):
    single = R.boxes_single(archives.cells_of(spark, data, "walk"))
    assert 0 < M.volume_reduction(boxes, single).head()["reduction_pct"] < 100
    size = M.index_size(I.build(boxes, "mv", 8, 2)).head()
    assert size["records"] - size["copies"] == boxes.count() and size["bytes"] == 4096 * size["pages"]
    assert M.io_gain(3, 4) == 25 and M.gap_to_optimal(110, 100) == 10
