"""op3 keeps what passes between the JVM and its workers in small rows and batches."""

import random

import pyarrow as pa
from pyspark.sql import functions as F

from stboxes.llm import context_mixing as cm
from stboxes.llm.common import Shared, small_batches

LIMIT = "spark.sql.execution.arrow.maxBytesPerBatch"


def _largest(df):
    """(rows, bytes of the largest batch) of what goes to workers."""

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([b.nbytes])], ["n", "most"])

    return df.mapInArrow(run, "n long, most long").agg(F.sum("n"), F.max("most")).head()


def test_small_batches(spark):
    rows = spark.range(0, 3000, 1, 1).select(F.repeat(F.lit("x"), 4000).alias("text"))
    assert LIMIT not in spark.conf.getAll
    assert _largest(rows)[1] > 8 << 20
    with small_batches(spark):
        n, most = _largest(rows)
    assert n == 3000 and most < 3 << 20
    assert LIMIT not in spark.conf.getAll
    spark.conf.set(LIMIT, "64m")
    try:
        with small_batches(spark):
            assert spark.conf.get(LIMIT) == "64m"
        assert spark.conf.get(LIMIT) == "64m"
    finally:
        spark.conf.unset(LIMIT)


def test_large_slices_go_in_parts(spark, monkeypatch):
    rnd = random.Random(5)
    texts = [" ".join(f"{rnd.getrandbits(28):x}" for _ in range(n)) for n in (400_000, 20, 3)] + [None, "a b"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    model = cm.train(docs.where("doc_id in (1, 2)").select("text"))
    rows = cm._gather(docs.select(F.col("text").alias("__text"), F.lit(True).alias("__train"), "doc_id"), Shared(spark, model), 64, ["doc_id"])
    sizes = rows.select("bucket", F.length("blob").alias("n")).collect()
    assert max(r.n for r in sizes) <= 600_000
    assert sum(r.n for r in sizes if r.bucket < 0) > 800_000  # no part is left out

    few = docs.where("doc_id > 0")
    whole = sorted(cm.scores(few, F.lit(True))[0].collect())
    monkeypatch.setattr(cm, "PART", 50)
    assert sorted(cm.scores(few, F.lit(True))[0].collect()) == whole
    assert [r.doc_id for r in whole] == [1, 2, 3, 4]


def test_scores_are_written_and_read_in_few_rows(spark):
    rows = "spark.sql.parquet.columnarReaderBatchSize"
    usual = spark.conf.get(rows)
    with small_batches(spark):
        assert int(spark.conf.get(rows)) <= 256
    assert spark.conf.get(rows) == usual and rows not in spark.conf.getAll
    docs = spark.createDataFrame([(1, "a b c"), (2, None)], "doc_id long, text string")
    found, n = cm.scores(docs, F.lit(True))
    assert "MapInArrow" not in found._jdf.queryExecution().toString()  # no kernel is left to run under other limits
    assert n == 5 and sorted(r.n_tokens for r in found.collect()) == [1, 4]
