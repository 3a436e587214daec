"""The pipeline's stages against plain Python, stage by stage on its predecessor's rows."""

import hashlib

import corpus_pipeline
from stboxes.llm import byte_bpe, private_data
from stboxes.llm.common import cut


def test_stages(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    columns = docs.columns
    kept = {r["doc_id"] for r in docs.collect()}
    for n, (name, stage) in enumerate(corpus_pipeline.STAGES):
        before = {r["doc_id"]: r["text"] for r in docs.collect()}
        docs = cut(stage(spark, docs, data), "stage")
        rows = docs.collect()
        ids = {r["doc_id"] for r in rows}
        assert len(rows) == len(ids) and ids <= kept
        kept = ids
        if n < 4:
            assert docs.columns == columns
        if name.startswith("simhash"):
            texts = [r["text"] for r in rows]
            assert len(texts) == len(set(texts))
            gone = {hashlib.sha256(before[i].encode()).hexdigest() for i in before.keys() - ids}
            assert gone
        if name.startswith("benchmark"):
            words = lambda t: "".join(c.lower() if c.isascii() and c.isalnum() or ord(c) > 127 else " " for c in t).split()
            windows = set()
            for (t,) in spark.read.parquet(f"{data}/benchmark.parquet").select("text").collect():
                w = words(t)
                windows |= {tuple(w[i : i + min(10, len(w))]) for i in range(max(1, len(w) - 9))} if w else set()
            for i, t in before.items():
                w = words(t)
                hit = any(tuple(w[j : j + 10]) in windows for j in range(len(w)))
                assert (i in ids) == (not hit)
        if name == "pii":
            for r in rows:
                assert r["text"] == private_data.mask(before[r["doc_id"]]) and r["n_chars"] == len(r["text"])
        if name.startswith("byte"):
            bpe = byte_bpe.ByteBpe(byte_bpe.RANKS)
            for r in rows:
                assert b"".join(bpe.decode(__import__("numpy").array(r["ids"]), __import__("numpy").array([len(r["ids"])]))).decode() == before[r["doc_id"]] and r["n_tokens"] == len(r["ids"])


def test_run(spark, data):
    out = corpus_pipeline.run(spark, data)
    assert out.columns == ["doc_id", "n_tokens", "ids"] and out.count() > 0
