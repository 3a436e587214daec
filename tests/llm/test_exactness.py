"""Texts that rolling hashes confuse, whole tables against the libraries, long stretches of white space, names that clash."""

import hashlib
import time
import zlib

import numpy as np
import pandas as pd
from stboxes import _tokenizer_assets
import pytest

import corpus_pipeline
from stboxes.llm import byte_bpe, decontaminate, private_data, simhash, token_files
from stboxes.llm.common import cut

#: Two strings of 2048 letters whose polynomial hashes modulo 2**64 agree for every base.
ONE = "".join("ab"[bin(i).count("1") & 1] for i in range(2048))
TWO = "".join("ba"[bin(i).count("1") & 1] for i in range(2048))


@pytest.fixture(scope="module")
def confusing(spark):
    return cut(spark.createDataFrame([(1, ONE), (2, TWO), (3, f"x {ONE} {TWO} y"), (4, f"x {TWO} {ONE} y")], "doc_id long, text string").coalesce(1), "confusing")


def test_byte_bpe_of_confusing_texts(confusing):
    import tiktoken

    wanted = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=byte_bpe.read_ranks(byte_bpe.RANKS), special_tokens={})
    for r in byte_bpe.encode(confusing, keep=["doc_id", "text"]).collect():
        assert list(r["ids"]) == wanted.encode_ordinary(r["text"])
    back = byte_bpe.decode(byte_bpe.encode(confusing, keep=["doc_id", "text"]), keep=["text"]).collect()
    assert all(bytes(r["bytes"]).decode() == r["text"] for r in back)


def test_token_files_of_confusing_texts_and_all_documents(spark, confusing, data, tmp_path):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(token_files.VOCABULARY)
    manifest, dictionary = token_files.write_ids(confusing, str(tmp_path / "ids"))
    texts = dict(confusing.collect())
    for r in token_files.read_ids(manifest, dictionary, with_ids=True).collect():
        assert list(r["ids"]) == [*library.encode(texts[r["doc_id"]], add_special_tokens=False).ids, token_files.END]
    larger = data.replace("sf0.001", "sf0.01")
    got = token_files.op8(spark, larger).toPandas().sort_values("doc_id")
    table = pd.read_parquet(f"{larger}/documents.parquet").sort_values("doc_id")
    lists = [np.array([*e.ids, token_files.END], "<u4") for e in library.encode_batch([t or "" for t in table.text], add_special_tokens=False)]
    assert got.n_tokens.tolist() == [len(x) for x in lists] and got.ids_crc32.tolist() == [zlib.crc32(x.tobytes()) for x in lists]
    assert got.start.tolist() == np.cumsum([0, *map(len, lists)])[:-1].tolist()


def test_byte_bpe_of_all_documents(spark, data):
    import tiktoken

    larger = data.replace("sf0.001", "sf0.01")
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=byte_bpe.read_ranks(byte_bpe.RANKS), special_tokens={})
    got = byte_bpe.op10(spark, larger).toPandas().set_index("doc_id")
    for doc, text in pd.read_parquet(f"{larger}/documents.parquet").set_index("doc_id").text.items():
        ids = library.encode_ordinary(text)
        assert got.n_tokens[doc] == len(ids) and got.ids_sha256[doc] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert got.decoded_sha256[doc] == hashlib.sha256(text.encode()).hexdigest()


def test_windows_of_confusing_words(spark, confusing):
    bench = spark.createDataFrame([(7, f"x {ONE} {TWO} y")], "item_id long, text string")
    found = {r["doc_id"]: (r["n_hit"], r["longest"], r["longest_at"]) for r in decontaminate.contamination(confusing, bench).collect()}
    assert found == {1: (0, 0, -1), 2: (0, 0, -1), 3: (4, 4, 0), 4: (0, 0, -1)}


def test_longest_runs_against_plain_search(spark):
    rng = np.random.default_rng(4)
    text = lambda n: " ".join(rng.choice(list("abc"), n))
    items = [(f"i{i}", text(n)) for i, n in enumerate((25, 14, 4, 11, 40))]
    docs = [(i, text(30) + " " + items[i % 5][1][2 * (i % 3) : 2 * (i % 3) + 40] + " " + text(9)) for i in range(30)]
    got = {r["doc_id"]: (r["longest"], r["longest_at"]) for r in decontaminate.contamination(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id string, text string")).collect()}
    for i, d in docs:
        words, best = d.split(), (0, -1)
        for _, t in items:
            item = t.split()
            for a in range(len(words)):
                for b in range(len(item)):
                    n = 0
                    while a + n < len(words) and b + n < len(item) and words[a + n] == item[b + n]:
                        n += 1
                    if n >= min(decontaminate.WINDOW, len(item)) and (n, -a) > (best[0], -best[1]):
                        best = (n, a)
        assert got[i] == best, (i, d)


@pytest.mark.parametrize("text", ["(" + " " * 1_000_000, "( at" + " " * 500_000, "x@" + "\n" * 500_000 + "y", "a dot b " * 60_000, "1 " * 200_000, "0" * 9000 + ".1.1.1"])
def test_private_data_in_linear_time(text):
    began = time.time()
    private_data.find(text)
    assert time.time() - began < 20


def test_brackets_take_the_blanks_around_them():
    assert private_data.mask("write ann   ( at )  mail \n [dot] org now") == "write [EMAIL] now"


def test_tiles_join_as_all_pairs():
    rng = np.random.default_rng(1)
    base = rng.integers(0, 1 << 62, 40).astype(np.uint64)
    values = np.unique(base[rng.integers(0, 40, 900)] ^ (np.uint64(1) << rng.integers(0, 64, 900).astype(np.uint64)))
    pairs = {tuple(sorted(p)) for a, b in simhash.tile_pairs(values, 2, 64) for p in zip(a.tolist(), b.tolist(), strict=True)}
    near = np.bitwise_count(values[:, None] ^ values[None]) <= 2
    assert pairs == set(zip(*(x.tolist() for x in np.nonzero(np.triu(near, 1))), strict=True))


CLASHING = "1 n_hit, 2 items, 3 hits, 4 n_words, 5 n_items, 6 `__text`, 7 `__quality`, 8 `__text_hash`, 9 node, 10 fp, 11 `keys`, 12 `__id`, 13 ids, 14 least, 15 spans"


@pytest.mark.parametrize("name, stage", corpus_pipeline.STAGES)
def test_stages_with_odd_rows(spark, data, name, stage, tmp_path):
    rows = [(1, None), (2, ""), (3, " \n "), (4, "one two"), (4, "one two"), (None, "no id here"), (None, None), (5, "word " * 30_000), (6, "(" + " " * 300_000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("doc_id", "text", "'en' lang", "cast(null as string) source", "cast(length(text) as bigint) n_chars", *CLASHING.split(", "))
    out = stage(spark, docs, data)
    got = out.toPandas()
    if name != corpus_pipeline.STAGES[-1][0]:
        assert out.columns == docs.columns
        assert (got.n_hit == 1).all() and (got["__text_hash"] == 8).all() and (got.spans == 15).all()
    if name == "simhash near-dedup":
        assert sorted(got.doc_id.dropna()) == [1, 4, 5, 6] and got.doc_id.isna().sum() == 1  # blank texts are one; null ids last
    elif name != "quality classifier":
        assert len(got) == len(rows)
    empty = stage(spark, docs.limit(0), data)
    assert empty.count() == 0 and empty.columns == out.columns


def test_pipeline_on_empty_tables(spark, data, tmp_path):
    for t in ("documents", "labels", "benchmark"):
        spark.read.parquet(f"{data}/{t}.parquet").limit(0).write.parquet(str(tmp_path / f"{t}.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
