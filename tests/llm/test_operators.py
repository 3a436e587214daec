"""The training-data operators against brute force, libraries and SQL; nulls, empty and long texts, ties, repeats, clashing names."""

import base64
import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pandas as pd
from stboxes import _tokenizer_assets
import pytest
from conftest import same_rows
from stboxes.llm import byte_bpe, context_mixing, decontaminate, language, private_data, quality, queries, simhash, simhash_similar, token_files, warc, winnowing
from stboxes.llm.common import HashStore, by_bytes, cut, distinct_spans

ODD = [(1, None), (2, ""), (3, "   \n "), (4, "one two"), (5, "one two"), (6, "é ü 漢字 " * 40), (7, "word " * 30_000), (8, "a" * 3000), (None, "no id here"), (9, "x <|endoftext|> ΣΑΣ it's\t　y")]


@pytest.fixture(scope="module")
def odd(spark):
    return cut(spark.createDataFrame(ODD, "doc_id bigint, text string").repartition(3), "odd")


@pytest.fixture(scope="module")
def docs(spark, data):
    return spark.read.parquet(f"{data}/documents.parquet")


@pytest.fixture(scope="module")
def texts(data):
    return pd.read_parquet(f"{data}/documents.parquet").set_index("doc_id")["text"]


@pytest.mark.parametrize("name", sorted(queries.ORACLE_SQL))
def test_against_sql(spark, duck, data, name):
    same_rows(queries.QUERIES[name](spark, data), duck, queries.ORACLE_SQL[name])


@pytest.mark.parametrize("name", sorted(queries.QUERIES))
def test_empty_tables(spark, data, name, tmp_path):
    for t in ("documents", "labels", "benchmark", "pages"):
        spark.read.parquet(f"{data}/{t}.parquet").limit(0).write.parquet(str(tmp_path / f"{t}.parquet"))
    assert queries.QUERIES[name](spark, str(tmp_path)).count() == 0


@pytest.mark.parametrize("name", sorted(set(queries.QUERIES) - {"op2_warc_normaliser"}))
def test_odd_tables(spark, odd, name, tmp_path):
    more = odd.selectExpr("*", "'en' lang", "'s' source", "length(text) n_chars", "1 keys", "2 statistics", "3 spans", "4 ids", "5 fp", "6 run", "7 base", "8 `__text`")
    more.unionByName(more.where("doc_id = 4")).write.parquet(str(tmp_path / "documents.parquet"))
    spark.sql("select 4L doc_id, 1 quality, 0 toxic union all select 2L, 0, 0 union all select null, null, 1").write.parquet(str(tmp_path / "labels.parquet"))
    spark.sql("select 1L item_id, 'one two' text union all select 2L, null union all select 3L, '' union all select null, 'no id here'").write.parquet(str(tmp_path / "benchmark.parquet"))
    out = queries.QUERIES[name](spark, str(tmp_path)).toPandas()
    assert len(out) == len(ODD) + 1
    if name.startswith("op5"):
        hit = out.set_index("doc_id").n_hit
        assert hit[4].max() == 2 and hit[7] == 0 and out[out.doc_id.isna()].n_hit.tolist() == [3]


# op1


def brute_winnow(text, k=winnowing.K, w=winnowing.WINDOW):
    points = np.frombuffer(text.encode("utf-32-le"), "<u4")
    h = winnowing.kgram_hashes(points, k).tolist()
    w = min(w, len(h))
    picked = set()
    for i in range(len(h) - w + 1):
        least = min(h[i : i + w])
        picked.add(max(j for j in range(i, i + w) if h[j] == least))
    return sorted(picked)


@pytest.mark.parametrize("text", ["", "short", "ab" * 200, "a" * 100, "".join(chr(97 + (i * i) % 23) for i in range(500))])
def test_winnow_positions(text):
    hashes, positions = winnowing.winnow(text)
    assert positions.tolist() == (brute_winnow(text) if text else [])


def test_winnow_guarantee_and_blocks(monkeypatch):
    rng = np.random.default_rng(0)
    word = lambda n: "".join(map(chr, rng.integers(97, 123, n)))
    shared = word(winnowing.K + winnowing.WINDOW - 1)
    a, b = word(400) + shared + word(300), word(77) + shared + word(500)
    assert set(winnowing.winnow(a)[0]) & set(winnowing.winnow(b)[0])
    long = word(5000)
    whole = winnowing.winnow(long)
    monkeypatch.setattr(winnowing, "_BLOCK", 333)
    assert all((x == y).all() for x, y in zip(whole, winnowing.winnow(long), strict=True))


def test_edited_texts(spark, data, texts):
    out = winnowing.op1(spark, data).toPandas().set_index("doc_id")
    ids = sorted(texts.index, reverse=True)
    for i, doc in enumerate(ids):
        text, nxt = texts[doc], texts[ids[(i + 1) % len(ids)]]
        half = len(text) // 2
        want = text[: len(text) - half] + nxt[:half]
        assert out.edited_sha256[doc] == hashlib.sha256(want.encode()).hexdigest() and out.n_chars[doc] == len(text)
    by_text = out.groupby(texts.loc[out.index].values).fingerprint.nunique()
    assert (by_text == 1).all()
    assert out.near_edited.mean() > 0.4 and out.near_next.mean() < 0.05


# op2


def test_archives_hold_payloads(spark, data):
    rows = [(1, "http://a", "same"), (2, None, "same"), (3, "c", None), (4, "d", ""), (5, "e", "x\r\n\r\nyé" * 50), (5, "e", "x\r\n\r\nyé" * 50), (None, "n", "same")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string").repartition(3)
    got = warc.read_archives(warc.archive(pages)).toPandas()
    assert len(got) == len(rows)
    kinds = Counter(zip(got.page_id.fillna(-1), got.record_type, strict=True))
    assert kinds == {(1, "revisit"): 1, (2, "response"): 1, (3, "revisit"): 1, (4, "response"): 1, (5, "response"): 1, (5, "revisit"): 1, (-1, "revisit"): 1}
    for r in got.itertuples():
        html = next(h or "" for p, _, h in rows if p == (None if pd.isna(r.page_id) else r.page_id)).encode()
        assert r.payload_bytes == len(html) and base64.b32decode(r.payload_digest) == hashlib.sha1(html).digest()
        assert r.payload == (html if r.record_type == "response" else b"")
    none = warc.read_archives(warc.archive(pages, least=1000)).toPandas()
    assert set(none.record_type) == {"response"}


def test_normaliser_reads_any_layout(tmp_path):
    records = [warc.record(i, "u", b"p" * i, "00" * 20) for i in range(30)]
    whole = zlib.compressobj(9, zlib.DEFLATED, 31)
    raw = whole.compress(b"".join(records[:20])) + whole.flush()
    for r in records[20:]:
        z = zlib.compressobj(1, zlib.DEFLATED, 31)
        raw += z.compress(r) + z.flush()
    path = tmp_path / "x.gz"
    path.write_bytes(raw)
    with path.open("rb") as f:
        assert list(warc.split_records(warc.inflate(f))) == records
    with pytest.raises(ValueError):
        list(warc.split_records(iter([b"".join(records)[:-60]])))


# op3


def test_scores(spark, data, texts):
    out = context_mixing.op3(spark, data).toPandas().set_index("doc_id")
    held = {d: zlib.crc32(str(d).encode()) % 7 == 2 for d in texts.index}
    tokens = {d: [*t.encode().lower().split(), b"\n"] for d, t in texts.items()}
    c = Counter(w for d, t in tokens.items() if not held[d] for w in t)
    n, v = sum(c.values()), len(c)
    for d, t in tokens.items():
        assert out.held_out[d] == held[d] and out.n_tokens[d] == len(t) and out.n_known[d] == sum(c[w] > 0 for w in t)
        assert out.base_score[d] == pytest.approx(sum(np.log10((c[w] + 1) / (n + v + 1)) for w in t))
    assert (out.train_tokens == n).all() and (out.score < 0).all()
    larger = context_mixing.op3(spark, data.replace("sf0.001", "sf0.01")).where("held_out").groupBy().sum("score", "base_score").head()
    assert larger[0] > 0.94 * larger[1]  # better than the base by 6 percent where there are 850 training documents
    assert out[out.held_out].score.sum() > 0.93 * out[out.held_out].base_score.sum()  # and by 7 percent where there are 170
    assert (out.groupby([" ".join(t.lower().split()) for t in texts.loc[out.index]]).score.nunique() == 1).all()


def test_codes_are_complete_and_scores_free_of_company():
    seen = np.zeros((context_mixing.CODES, 256), np.int64)
    seen[::7] = np.arange(256) % 97 * (np.arange(256) < 200)  # bytes never seen have a code as well
    code = context_mixing.Code(seen)
    kraft = (0.5 ** code.size.reshape(-1, 256).astype(float)).sum(1)
    assert code.rows == 1 + len(seen[::7]) and kraft == pytest.approx(np.ones(code.rows))
    counts = context_mixing.Counts(code)
    some = [context_mixing.canonical(t) for t in ("the cat sat", "the cat ran off " * 90, "", "ünïcode Text")]
    counts.add(some)
    model = context_mixing.Model(code, [context_mixing.log_odds(t) for t in counts.tables])
    alone = np.concatenate([model.bits([t]) for t in some])
    assert model.bits(some[::-1])[::-1] == pytest.approx(alone, rel=1e-5)
    packed = np.array([0, 3, 255, 254, 10**12, 0])
    assert (context_mixing._unpack(context_mixing._pack(packed)) == packed).all()


# op4, op9


def test_languages(spark, data, texts):
    lang = pd.read_parquet(f"{data}/documents.parquet").set_index("doc_id").lang
    out = language.op4(spark, data).toPandas().set_index("doc_id")
    held = out[out.held_out]
    assert (held.lang_pred == lang[held.index]).mean() > 0.95
    assert out.score.between(0, 1).all() and set(out.lang_pred) <= {*lang, "und"}
    assert all(out.held_out[d] == (zlib.crc32(str(d).encode()) % 3 == 1) for d in out.index)


def test_no_letters_is_und(spark):
    docs = spark.createDataFrame([(1, "12 !!", "en"), (2, None, "en"), (3, "the cat", "en"), (4, "le chat est", "fr")], "doc_id long, text string, lang string")
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language.identify(docs, language.train(docs)).collect()}
    assert got[1] == ("und", 0.0) == got[2] and got[3][0] == "en" and got[4][0] == "fr"


def test_quality(spark, data):
    labels = pd.read_parquet(f"{data}/labels.parquet").set_index("doc_id").quality
    out = quality.op9(spark, data).toPandas().set_index("doc_id")
    both = out.join(labels, how="inner")
    assert (both[both.held_out].predicted == both[both.held_out].quality).mean() > 0.9
    assert (out.predicted == (out.score >= 0.5)).all() and out.score.between(0, 1).all()


def test_forest_walk_equals_recursion():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(400, 5))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0.5)).astype(float)
    forest = quality.boost(x, y, rounds=10)

    def walk(row, i):
        while forest.left[i] != i:
            i = forest.left[i] if row[forest.feature[i]] <= forest.threshold[i] else forest.right[i]
        return forest.value[i]

    want = [1 / (1 + np.exp(-(forest.start + sum(walk(r, i) for i in forest.roots)))) for r in x]
    assert forest.score(x) == pytest.approx(want)
    assert ((forest.score(x) > 0.5) == y).mean() > 0.95
    assert quality.boost(x[:3], np.ones(3)).score(x[:2]).tolist() == pytest.approx([0.8, 0.8])


# op5


def test_longest_matches(spark):
    words = [f"w{i}" for i in range(40)]
    docs = spark.createDataFrame([(1, " ".join(words[5:25])), (2, " ".join(words[:14]) + " zz"), (3, "none of it")], "doc_id long, text string")
    bench = spark.createDataFrame([(7, " ".join(words))], "item_id long, text string")
    got = {(r["item_pos"]): (r["words"], r["doc_id"], r["doc_pos"]) for r in decontaminate.longest_matches(docs, bench).collect()}
    assert got[0] == (14, 2, 0) and got[5] == (20, 1, 0) and got[15] == (10, 1, 10) and 16 not in got
    assert [r["doc_id"] for r in decontaminate.decontaminate(docs, bench).collect()] == [3]


def test_blocks_give_the_same(spark, data, monkeypatch):
    docs, bench = (spark.read.parquet(f"{data}/{t}.parquet") for t in ("documents", "benchmark"))
    whole = sorted(map(str, decontaminate.contamination(docs, bench).collect()))
    monkeypatch.setattr(decontaminate, "_BLOCK", 2000)
    assert sorted(map(str, decontaminate.contamination(docs, bench).collect())) == whole


# op6


def components_by_force(values, ids, radius=3):
    label = list(range(len(values)))

    def find(i):
        while label[i] != i:
            i = label[i]
        return i

    for i in range(len(values)):
        for j in np.flatnonzero(np.bitwise_count(values[i + 1 :] ^ values[i]) <= radius) + i + 1:
            a, b = find(i), find(int(j))
            label[max(a, b)] = min(a, b)
    least = {}
    for i, d in enumerate(ids):
        least[find(i)] = min(least.get(find(i), d), d)
    return [least[find(i)] for i in range(len(values))]


def test_near_duplicates(spark, data, texts):
    out = simhash.op6(spark, data).toPandas().set_index("doc_id")
    for d, t in texts.items():
        h = simhash.shingle_hashes(t)
        bits = [(int(x) >> b) & 1 for b in range(64) for x in h]
        ones = np.array(bits).reshape(64, -1).sum(1) if len(h) else np.zeros(64)
        assert out.fingerprint[d] == f"{sum(1 << b for b in range(64) if 2 * ones[b] > len(h)):016x}"
    values = out.fingerprint.map(lambda x: int(x, 16)).to_numpy(np.uint64)
    assert out.component_id.tolist() == components_by_force(values, out.index.tolist())
    row = spark.sql("select xxhash64('a b c')").head()[0]
    assert int(simhash.shingle_hashes("A  b\nC")[0]) == row % (1 << 64)


@pytest.mark.parametrize("rows", [40, 16])
def test_hot_blocks(spark, monkeypatch, rows):
    rng = np.random.default_rng(5)
    base = np.uint64(0xABCDEF0123456789)
    values = np.unique(np.array([base ^ np.uint64(sum(1 << int(b) for b in rng.choice(40, rng.integers(0, 9), False))) for _ in range(160)], np.uint64))
    monkeypatch.setattr(simhash, "TILE_ROWS", rows)
    monkeypatch.setattr(simhash, "SMALL", 8)
    nodes = spark.createDataFrame([(int(v),) for v in values.view(np.int64)], "fp long")
    got = {r["node"]: r["root"] for r in simhash.components(simhash.links(nodes)).collect()}
    signed = values.view(np.int64).tolist()
    assert [got.get(v, v) for v in signed] == components_by_force(values, signed)


def test_components_of_a_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(50)] + [(100, 101), (7, 7)], "a long, b long")
    got = {r["node"]: r["root"] for r in simhash.components(edges).collect()}
    assert got == {**{i: 0 for i in range(1, 51)}, 101: 100}


def test_similar_texts_keep_one(spark):
    words = [f"word{i}" for i in range(300)]
    near = words.copy()
    near[150] = "changed"
    rows = [(5, " ".join(words)), (3, " ".join(near)), (9, " ".join(words[::-1])), (4, None), (6, ""), (4, None), (None, " ".join(words)), (11, "a b c"), (10, "a b c")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("node", __import__("pyspark").sql.functions.lit(1))
    got = simhash_similar.one_of_each(docs)
    assert got.columns == docs.columns and sorted(r["doc_id"] for r in got.collect()) == [3, 4, 9, 10]


# op7

RULES = (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]"))


def plain_spans(text):
    out = []
    for kind, (name, rule) in enumerate(RULES):
        for m in re.finditer(rule, text):
            digits = re.sub("[^0-9]", "", m[0])
            good = {"email": True, "ip": all(int(p) <= 255 for p in m[0].split(".")) if name == "ip" else False, "card": 12 <= len(digits) <= 19 and private_data.luhn(digits), "phone": 9 <= len(digits) <= 15}[name]
            if good:
                out.append((m.start(), m.end(), kind))
    return sorted(out, key=lambda s: (s[0], s[2]))


@pytest.mark.parametrize("text", ["a@b@c.com x@y..z q@w.e.", "1.2.3.4.5.6.7.8 999.1.1.1 1.2.3", "4111 1111-1111 1111 4111 1111 1111 1112", "+1 (743) 555-3824, +12 + 3", "@@ .@.x a@-.-", "٣.1.1.1.1", "p@q.com@r.com"])
def test_base_spans(text):
    assert private_data.find(text)[0] == plain_spans(text)


def test_base_spans_of_documents(texts):
    assert all(private_data.find(t)[0] == plain_spans(t) for t in texts)


DISGUISED = {
    "mail john dot doe at example dot com now": "john dot doe at example dot com", "x john [at] mail [dot] example (dot) org y": "john [at] mail [dot] example (dot) org",
    "jоhn＠example．com": "jоhn＠example．com", "call plus one five five five one two three four five six seven ok": "plus one five five five one two three four five six seven",
    "ip one nine two dot one six eight dot one dot one": "one nine two dot one six eight dot one dot one", "a​b@exa​mple.com": "a​b@exa​mple.com",
}


@pytest.mark.parametrize("text", DISGUISED)
def test_disguises_map_back(text):
    spans = private_data.find(text)[1]
    assert [text[a:b] for a, b, _ in spans] == [DISGUISED[text]]
    assert DISGUISED[text] not in private_data.mask(text)


@pytest.mark.parametrize("text", ["meet at noon, dot your i", "one two three and four", "Привет мир", "the dot at the end. at home", "[a] (b) {c}"])
def test_clean_texts_stay(text):
    assert private_data.find(text)[1] == [] and private_data.mask(text) == text


def test_masked_keeps_columns(odd):
    more = odd.selectExpr("*", "length(text) n_chars", "1 spans")
    got = private_data.masked(more)
    assert got.columns == more.columns and got.count() == len(ODD)


# op8


def test_token_files(spark, data, odd):
    from tokenizers import Tokenizer

    own = Tokenizer.from_file(token_files.VOCABULARY)
    manifest, dictionary = token_files.write_ids(odd, f"{token_files.scratch(spark, 'ids')}")
    got = token_files.read_ids(manifest, dictionary, with_ids=True).toPandas().sort_values("start")
    rows = sorted(ODD, key=lambda r: (r[0] is not None, r[0]))
    start = 0
    for r, (doc, text) in zip(got.itertuples(), rows, strict=True):
        ids = [*own.encode(text or "", add_special_tokens=False).ids, 2]
        assert list(r.ids) == ids and r.start == start and r.n_tokens == len(ids) and (doc is None) == pd.isna(r.doc_id)
        assert r.ids_crc32 == zlib.crc32(np.array(ids, "<u4").tobytes())
        start += len(ids)
    path = next(r["path"] for r in manifest.collect() if len(token_files.read_document(r["path"], dictionary, 4)))
    assert token_files.read_document(path, dictionary, 4)[0].tolist() == [*own.encode("one two", add_special_tokens=False).ids, 2]
    with pytest.raises(ValueError):
        token_files.read_document(path, dictionary + b"x", 4)


# op10


@pytest.fixture(scope="module")
def tiktok():
    import tiktoken

    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=byte_bpe.read_ranks(byte_bpe.RANKS), special_tokens={})


def test_bpe_equals_library(spark, data, texts, tiktok):
    out = byte_bpe.op10(spark, data).toPandas().set_index("doc_id")
    for d, t in texts.items():
        ids = tiktok.encode_ordinary(t)
        assert out.n_tokens[d] == len(ids) and out.ids_sha256[d] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert out.decoded_sha256[d] == hashlib.sha256(t.encode()).hexdigest()


def test_bpe_round_trip_of_odd_texts(odd, tiktok):
    back = byte_bpe.decode(byte_bpe.encode(odd, keep=["doc_id", "text"]).withColumnRenamed("ids", "x"), "x", ["doc_id", "text"])
    assert all(bytes(r["bytes"]).decode() == (r["text"] or "") for r in back.collect())
    got = {r["text"]: list(r["ids"]) for r in byte_bpe.encode(odd, keep=["text"]).collect()}
    assert all(got[t] == tiktok.encode_ordinary(t or "") for _, t in ODD)


def test_long_words_and_query_agree(tiktok):
    bpe = byte_bpe.ByteBpe(byte_bpe.RANKS)
    for word in (b"aaaaabababab" * 30, b"internationalisation", bytes(range(256))):
        ids, _ = bpe.contract([word])
        assert bpe.contract_long(word) == ids.tolist() == tiktok._encode_single_piece(word)


# helpers


def test_hash_store():
    store = HashStore()
    rng = np.random.default_rng(2)
    keys = rng.integers(0, 1 << 60, (500, 2)).astype(np.uint64)
    keys[250:, 0] = keys[:250, 0]  # halves that agree are told apart by the others
    rng.shuffle(keys)
    for part in np.array_split(keys, 9):
        store.add(part, np.repeat(part[:, 1] % np.uint64(1000), 2).astype(np.uint32), np.full(len(part), 2))
    ids, ends = store.take(store.find(keys))
    assert (ids == np.repeat(keys[:, 1] % np.uint64(1000), 2)).all() and ends[-1] == 2 * len(keys)
    assert (store.find(np.array([[1, 2], [keys[0, 0], 5]], np.uint64)) == -1).all()


def test_distinct_spans():
    data = np.frombuffer(b"abcdeabcfde", np.uint8)
    found, which = distinct_spans(data, np.array([0, 3, 5, 8, 9, 9, 11]))
    assert [found[i] for i in which] == [b"abc", b"de", b"abc", b"f", b"", b"de"] and len(found) == 4


def test_slices_by_bytes():
    import pyarrow as pa

    batch = pa.RecordBatch.from_pydict({"text": ["x" * 10, None, "y" * 50, "", "z" * 5]})
    parts = list(by_bytes([batch], "text", 20))
    assert sum(p.num_rows for p in parts) == 5 and len(parts) > 1
