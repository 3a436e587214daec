"""op3 against plain Python: weights through whole documents, pieces of long ones, the mixture over stretches."""

import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash

from stboxes.llm import context_mixing as cm


def widths(n):
    """Sizes of the blocks of n decisions."""
    at, out = 0, []
    while at < n:
        size = next((w for limit, w in cm.SCHEDULE if at < limit), cm.LARGEST)
        out.append((at, min(size, n - at), size))
        at += size
    return out


def plain_costs(model, text):
    """Bits of each byte of one document, one decision after another."""
    stream = cm.Stream([text], model.code)
    contexts = stream.contexts()
    w, scale, costs = [cm.START] * len(model.odds), 1.0, np.zeros(len(text))
    for lo, n, size in widths(len(stream.entry)):
        pulls = []
        for i in range(lo, lo + n):
            e = int(stream.entry[i])
            node = cm._scrambled(np.array([e]))
            own = [model.odds[0][e >> 1] / cm.STEPS]
            own += [model.odds[k][cm._slots(c[stream.byte[i]], node, bits)[0]] / cm.STEPS for k, (c, (_, bits)) in enumerate(zip(contexts, cm.CONTEXTS, strict=True), 1)]
            sign = (e & 1) * 2 - 1
            z = sum(a * b for a, b in zip(w, own, strict=True))
            grown = math.exp(-min(16, max(-16, sign * scale * z)))
            costs[stream.byte[i]] += math.log2(1 + grown)
            pulls.append((sign * grown / (1 + grown), z, own))
        rate = 1 / math.sqrt(size)
        for pull, z, own in pulls:
            scale += cm.REFINE * rate * pull * z
            w = [a + cm.RATE * rate * pull * b for a, b in zip(w, own, strict=True)]
    return costs


def model_of(texts):
    seen = np.zeros((cm.CODES, 256), np.int64)
    for t in texts:
        raw = np.frombuffer(b"\n" * cm.CODE_ORDER + t, np.uint8)
        np.add.at(seen, (cm.code_rows(raw), raw[cm.CODE_ORDER :]), 1)
    assert np.array_equal(np.bincount(cm.code_counts(texts), minlength=seen.size), seen.ravel())
    counts = cm.Counts(cm.Code(seen))
    counts.add(*cm._pieces(texts))
    return cm.Model(counts.code, [cm.log_odds(t) for t in counts.tables])


@pytest.fixture(scope="module")
def some():
    rng = random.Random(2)
    words = ["".join(rng.choices("abcdefgh", k=rng.randrange(2, 8))) for _ in range(60)]
    return [cm.canonical(" ".join(rng.choices(words, k=n))) for n in (2, 400, 1500, 30)] + [b"\n"]


def test_long_documents_adapt_to_their_end(some):
    model = model_of(some[1:2])
    for found, text in zip(model.bits(some), some, strict=True):
        assert found == pytest.approx(plain_costs(model, text).sum(), rel=1e-4)
    starts = [np.array([0, 2, 50]) if len(t) > 99 else np.array([0]) for t in some]
    parts = model.bits(some, starts)
    assert parts == pytest.approx(np.concatenate([np.add.reduceat(plain_costs(model, t), s) for t, s in zip(some, starts, strict=True)]), rel=1e-3)


def test_pieces_carry_their_state(some, monkeypatch):
    monkeypatch.setattr(cm, "PIECE", 4096)
    model = model_of(some[1:2])
    long_ = cm.canonical(" ".join(t.decode() for t in some[2:3] * 4))
    parts, before = cm._pieces([long_])
    assert b"".join(parts) == long_ and all(len(b) == cm.PAD for b in before)
    whole = cm.Stream([long_], model.code)
    assert np.array_equal(np.concatenate([cm.Stream([p], model.code, [b]).entry for p, b in zip(parts, before, strict=True)]), whole.entry)
    starts = np.array([0, 10, 4095, 4096, 4097, 9000, len(long_) - 1])
    found = model.bits([long_], [starts])
    assert found == pytest.approx(np.add.reduceat(plain_costs(model, long_), starts), rel=0.1, abs=0.5)  # steps begin anew at a piece
    assert model.bits([long_])[0] == pytest.approx(found.sum())


def test_counts_are_plain_counts_and_a_byte_stays_in_a_line(some):
    model = model_of(some)
    counts = cm.Counts(model.code)
    counts.add(some[:2])
    counts.add(some[2:] + some[2:3])
    plain = [np.zeros_like(t) for t in counts.tables]
    for t in [*some, some[2]]:
        stream = cm.Stream([t], model.code)
        np.add.at(plain[0], stream.entry, 1)
        for table, context, (_, bits) in zip(plain[1:], stream.contexts(), cm.CONTEXTS, strict=True):
            slots = cm._slots(context[stream.byte], cm._scrambled(stream.entry), bits).astype(np.int64)
            np.add.at(table, (slots << 1) | (stream.entry & 1), 1)
            lines = slots // cm.LINE
            assert (lines[1:] == lines[:-1])[stream.byte[1:] == stream.byte[:-1]].all()
    assert all(np.array_equal(a, b) for a, b in zip(counts.tables, plain, strict=True))


def test_word_contexts_follow_word_and_code(some):
    model = model_of(some)
    stream = cm.Stream([cm.canonical("x" * 9000 + " abcdefgh zabcdefgh abcdefgh")], model.code)
    word, seven = stream.context("word"), stream.context(7)
    assert len(set(word[:9000].tolist())) > 8990  # places beyond the table's end are told apart as well
    assert (word[9001:9010] == word[-9:]).sum() >= 8 and seven[-1] == seven[-10]
    assert not (word[-6:-1] == word[-15:-10]).any()  # the same bytes in a longer word


def plain_stretches(text):
    """(words, words recalled) of each stretch."""
    words, out, at = text.split(), [], 0
    key = [int.from_bytes(xxhash.xxh3_128_digest(w + b" ")[:8], "little") for w in words]
    full = (1 << 64) - 1
    for i in range(len(words)):
        mixed = (key[i] * 0x9E3779B97F4A7C15 + (key[i - 1] if i else 0)) & full
        mixed = ((mixed ^ (mixed >> 29)) * 0xBF58476D1CE4E5B9) & full
        if (mixed >> 40) % cm.STRETCH == 0 or i == len(words) - 1:
            out.append((tuple(words[at : i + 1]), tuple(words[max(0, at - cm.RECALL) : at])))
            at = i + 1
    return out or [((), ())]


def test_scores_against_plain_mixture(spark, data, tmp_path, monkeypatch):
    """The whole operator: counts in dicts and a loop over stretches, over the tables' own costs of bytes."""
    docs = spark.read.parquet(f"{data}/documents.parquet").where("doc_id < 90").select("doc_id", "text")
    held = lambda d: zlib.crc32(str(d).encode()) % 7 == 2
    rows = {r[0]: cm.canonical(r[1]) for r in docs.collect()}
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    out = cm.op3(spark, str(tmp_path)).toPandas().set_index("doc_id")
    told = [t for d, t in rows.items() if not held(d)]
    model = model_of(told)
    c, recalled, paired = Counter(), Counter(), Counter()
    for t in told:
        c.update([*t.split(), b"\n"])
        for words, before in plain_stretches(t):
            recalled[before] += 1
            paired[before, words] += 1
    n, v = sum(c.values()), len(c)
    for d, t in rows.items():
        at, weight, total, stretches = 0, list(cm.EXPERTS), 0.0, plain_stretches(t)
        begins = np.cumsum([0, *(sum(len(w) + 1 for w in words) for words, _ in stretches[:-1])])
        mixed = model.bits([t], [begins])
        for i, (words, before) in enumerate(stretches):
            end = len(t) if i == len(stretches) - 1 else at + sum(len(w) + 1 for w in words)
            by_words = sum(math.log2((c[w] + 1) / (n + v + 1)) for w in (*words, *([b"\n"] if end == len(t) else [])))
            gains = [-float(mixed[i]), by_words]
            if recalled[before] > 1:
                gains.append(math.log2((paired[before, words] - 1) / recalled[before]) if paired[before, words] > 1 else -math.inf)
            at = end
            mass = sum(weight[: len(gains)])
            share = [w / mass * 2 ** (g - max(gains)) for w, g in zip(weight, gains, strict=False)]
            total += max(gains) + math.log2(sum(share))
            prior = sum(cm.EXPERTS[: len(gains)])
            for j, s in enumerate(share):
                weight[j] = mass * ((1 - cm.SHARE) * s / sum(share) + cm.SHARE * cm.EXPERTS[j] / prior)
        assert out.score[d] * math.log2(10) == pytest.approx(total, rel=1e-3, abs=1e-2), d


def test_words_that_a_rolling_hash_confuses(spark, tmp_path):
    """Thue-Morse words of 2048 letters differ in every other letter and are counted apart."""
    one = "".join("ab"[bin(i).count("1") & 1] for i in range(2048))
    two = "".join("ba"[bin(i).count("1") & 1] for i in range(2048))
    spark.createDataFrame([(i, t) for i, t in enumerate([one, one, two, f"{one} {two}"] * 5)], "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    out = cm.op3(spark, str(tmp_path)).toPandas().set_index("doc_id")
    c = Counter(w for i in range(20) if zlib.crc32(str(i).encode()) % 7 != 2 for w in [*(([one], [one], [two], [one, two])[i % 4]), "\n"])
    n, v = sum(c.values()), len(c)
    assert v == 3
    for i in range(20):
        assert out.base_score[i] == pytest.approx(sum(math.log10((c[w] + 1) / (n + v + 1)) for w in [*(([one], [one], [two], [one, two])[i % 4]), "\n"]))
