"""The pipeline's near-duplicate stage against the shingle sets."""

import random

import numpy as np
import pytest

from stboxes.llm import simhash_similar


def words(rng, n):
    return [f"w{rng.randrange(10**6)}" for _ in range(n)]


def test_repeats_do_not_part_near_copies(spark):
    """Texts with almost the same set of shingles, one with a line twenty times more often."""
    rows = []
    for i in range(40):
        rng = random.Random(i)
        body, line = words(rng, 300), words(rng, 8)
        other = body.copy()
        other[150] = "edited"
        rows += [(2 * i, " ".join(body + line * 2)), (2 * i + 1, " ".join(other + line * 20))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    nodes = {r["doc_id"]: r for r in simhash_similar.nodes_of(docs, "text", ["doc_id"]).collect()}
    apart = [int(np.bitwise_count(np.uint64((nodes[2 * i]["fp"] ^ nodes[2 * i + 1]["fp"]) & (2**64 - 1)))) for i in range(40)]
    assert max(apart) <= simhash_similar.WIDE


def test_same_set_has_one_fingerprint(spark):
    rng = random.Random(5)
    line = words(rng, 12)
    docs = spark.createDataFrame([(1, " ".join(line * 3)), (2, " ".join(line * 9))], "doc_id long, text string")
    assert len({(r["node"], r["fp"]) for r in simhash_similar.nodes_of(docs, "text", ["doc_id"]).collect()}) == 1


def sets_of(rows):
    return {i: frozenset(tuple(t.split()[k : k + 5]) for k in range(len(t.split()) - 4)) for i, t in rows}


def brute(sets, least=0.8):
    """The least id of each group of sets alike by `least` or more."""
    ids, root = sorted(sets), {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            both = len(sets[a] & sets[b])
            if both >= least * (len(sets[a]) + len(sets[b]) - both) - 1e-9:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return [i for i in ids if find(i) == i]


def near(seed, families=60):
    """Families of texts whose edits put them on both sides of 0.8, some linked only by a third."""
    rng, rows = random.Random(seed), []
    for _ in range(families):
        body = words(rng, rng.choice([30, 80, 250]))
        for _ in range(5):
            copy = body.copy()
            for k in rng.sample(range(len(copy)), max(1, len(copy) * rng.randrange(1, 7) // 200)):
                copy[k] = f"e{rng.randrange(10**6)}"
            rows.append(" ".join(copy + words(rng, 8) * rng.randrange(4)))
    rng.shuffle(rows)
    return list(enumerate(rows))


@pytest.mark.parametrize("part", [512, 2])
def test_groups_are_those_of_exact_similarity(spark, monkeypatch, part):
    monkeypatch.setattr(simhash_similar, "PART_ROWS", part, raising=False)
    rows = near(7)
    sets = sets_of(rows)
    alike = [len(a & b) / len(a | b) for a in sets.values() for b in sets.values() if a is not b]
    assert sum(0.75 <= s < 0.8 for s in alike) > 30 and sum(0.8 <= s < 0.85 for s in alike) > 30
    got = simhash_similar.one_of_each(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(r["doc_id"] for r in got.collect()) == brute(sets)


def test_least_hash_keys_are_independent():
    """At 0.82 all KEYS keys miss with chance 0.02 %; keys that move together miss fifty times as often."""
    rng, missed = np.random.default_rng(1), 0
    for _ in range(3000):
        h = rng.integers(0, 2**64, 366, dtype=np.uint64)
        missed += not (simhash_similar.sketch(h[:333])[1] == simhash_similar.sketch(np.r_[h[:300], h[333:]])[1]).any()
    assert missed <= 5


def test_repeated_lines_are_joined(spark):
    rng = random.Random(3)
    rows = []
    for i in range(20):
        body, line = words(rng, 300), words(rng, 8)
        rows += [(2 * i, " ".join(body + line * 2)), (2 * i + 1, " ".join(["edited"] + body[1:] + line * 20))]
    got = simhash_similar.one_of_each(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(r["doc_id"] for r in got.collect()) == list(range(0, 40, 2))
