"""SimHash near-duplicates: fingerprints of word shingles, tiled exact comparison, components.

Every pair of fingerprints within the radius is found exactly. Distinct fingerprints are dealt by
each of radius + 1 blocks of their bits: two that differ in at most `radius` bits agree in one block
at least. The fingerprints that share a block value are sorted by population count, cut into tiles and
compared tile against tile by exclusive-or and bit count; tile pairs whose population counts differ by
more than the radius are skipped. Of the links in a group only a spanning star is kept. A block value
with more than TILE_ROWS fingerprints is cut into parts, and each pair of parts is a group of its own,
so no group is larger than two parts. Components of the stars are found by rounds of joins, each
written to the shared folder.

Defined cases: a null, empty or blank text has fingerprint zero, linked like any other; a text with
fewer words than a shingle has one shingle of them all; equal fingerprints are one node, so groups of
copies of any size cost one row; null ids never are a component's id unless it has no other.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import by_bytes, cut, table

SHINGLE, RADIUS, SEED = 3, 3, 42
TILE, SMALL, TILE_ROWS = 512, 128, 16_384


def shingle_hashes(text: str | None, size: int = SHINGLE) -> np.ndarray:
    """XXH64 of each shingle of lower-cased (A-Z) words, repeats included."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    joined = b" ".join(words)
    digest = xxhash.xxh64_intdigest
    n = len(words) - size + 1
    if n <= 1:
        return np.array([digest(joined, SEED)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.r_[0, ends[:-1] + 1]
    return np.fromiter([digest(joined[a:b], SEED) for a, b in zip(starts[:n].tolist(), ends[size - 1 :].tolist(), strict=True)], np.uint64, n)


def fingerprint_of(hashes: np.ndarray) -> int:
    if not len(hashes):
        return 0
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        bits = np.unpackbits(hashes[at : at + (1 << 16)].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones += bits.sum(0, dtype=np.int64)
    return int((np.uint64(1) << np.flatnonzero(2 * ones > len(hashes)).astype(np.uint64)).sum(dtype=np.uint64))


def fingerprints(docs: DataFrame, text_col: str = "text", keep: list[str] | None = None, size: int = SHINGLE) -> DataFrame:
    """`keep` columns and fp, the fingerprint as a signed long."""
    keep = keep or ["doc_id"]
    narrow = docs.select(F.col(text_col).alias("__text"), *keep)

    def run(batches):
        for batch in by_bytes(batches, "__text"):
            values = np.array([fingerprint_of(shingle_hashes(t, size)) for t in batch.column(0).to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(values.view(np.int64))], [*keep, "fp"])

    kept = ", ".join(f"`{c}` {narrow.schema[c].dataType.simpleString()}" for c in keep)
    return narrow.mapInArrow(run, f"{kept}, fp long")


def _spanning(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Least index reachable from each of n nodes by the links (a, b)."""
    label = np.arange(n)
    while len(a):
        least = np.minimum(label[a], label[b])
        np.minimum.at(label, label[a], least)
        np.minimum.at(label, label[b], least)
        while (np.take(label, label) != label).any():
            label = label[label]
        open_ = label[a] != label[b]
        a, b = a[open_], b[open_]
    return label


def tile_pairs(values: np.ndarray, radius: int = RADIUS, tile: int = TILE):
    """Pairs (i, j) of fingerprints at most `radius` bits apart, as indexes into values, a tile pair at a time."""
    weight = np.bitwise_count(values)
    order = np.argsort(weight, kind="stable")
    values, weight = values[order], weight[order].astype(np.int64)
    for i in range(0, len(values), tile):
        one = values[i : i + tile]
        high = weight[min(i + tile, len(values)) - 1]
        for j in range(i, len(values), tile):
            if weight[j] - high > radius:
                break
            near = np.bitwise_count(one[:, None] ^ values[None, j : j + tile]) <= radius
            x, y = np.nonzero(np.triu(near, 1) if i == j else near)
            if len(x):
                yield order[i + x], order[j + y]


def _stars(group: np.ndarray, values: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """(fingerprint, root) for linked fingerprints of sorted groups; the root is a fingerprint of the same group."""
    start = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
    size = np.diff(np.r_[start, len(group)])
    a, b = [], []
    index = np.flatnonzero(np.repeat(size <= SMALL, size))
    left = np.repeat(size, size)[index] - (index - np.repeat(start, size)[index])  # rows from here to the end of the group
    step = 1
    while len(index := index[(more := left > step)]):
        left = left[more]
        near = np.bitwise_count(values[index] ^ values[index + step]) <= radius
        a.append(index[near])
        b.append(index[near] + step)
        step += 1
    for s, n in zip(start[size > SMALL], size[size > SMALL], strict=True):
        own = np.arange(n)
        for x, y in tile_pairs(values[s : s + n], radius):  # joined tile by tile: no list of all pairs
            own = _spanning(n, own[x], own[y])[own]
        moved = np.flatnonzero(own != np.arange(n))
        a.append(own[moved] + s)
        b.append(moved + s)
    if not a:
        return values[:0], values[:0]
    label = _spanning(len(values), np.concatenate(a), np.concatenate(b))
    moved = np.flatnonzero(label != np.arange(len(values)))
    return values[moved], values[label[moved]]


def links(nodes: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(a, b): for distinct fingerprints `fp`, links that span every group within the radius."""
    spark = nodes.sparkSession
    blocks = radius + 1
    edges = [64 * i // blocks for i in range(blocks + 1)]
    keyed = F.array(*[F.struct(F.lit(i).alias("block"), (F.shiftrightunsigned("fp", lo).bitwiseAND(F.lit((1 << (hi - lo)) - 1))).alias("value")) for i, (lo, hi) in enumerate(zip(edges, edges[1:], strict=False))])
    dealt = nodes.select("fp", F.explode(keyed).alias("k")).select("fp", "k.*")
    parts = dealt.groupBy("block", "value").agg(F.ceil(F.count("*") / TILE_ROWS).cast("int").alias("parts"))
    own = F.pmod(F.hash("fp"), "parts")
    paired = dealt.join(parts.where("parts > 1"), ["block", "value"], "left").withColumn("parts", F.coalesce("parts", F.lit(1))).withColumn("own", own)
    paired = paired.select("fp", "block", "value", "own", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other"))
    grouped = paired.select("fp", F.xxhash64("block", "value", F.least("own", "other"), F.greatest("own", "other")).alias("grp"))
    grouped = grouped.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "grp").sortWithinPartitions("grp")

    def run(batches):
        held = None
        for batch in batches:
            rows = np.stack([batch.column(1).to_numpy(), batch.column(0).to_numpy()])
            held = rows if held is None else np.concatenate([held, rows], 1)
            done = int(np.searchsorted(held[0], held[0, -1])) if held.shape[1] else 0  # the last group may go on
            if done:
                yield _told(*_stars(held[0, :done], held[1, :done].view(np.uint64), radius))
                held = held[:, done:]
        if held is not None and held.shape[1]:
            yield _told(*_stars(held[0], np.ascontiguousarray(held[1]).view(np.uint64), radius))

    return grouped.mapInArrow(run, "a long, b long")


def _told(a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], ["a", "b"])


def components(edges: DataFrame, a: str = "a", b: str = "b", rounds: int = 60) -> DataFrame:
    """(node, root) for every node of the links, root being the least node of its component.

    Alternating rounds: every node hands its greater neighbours to its least one, then the rest, until
    all are stars. Each round has two combined aggregations and two joins on one key, whose hot keys
    the engine splits, and ends in a written table.
    """
    x, y = F.col(a), F.col(b)
    now = cut(edges.where(x != y).select(F.greatest(x, y).alias("u"), F.least(x, y).alias("v")).distinct(), "links")

    def state(df):
        return df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).head()

    seen = state(now)
    for _ in range(rounds):
        if not seen[0]:
            break
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u")
        after = cut(small.where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v"))).distinct(), "links")
        told = state(after)
        now = after
        if told == seen:
            break
        seen = told
    else:
        raise RuntimeError(f"no fixpoint after {rounds} rounds")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SHINGLE, radius: int = RADIUS) -> DataFrame:
    """(id, fp, component_id) for every row: the least id reachable over links of fingerprints."""
    own = cut(fingerprints(docs, text_col, [id_col], size), "fingerprints")
    nodes = own.groupBy("fp").agg(F.min(id_col).alias("least"))
    stars = components(links(nodes.select("fp"), radius))
    rooted = nodes.join(stars, F.col("fp") == F.col("node"), "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    named = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    by_fp = rooted.join(named, "root").select("fp", "component_id")
    return own.join(by_fp, "fp").select(id_col, "fp", "component_id")


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
