"""Near-duplicates of similarity LEAST or more over five-word shingles: candidates by SimHash tiles, exact sets.

A document's node is the set of its shingle hashes; copies, and texts with the same set, share one node.
A node has a SimHash fingerprint, a sketch (the least hash in each of BINS bins, 16 bits) and KEYS
least-hash keys. Pairs of similarity s share a key but for a chance of (1 - s) ** KEYS, 0.03 % at 0.8.
The nodes of a key are tiled by population count and compared by exclusive-or and bit count, skipping
tile pairs that differ by more than WIDE bits in their counts; pairs within WIDE bits whose sketches
estimate LOOSE or more are linked, and of the links in a group a spanning star is kept. This only finds
candidates: at 0.8 the estimate has a standard deviation of 0.025, so LOOSE is four of them below LEAST.

Pairs are decided on the sets themselves. The nodes of a component of loose links meet with their sets, and
every pair within WIDE bits that is not joined already is counted exactly. Components of these exact links
are the groups. A key with more than TILE_ROWS nodes, or a component above PART_ROWS nodes or PART_HASHES
hashes, is cut into parts and each pair of parts is a group.

Defined cases: null, empty and blank texts have the empty set and are one node; a text with fewer words
than a shingle has one shingle of them all.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_bytes, cut, give_back_memory, under_plain_names
from .simhash import SMALL, TILE_ROWS, _spanning, components, fingerprint_of, shingle_hashes, tile_pairs

SHINGLE, LEAST, LOOSE = 5, 0.8, 0.7
BINS, KEYS, WIDE = 256, 5, 26
PART_ROWS, PART_HASHES = 512, 1 << 21
_CHUNK, _SETS_AT_ONCE = 20_000, 1 << 19
_MIX = [(0x9E3779B97F4A7C15 * (2 * i + 1)) & ((1 << 64) - 1) | 1 for i in range(1, KEYS + 1)]


def sketch(hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(BINS uint16, 0 where empty; KEYS least hashes) of a set of hashes."""
    bins = np.zeros(BINS, np.uint16)
    keys = np.empty(KEYS, np.uint64)
    if len(hashes):
        mixed = hashes * np.uint64(0xD6E8FEB86659FD93)
        mixed ^= mixed >> np.uint64(32)
        mixed = np.sort(mixed)  # bins are by the high bits, so each bin's least comes first
        where = (mixed >> np.uint64(56)).astype(np.int64)
        first = np.r_[True, where[1:] != where[:-1]]
        value = ((mixed[first] >> np.uint64(20)) & np.uint64(0xFFFF)).astype(np.uint16)
        bins[where[first]] = np.maximum(value, 1)
        for i, m in enumerate(_MIX):
            # two rounds: products of one hash with related numbers have their least at the same hash too often
            x = (hashes ^ np.uint64(m)) * np.uint64(0xFF51AFD7ED558CCD)
            x ^= x >> np.uint64(33)
            x *= np.uint64(0xC4CEB9FE1A85EC53)
            x ^= x >> np.uint64(33)
            keys[i] = x.min() ^ np.uint64(i)
    else:
        keys[:] = 0
    return bins, keys


def nodes_of(docs: DataFrame, text_col: str, keep: list[str], size: int = SHINGLE) -> DataFrame:
    """`keep` columns, node (digest of the shingle set), fp, sketch, keys."""
    narrow = docs.select(F.col(text_col).alias("__text"), *keep)

    def run(batches):
        for batch in by_bytes(batches, "__text"):
            node, fp, sketches, keys = [], [], [], []
            for text in batch.column(0).to_pylist():
                own = np.unique(shingle_hashes(text, size))
                fp.append(fingerprint_of(own))  # of the set, as the node: repeats do not count
                bins, least = sketch(own)
                # position-free digest of the set
                node.append(int((own * np.uint64(0xA0761D6478BD642F) ^ (own >> np.uint64(29))).sum(dtype=np.uint64)))
                sketches.append(bins.tobytes())
                keys.append(least.view(np.int64))
            signed = lambda x: pa.array(np.array(x, np.uint64).view(np.int64))
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], signed(node), signed(fp), pa.array(sketches, pa.binary()), pa.array(keys, pa.list_(pa.int64()))], [*keep, "node", "fp", "sketch", "keys"])

    kept = ", ".join(f"`{c}` {narrow.schema[c].dataType.simpleString()}" for c in keep)
    return narrow.mapInArrow(run, f"{kept}, node long, fp long, sketch binary, keys array<long>")


def _verified(label: np.ndarray, left: np.ndarray, right: np.ndarray, sketches: np.ndarray, least: float) -> np.ndarray:
    """Join labels by the pairs whose sketches agree, some at a time; pairs joined already are passed over."""
    for at in range(0, len(left), _CHUNK):
        a, b = left[at : at + _CHUNK], right[at : at + _CHUNK]
        apart = label[a] != label[b]
        a, b = a[apart], b[apart]
        if not len(a):
            continue
        x, y = sketches[a], sketches[b]
        same = ((x == y) & (x != 0)).sum(1)
        good = same >= least * ((x != 0) | (y != 0)).sum(1)
        a, b = label[a[good]], label[b[good]]
        label = _spanning(len(label), a, b)[label]
    return label


def _stars(group, node, fp, sketches, least, wide):
    start = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
    size = np.diff(np.r_[start, len(group)])
    label = np.arange(len(group))
    index = np.flatnonzero(np.repeat((size <= SMALL) & (size > 1), size))
    left = np.repeat(size, size)[index] - (index - np.repeat(start, size)[index])
    step = 1
    while len(index := index[(more := left > step)]):
        left = left[more]
        near = np.bitwise_count(fp[index] ^ fp[index + step]) <= wide
        label = _verified(label, index[near], index[near] + step, sketches, least)
        step += 1
    for s, n in zip(start[size > SMALL], size[size > SMALL], strict=True):
        own = np.arange(n)
        for a, b in tile_pairs(fp[s : s + n], wide):  # joined tile by tile: no list of all pairs
            own = _verified(own, a, b, sketches[s : s + n], least)
        label[s : s + n] = own + s
    moved = np.flatnonzero(label != np.arange(len(label)))
    return pa.RecordBatch.from_arrays([pa.array(node[moved]), pa.array(node[label[moved]])], ["a", "b"])


def links(nodes: DataFrame, least: float = LOOSE, wide: int = WIDE) -> DataFrame:
    """(a, b): loose links of distinct nodes that span every group."""
    spark = nodes.sparkSession
    dealt = nodes.select("node", "fp", "sketch", F.explode(F.array_distinct("keys")).alias("key"))
    counts = nodes.select(F.explode(F.array_distinct("keys")).alias("key")).groupBy("key").count()
    hot = counts.where(F.col("count") > TILE_ROWS).select("key", F.ceil(F.col("count") / TILE_ROWS).cast("int").alias("parts"))
    # keys of more than TILE_ROWS nodes: fewer than KEYS / TILE_ROWS of the nodes
    paired = dealt.join(hot, "key", "left").withColumn("parts", F.coalesce("parts", F.lit(1))).withColumn("own", F.pmod(F.hash("node"), "parts"))
    paired = paired.select("node", "fp", "sketch", "key", "own", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other"))
    grouped = paired.select("node", "fp", "sketch", F.xxhash64("key", F.least("own", "other"), F.greatest("own", "other")).alias("grp"))
    grouped = grouped.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "grp").sortWithinPartitions("grp")

    def arrays(batch):
        return [batch.column(3).to_numpy(), batch.column(0).to_numpy(), batch.column(1).to_numpy().view(np.uint64), np.frombuffer(b"".join(batch.column(2).to_pylist()), np.uint16).reshape(-1, BINS)]

    def run(batches):
        held = None
        for batch in batches:
            for at in range(0, batch.num_rows, 10_000):
                rows = arrays(batch.slice(at, 10_000))
                held = rows if held is None else [np.concatenate(x) for x in zip(held, rows, strict=True)]
                done = int(np.searchsorted(held[0], held[0][-1]))
                if done:
                    yield _stars(*(x[:done] for x in held), least, wide)
                    held = [x[done:] for x in held]
        if held is not None:
            yield _stars(*held, least, wide)

    return grouped.mapInArrow(run, "a long, b long")


def _exact(node: np.ndarray, fp: np.ndarray, sets: list[np.ndarray], least: float, wide: int) -> tuple[np.ndarray, np.ndarray]:
    """(node, node it is joined to): stars of the pairs of one group with similarity `least` or more."""
    n = len(node)
    label, size = np.arange(n), np.array([len(x) for x in sets])
    for i in range(n - 1):
        j = np.flatnonzero(label[i + 1 :] != label[i]) + i + 1
        j = j[np.bitwise_count(fp[j] ^ fp[i]) <= wide]
        # the similarity is at most the ratio of the sizes
        j = j[np.minimum(size[j], size[i]) >= least * np.maximum(size[j], size[i]) - 1e-9]
        while len(j) and size[i]:
            # some sets at a time, so what is held stays small
            part = j[: max(1, int(np.searchsorted(np.cumsum(size[j]), _SETS_AT_ONCE, "right")))]
            j = j[len(part) :]
            theirs = np.concatenate([sets[k] for k in part])
            hit = sets[i][np.minimum(np.searchsorted(sets[i], theirs), size[i] - 1)] == theirs
            both = np.add.reduceat(hit, np.cumsum(size[part]) - size[part], dtype=np.int64)
            for k in part[both >= least * (size[part] + size[i] - both) - 1e-9]:
                if label[k] != label[i]:
                    x, y = label[i], label[k]
                    label[label == max(x, y)] = min(x, y)
            j = j[label[j] != label[i]]
    moved = np.flatnonzero(label != np.arange(n))
    return node[moved], node[label[moved]]


def _sets(texts: DataFrame, size: int) -> DataFrame:
    """(root, node, fp, n, hashes) from (text, root, node, fp): the sorted shingle hashes of each text."""

    def run(batches):
        for batch in by_bytes(batches, "__text", 2 << 20):
            sets = [np.unique(shingle_hashes(t, size)) for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array([len(x) for x in sets], pa.int64()), pa.array([x.tobytes() for x in sets], pa.binary())], ["root", "node", "fp", "n", "hashes"])

    return texts.select("__text", "root", "node", "fp").mapInArrow(run, "root long, node long, fp long, n long, hashes binary")


def exact_links(sets: DataFrame, least: float = LEAST, wide: int = WIDE) -> DataFrame:
    """(a, b): links of nodes with similarity `least` or more that span every group of the same root."""
    spark = sets.sparkSession
    weight = sets.groupBy("root").agg(F.greatest(F.ceil(F.count("*") / PART_ROWS), F.ceil(F.sum("n") / PART_HASHES)).cast("int").alias("parts"))
    # a row for each root above a part: fewer than nodes / PART_ROWS + hashes / PART_HASHES
    paired = sets.join(F.broadcast(weight.where("parts > 1")), "root", "left").withColumn("parts", F.coalesce("parts", F.lit(1))).withColumn("own", F.pmod(F.hash("node"), "parts"))
    paired = paired.select("root", "node", "fp", "hashes", "own", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other"))
    grouped = paired.select("node", "fp", "hashes", F.xxhash64("root", F.least("own", "other"), F.greatest("own", "other")).alias("grp"))
    grouped = grouped.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "grp").sortWithinPartitions("grp", "node")

    def told(rows):
        node, fp, sets_ = zip(*rows, strict=True)
        a, b = _exact(np.array(node, np.int64), np.array(fp, np.int64).view(np.uint64), [np.frombuffer(x, np.uint64) for x in sets_], least, wide)
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    def run(batches):
        rows, now = [], None
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                for node, fp, hashes, grp in zip(*(c.to_pylist() for c in batch.slice(at, 256).columns), strict=True):
                    if grp != now and rows:
                        if len(rows) > 1:
                            yield told(rows)
                        rows = []
                    now = grp
                    rows.append((node, fp, hashes))
        if len(rows) > 1:
            yield told(rows)
        give_back_memory()

    return grouped.mapInArrow(run, "a long, b long")


def one_of_each(docs: DataFrame, text_col: str = "text", size: int = SHINGLE, least: float = LEAST) -> DataFrame:
    """Rows of docs, one of each group: that of the least doc_id, null ids last, then by a hash of the text.

    Rows that repeat id and text are one row here. Rows are told apart by id and text hash, both
    functions of the row, so a rerun on other executors or splits picks the same. Other columns may have any names.
    """
    return under_plain_names(docs, ["doc_id", text_col], lambda plain: _one_of_each(plain, text_col, size, least))


def _one_of_each(docs: DataFrame, text_col: str, size: int, least: float) -> DataFrame:
    rows = docs.withColumn("__text_hash", F.xxhash64(text_col))
    rank = F.struct(F.col("doc_id").isNull().alias("no"), "doc_id", F.col("__text_hash").alias("hash"))
    made = nodes_of(rows, text_col, ["__text_hash", "doc_id"], size)
    # a row for each node: the least row and, the same for all of the node, its features
    own = cut(made.groupBy("node").agg(F.min(rank).alias("least"), F.count("*").alias("rows"), F.first("fp").alias("fp"), F.first("sketch").alias("sketch"), F.first("keys").alias("keys")), "nodes")
    repeated = rows.groupBy("doc_id", "__text_hash").count().where("count > 1").limit(1).count()
    loose = components(links(own))
    members = loose.select("node", "root").unionByName(loose.select(F.col("root").alias("node"), "root").distinct())
    members = own.join(members, "node").select("node", "root", "fp", F.col("least.doc_id").alias("__id"), F.col("least.hash").alias("__hash"))
    # any text of a node has its set, so that of its least row is fetched
    texts = rows.select(F.col(text_col).alias("__text"), "doc_id", "__text_hash").join(members, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__text_hash") == F.col("__hash")))
    if repeated:
        texts = texts.dropDuplicates(["node"])
    stars = components(exact_links(cut(_sets(texts, size), "sets"), least))
    rooted = own.select(F.col("node").alias("own"), "least").join(stars, F.col("own") == F.col("node"), "left").select("least", F.coalesce("root", "own").alias("root"))
    kept = rooted.groupBy("root").agg(F.min("least").alias("least")).select(F.col("least.doc_id").alias("__id"), F.col("least.hash").alias("__hash"))
    picked = rows.join(kept, rows["doc_id"].eqNullSafe(kept["__id"]) & (rows["__text_hash"] == kept["__hash"]), "left_semi")
    if repeated:
        picked = picked.dropDuplicates(["doc_id", "__text_hash"])
    return picked.drop("__text_hash")
