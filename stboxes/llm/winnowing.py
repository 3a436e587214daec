"""Winnowing document fingerprints.

A text's k-grams of code points get rolling polynomial hashes; of every w consecutive hashes the
least is kept, the rightmost of equal ones, with its position. Two texts that share a passage of at
least w + k - 1 code points share a kept hash of it.

Defined cases: a null text counts as empty and has no hashes; a text shorter than k has one hash, of
the whole text; one with fewer than w hashes keeps their least. Equal texts have equal fingerprints.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import by_bytes, powers, table

K, WINDOW = 20, 31
_BLOCK = 1 << 20


def kgram_hashes(points: np.ndarray, k: int = K) -> np.ndarray:
    """32-bit hashes (in uint64) of all k-grams; of the whole where there are fewer than k points."""
    n = len(points)
    if not n:
        return np.empty(0, np.uint64)
    k = min(k, n)
    up, down = powers(n + 1)
    sums = np.empty(n + 1, np.uint64)
    sums[0] = 0
    np.cumsum((points.astype(np.uint64) + np.uint64(1)) * up[:n], out=sums[1:])
    grams = (sums[k:] - sums[:-k]) * down[: n - k + 1]
    grams ^= grams >> np.uint64(29)
    grams *= np.uint64(0xBF58476D1CE4E5B9)
    return grams >> np.uint64(32)


def _block(points: np.ndarray, k: int, window: int) -> np.ndarray:
    hashes = kgram_hashes(points, k)
    n = len(hashes)
    # least hash first, then the largest position
    packed = (hashes << np.uint64(32)) | (np.uint64(0xFFFFFFFF) - np.arange(n, dtype=np.uint64))
    w, width = min(window, n), 1
    least = packed
    while width * 2 <= w:
        least = np.minimum(least[:-width], least[width:])
        width *= 2
    if width < w:
        least = np.minimum(least[: n - w + 1], least[w - width :])
    keep = np.ones(len(least), bool)
    np.not_equal(least[1:], least[:-1], out=keep[1:])
    return least[keep]


def winnow(text: str | None, k: int = K, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """(hashes uint32, positions int64) kept for a text, by position."""
    if not text:
        return np.empty(0, np.uint32), np.empty(0, np.int64)
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")
    parts = []
    span = k + window - 2  # code points of one window, less one
    for start in range(0, max(1, len(points) - span), _BLOCK):
        packed = _block(points[start : start + _BLOCK + span], k, window)
        positions = (np.uint64(0xFFFFFFFF) - (packed & np.uint64(0xFFFFFFFF))).astype(np.int64) + start
        parts.append(((packed >> np.uint64(32)).astype(np.uint32), positions))
    hashes, positions = (np.concatenate(x) for x in zip(*parts, strict=True))
    if len(parts) > 1:
        fresh = np.r_[True, positions[1:] != positions[:-1]]
        hashes, positions = hashes[fresh], positions[fresh]
    return hashes, positions


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """Dice coefficient of two sorted sets of distinct hashes; 1 for two empty ones."""
    total = len(a) + len(b)
    return 2.0 * len(np.intersect1d(a, b, assume_unique=True)) / total if total else 1.0


def edited(text: str, following: str) -> str:
    """The last half (rounded down) replaced by as much of the start of the following text."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = K, window: int = WINDOW) -> DataFrame:
    """(id, hashes array<bigint>, positions array<bigint>) per row, in any order."""
    def run(batches):
        for batch in by_bytes(batches, text_col):
            kept = [winnow(t, k, window) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([h.astype(np.int64) for h, _ in kept], pa.list_(pa.int64())), pa.array([p for _, p in kept], pa.list_(pa.int64()))], [id_col, "hashes", "positions"])

    pair = docs.select(id_col, text_col)
    return pair.mapInArrow(run, f"{id_col} {pair.schema[id_col].dataType.simpleString()}, hashes array<bigint>, positions array<bigint>")


_HEX = np.array([f"{i:02x}" for i in range(256)])


def _text_of(hashes: np.ndarray) -> str:
    return hashes.astype(">u4").tobytes().hex()


def _compare(batches):
    """Rows come by group and descending doc_id, each group ended by a guest: the next group's first row."""
    import hashlib

    def row(doc, text, follower, kept, follower_set):
        hashes, own = kept
        changed = edited(text, follower)
        hashes_e, _ = winnow(changed)
        return (doc, len(text), hashlib.sha256(changed.encode("utf-8", "surrogatepass")).hexdigest(), _text_of(hashes), _text_of(hashes_e), likeness(own, np.unique(hashes_e)), likeness(own, follower_set))

    held = None
    schema = pa.schema([("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64())])
    for batch in by_bytes(batches, "text"):
        out = []
        for doc, text, group, guest in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
            text = text or ""
            if held and held[1] == text:
                kept = held[2]
            else:
                hashes, _ = winnow(text)
                kept = (hashes, np.unique(hashes))
            if held and held[3] == group:
                out.append(row(held[0], held[1], text, held[2], kept[1]))
            held = None if guest else (doc, text, kept, group)
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)


def fingerprint_edits(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text and of its edited form, with likenesses to that and to the next document.

    The next document is the one of the next lower doc_id (null ids last; equal ids by text,
    descending; after the last row the first again). Rows are dealt to runs of neighbouring ids, and
    each run also gets the first row of the next run, so the text moves once.
    """
    spark = docs.sparkSession
    lowest = -(1 << 63)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    key = F.coalesce("doc_id", F.lit(lowest))
    groups = 4 * max(2, int(spark.conf.get("spark.sql.shuffle.partitions")))
    share = [i / groups for i in range(1, groups)]
    cuts = docs.select(key.alias("k")).agg(F.percentile_approx("k", share, 100 * groups)).head()[0]
    cuts = sorted(set(cuts or []))
    # run r holds keys above cut r-1 up to cut r
    bounds = spark.sparkContext.broadcast(np.array(cuts, np.int64))

    def deal(batches):
        for batch in batches:
            ids = pa.compute.fill_null(batch.column(0), lowest).to_numpy(zero_copy_only=False)
            where = np.searchsorted(bounds.value, ids)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(where, pa.int32())], ["doc_id", "text", "run"])

    dealt = docs.mapInArrow(deal, "doc_id long, text string, run int")
    heads = docs.select("doc_id").mapInArrow(lambda bs: deal(pa.RecordBatch.from_arrays([b.column(0), pa.nulls(b.num_rows, pa.string())], ["doc_id", "text"]) for b in bs), "doc_id long, text string, run int")
    # first row of each run in descending order: P rows, P the number of runs
    tops = {r["run"]: (r["top"], r["n"]) for r in heads.groupBy("run").agg(F.max("doc_id").alias("top"), F.count("*").alias("n")).collect()}
    order = sorted(tops, reverse=True)
    if not order:
        return dealt.select("doc_id", "text", "run", F.lit(False).alias("guest")).mapInArrow(_compare, OP1_SCHEMA)
    after = {run: order[(i + 1) % len(order)] for i, run in enumerate(order)}
    before = {nxt: run for run, nxt in after.items()}
    first_ids = [top for top, _ in tops.values()]
    wanted = docs.where(F.col("doc_id").isin([x for x in first_ids if x is not None]) | (F.lit(any(x is None for x in first_ids)) & F.col("doc_id").isNull()))
    guests = wanted.mapInArrow(deal, "doc_id long, text string, run int").groupBy("run").agg(F.max_by(F.struct("doc_id", "text"), F.struct(F.coalesce("doc_id", F.lit(lowest)), F.coalesce("text", F.lit("")))).alias("top"))
    to_run = F.create_map(*[F.lit(x) for pair in before.items() for x in pair])
    guests = guests.select("top.doc_id", "top.text", to_run[F.col("run")].alias("run"), F.lit(True).alias("guest"))
    rows = dealt.select("doc_id", "text", "run", F.lit(False).alias("guest")).unionByName(guests)
    rows = rows.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "run").sortWithinPartitions("run", "guest", F.desc_nulls_last("doc_id"), F.desc(F.coalesce("text", F.lit(""))))
    return rows.mapInArrow(_compare, OP1_SCHEMA)


OP1_SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint_edits(table(spark, sf_dir, "documents"))
