"""Quality classifier: histogram gradient-boosted trees over document statistics.

Statistics come from byte histograms, words and lines of the whole text. Trees are grown on the driver
level by level over at most BINS quantile bins a statistic, from at most SAMPLE labelled rows drawn by a
hash of the id (the bound is a parameter; only their statistics are collected), and are flattened into
arrays of feature, threshold, children and value, which numpy walks for all rows of a batch at once.

Defined cases: null and empty texts have all statistics 0 and get a score like any other; labels that
are null are left out; a document with several labels has a row for each; with no labels, or labels of
one kind only, the score is that kind's smoothed share.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import by_bytes, crc_mod, give_back_memory, table, under_plain_names

SAMPLE, BINS = 20_000, 64
STATISTICS = (
    "log_bytes", "log_words", "log_lines", "word_mean", "word_sd", "word_max", "upper", "digit", "space", "high", "full_stop", "comma", "bang", "pipe", "hash_signs", "brackets", "quotes",
    "other_marks", "byte_entropy", "distinct_words", "top_word", "top_words", "short_words", "line_mean", "repeated_lines", "long_runs", "odd_ends", "repeated_pairs", "capital_words",
)
_MARKS = np.frombuffer(b"#$%&*^~`|\\/<>=+_@", np.uint8)


def statistics(text: str | None) -> list[float]:
    raw = (text or "").encode("utf-8", "surrogatepass")
    n = len(raw)
    if not n:
        return [0.0] * len(STATISTICS)
    data = np.frombuffer(raw, np.uint8)
    hist = np.bincount(data, minlength=256) / n
    words = raw.split()
    lines = [x for x in raw.split(b"\n") if x.strip()]
    lengths = np.fromiter(map(len, words), np.float64, len(words)) if words else np.zeros(1)
    bag = Counter(words)
    top = [c for _, c in bag.most_common(10)]
    pairs = len(set(zip(words, words[1:], strict=False)))
    m = max(1, len(words))
    seen = hist[hist > 0]
    same = np.flatnonzero(np.diff(data) != 0)
    runs = np.diff(np.r_[-1, same, n - 1])
    alnum = sum(hist[a:b].sum() for a, b in ((48, 58), (65, 91), (97, 123), (128, 256)))
    last = np.frombuffer(bytes([w[-1] for w in words]), np.uint8) if words else np.zeros(0, np.uint8)
    return [
        np.log1p(n), np.log1p(len(words)), np.log1p(len(lines)), lengths.mean(), lengths.std(), np.log1p(lengths.max()), hist[65:91].sum(), hist[48:58].sum(), hist[[9, 10, 13, 32]].sum(), hist[128:].sum(),
        hist[46], hist[44], hist[33], hist[124], hist[_MARKS].sum(), hist[[40, 41, 91, 93, 123, 125]].sum(), hist[[34, 39]].sum(),
        1 - alnum - hist[[9, 10, 13, 32]].sum(), -(seen * np.log2(seen)).sum(), len(bag) / m, (top or [0])[0] / m, sum(top) / m, (lengths <= 3).mean(), n / max(1, len(lines)),
        1 - len(set(lines)) / max(1, len(lines)), runs[runs >= 4].sum() / n, np.isin(last, _MARKS).sum() / m + (last == 33).sum() / m, 1 - pairs / max(1, len(words) - 1) if len(words) > 1 else 0.0, sum(map(bytes.isupper, words)) / m,
    ]


class Forest:
    """Boosted trees in flat arrays: node i of the whole forest tests feature[i] <= threshold[i]; leaves point at themselves."""

    def __init__(self, start: float = 0.0):
        self.start = start
        self.feature: list[int] = []
        self.threshold: list[float] = []
        self.left: list[int] = []
        self.right: list[int] = []
        self.value: list[float] = []
        self.roots: list[int] = []
        self.depth = 0

    def node(self, value: float) -> int:
        i = len(self.feature)
        for column, x in ((self.feature, 0), (self.threshold, np.inf), (self.left, i), (self.right, i), (self.value, value)):
            column.append(x)
        return i

    def freeze(self) -> "Forest":
        for name, kind in (("feature", np.int64), ("threshold", np.float64), ("left", np.int64), ("right", np.int64), ("value", np.float64), ("roots", np.int64)):
            setattr(self, name, np.array(getattr(self, name), kind))
        return self

    def score(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.start)
        rows = np.arange(len(x))[:, None]
        if len(self.roots) and len(x):
            at = np.repeat(self.roots[None, :], len(x), 0)
            for _ in range(self.depth):
                at = np.where(x[rows, self.feature[at]] <= self.threshold[at], self.left[at], self.right[at])
            total = total + self.value[at].sum(1)
        return 1 / (1 + np.exp(-total))


def boost(x: np.ndarray, y: np.ndarray, rounds: int = 80, depth: int = 4, rate: float = 0.15, ridge: float = 1.0, least: float = 5.0, bins: int = BINS) -> Forest:
    """Newton boosting of logistic loss on binned statistics."""
    share = (y.sum() + 1) / (len(y) + 2)
    forest = Forest(float(np.log(share / (1 - share))))
    if len(y) == 0 or y.min() == y.max():
        return forest.freeze()
    edges = [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1])) for c in x.T]
    binned = np.stack([np.searchsorted(e, c) for e, c in zip(edges, x.T, strict=True)], 1)
    n_features = x.shape[1]
    margin = np.full(len(y), forest.start)
    offset = np.arange(n_features) * bins
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-margin))
        grad, bend = y - p, p * (1 - p)
        node = np.zeros(len(y), np.int64)
        root = forest.node(0.0)
        forest.roots.append(root)
        ids = [root]
        for level in range(depth):
            width = len(ids)
            key = (node[:, None] * n_features * bins + offset + binned).ravel()
            live = np.repeat(node >= 0, n_features)
            sums = [np.bincount(key[live], np.repeat(v, n_features)[live], width * n_features * bins).reshape(width, n_features, bins) for v in (grad, bend)]
            g, h = (s.cumsum(2) for s in sums)
            all_g, all_h = g[:, :1, -1:], h[:, :1, -1:]
            gain = g**2 / (h + ridge) + (all_g - g) ** 2 / (all_h - h + ridge) - all_g**2 / (all_h + ridge)
            gain[(h < least) | (all_h - h < least)] = 0
            best = gain.reshape(width, -1).argmax(1)
            new_ids, move = [], np.full(len(y), -1, np.int64)
            for k in range(width):
                f, b = divmod(int(best[k]), bins)
                if gain[k, f, b] <= 1e-6 or b >= len(edges[f]):
                    continue
                i = ids[k]
                own = node == k
                side = binned[:, f] > b
                forest.feature[i], forest.threshold[i] = f, float(edges[f][b])
                for child, rows in ((0, own & ~side), (1, own & side)):
                    j = forest.node(rate * float(grad[rows].sum() / (bend[rows].sum() + ridge)))
                    (forest.right if child else forest.left)[i] = j
                    move[rows] = len(new_ids)
                    new_ids.append(j)
                forest.depth = max(forest.depth, level + 1)
            # rows of nodes that end here take their value now
            node = move
            ids = new_ids
            if not ids:
                break
        at = np.full(len(y), root)
        feature, threshold, left, right = (np.array(v) for v in (forest.feature, forest.threshold, forest.left, forest.right))
        for _ in range(depth):
            at = np.where(x[np.arange(len(y)), feature[at]] <= threshold[at], left[at], right[at])
        margin = margin + np.array(forest.value)[at]
    return forest.freeze()


def with_statistics(docs: DataFrame, text_col: str, keep: list[str]) -> DataFrame:
    narrow = docs.select(F.col(text_col).alias("__text"), *keep)

    def run(batches):
        for batch in by_bytes(batches, "__text"):
            rows = [statistics(t) for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(rows, pa.list_(pa.float64()))], [*keep, "statistics"])

    kept = ", ".join(f"`{c}` {narrow.schema[c].dataType.simpleString()}" for c in keep)
    return narrow.mapInArrow(run, f"{kept}, statistics array<double>")


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Forest:
    """A forest for labels.quality from documents; at most about `sample` labelled rows, drawn by a hash of the id."""
    known = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull()).select(F.col("doc_id").alias("__id"), F.col("quality").cast("double").alias("quality"))
    n = known.count()
    drawn = known if n <= sample else known.where(F.pmod(F.xxhash64("__id"), F.lit(1 << 20)) < int(sample / n * (1 << 20)))
    # at most about `sample` rows of two numbers
    rows = docs.select("doc_id", "text").join(F.broadcast(drawn), F.col("doc_id") == F.col("__id"))
    got = with_statistics(rows, "text", ["__id", "quality"]).orderBy("__id", "quality", F.col("statistics")).collect()
    x = np.array([r["statistics"] for r in got], np.float64).reshape(-1, len(STATISTICS))
    return boost(x, np.array([r["quality"] for r in got], np.float64))


def scored(docs: DataFrame, forest: Forest, text_col: str = "text", name: str = "quality_score") -> DataFrame:
    """docs and the score of every row; only texts go to Python, and only scores come back."""
    held = docs.sparkSession.sparkContext.broadcast(forest)

    @F.arrow_udf("double")
    def score(texts: pa.Array) -> pa.Array:
        parts = []
        for at in range(0, len(texts), 500):
            x = np.array([statistics(t.as_py()) for t in texts.slice(at, 500)], np.float64)
            parts.append(held.value.score(x))
        give_back_memory()
        return pa.array(np.concatenate(parts) if parts else np.empty(0), pa.float64())

    return docs.withColumn(name, score(F.col(text_col)))


def good_only(docs: DataFrame, labels: DataFrame, least: float = 0.5) -> DataFrame:
    """Rows of docs whose score is at least `least`."""
    forest = train(docs, labels)
    return under_plain_names(docs, ["doc_id", "text"], lambda plain: scored(plain, forest, name="__quality").where(F.col("__quality") >= least))


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    held_out = F.coalesce(crc_mod("doc_id", 3) == 1, F.lit(False))
    forest = train(docs.where(~held_out), labels.where(~held_out))
    out = scored(docs.select("doc_id", "text"), forest)
    return out.select("doc_id", held_out.alias("held_out"), F.col("quality_score").alias("score"), (F.col("quality_score") >= 0.5).cast("int").alias("predicted"))
