"""Hierarchical language identification: the family first, then one-versus-one linear SVMs inside it.

A text is the square roots of the shares of its hashed byte n-grams. Families are told apart by linear
SVMs of one family against the rest; inside a family each pair of languages has an SVM, and votes
(margins among equals) decide. All are fitted on the driver with squared hinge loss on a sample of
labelled rows of at most SAMPLE in all, drawn evenly by language with a hash of the id; only their
fixed-size features are collected.

Defined cases: a text that is null or has no letter is `und` with score 0; with no labelled rows every
text is `und`; a language outside the list of families is a family of its own.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import by_bytes, crc_mod, table

SAMPLE, DIM, GRAMS = 4000, 1 << 12, (1, 2, 3, 4)
UNKNOWN = "und"
# Closely related languages by two-letter code.
FAMILIES = {
    "germanic": "en de nl sv da no nb nn is af fy lb yi",
    "romance": "fr es it pt ro ca gl oc",
    "slavic": "ru uk be pl cs sk sl hr sr bs bg mk",
    "indic": "hi bn mr gu pa ne ur",
    "semitic": "ar he am mt",
    "turkic": "tr az kk ky uz tk tt",
    "uralic": "fi et hu",
    "baltic": "lt lv",
    "celtic": "ga gd cy br",
}
_FAMILY = {code: family for family, codes in FAMILIES.items() for code in codes.split()}
_LETTER = regex.compile(r"\p{L}")


def family_of(lang: str) -> str:
    return _FAMILY.get(lang.lower().replace("_", "-").split("-")[0], lang)


def features(text: str) -> np.ndarray:
    data = np.frombuffer(text.lower().encode("utf-8", "surrogatepass"), np.uint8).astype(np.uint32)
    counts = np.zeros(DIM, np.int64)
    key = np.zeros(len(data), np.uint32)
    for n in range(1, max(GRAMS) + 1):
        if len(data) < n:
            break
        key = (key[: len(data) - n + 1] << np.uint32(8)) | data[n - 1 :]
        if n in GRAMS:
            slot = (key * np.uint32(0x9E3779B1) + np.uint32(n * 0x85EBCA6B & 0xFFFFFFFF)) >> np.uint32(20)
            counts += np.bincount(slot, minlength=DIM)
    return np.sqrt(counts / max(1, counts.sum())).astype(np.float32)


def linear_svm(x: np.ndarray, y: np.ndarray, ridge: float = 1e-4, rounds: int = 120) -> tuple[np.ndarray, float, float]:
    """(weights, offset, slope): squared hinge by accelerated gradient steps; the slope turns a margin to a probability."""
    w = v = np.zeros(x.shape[1] + 1, np.float32)
    weight = np.where(y > 0, 0.5 / max(1, (y > 0).sum()), 0.5 / max(1, (y < 0).sum())).astype(np.float32)
    step = 1.0 / (2 * 2.0 + ridge)  # rows have norm 1 beside the constant
    for t in range(rounds):
        gap = np.maximum(0, 1 - y * (x @ v[:-1] + v[-1]))
        pull = -2 * weight * gap * y
        grad = np.append(pull @ x, pull.sum()) + ridge * v
        new = v - step * grad
        v = new + t / (t + 3) * (new - w)
        w = new
    margin = x @ w[:-1] + w[-1]
    slope = 1.0
    for _ in range(25):
        p = 1 / (1 + np.exp(-np.clip(slope * margin * y, -30, 30)))
        grad, bend = ((1 - p) * margin * y).mean() - 1e-3 * slope, (p * (1 - p) * margin**2).mean() + 1e-3
        slope = float(np.clip(slope + grad / bend, 0.1, 50))
    return w[:-1], float(w[-1]), slope


def fit(rows: list[tuple[str, np.ndarray]]) -> dict:
    """The models: families' weights, and for each family its languages and the weights of their pairs."""
    langs = np.array([lang for lang, _ in rows])
    x = np.stack([f for _, f in rows]) if rows else np.zeros((0, DIM), np.float32)
    kin = np.array([family_of(lang) for lang in langs])
    families = sorted(set(kin))
    model: dict = {"families": families, "top": [], "inside": {}}
    if len(families) > 1:
        model["top"] = [linear_svm(x, np.where(kin == f, 1.0, -1.0).astype(np.float32)) for f in families]
    for f in families:
        own = sorted(set(langs[kin == f]))
        pairs = []
        for i, a in enumerate(own):
            for j in range(i + 1, len(own)):
                mask = (langs == a) | (langs == own[j])
                pairs.append((i, j, *linear_svm(x[mask], np.where(langs[mask] == a, 1.0, -1.0).astype(np.float32))))
        model["inside"][f] = (own, pairs)
    return model


def predict(model: dict, x: np.ndarray) -> tuple[list[str], np.ndarray]:
    """(language, score) for rows of features."""
    n = len(x)
    if not model["families"]:
        return [UNKNOWN] * n, np.zeros(n)
    sure = np.ones(n)
    pick = np.zeros(n, np.int64)
    if model["top"]:
        odds = np.stack([s * (x @ w + b) for w, b, s in model["top"]], 1)
        pick = odds.argmax(1)
        p = 1 / (1 + np.exp(-odds))
        sure = p.max(1) / p.sum(1)
    names = np.empty(n, object)
    for k, family in enumerate(model["families"]):
        at = np.flatnonzero(pick == k)
        own, pairs = model["inside"][family]
        votes, weight = np.zeros((len(at), len(own))), np.zeros((len(at), len(own)))
        for i, j, w, b, s in pairs:
            p = 1 / (1 + np.exp(-s * (x[at] @ w + b)))
            votes[:, i] += p >= 0.5
            votes[:, j] += p < 0.5
            weight[:, i] += p
            weight[:, j] += 1 - p
        best = (votes + weight / (2 * max(1, len(own)))).argmax(1)
        names[at] = np.array(own, object)[best]
        if pairs:
            sure[at] *= weight[np.arange(len(at)), best] / max(1, len(own) - 1)
    return list(names), np.clip(sure, 0, 1).astype(np.float64)


def train(docs: DataFrame, sample: int = SAMPLE) -> dict:
    """Models from (doc_id, text, lang) rows; the sample is drawn evenly by language."""
    known = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull())
    sizes = {r["lang"]: r["count"] for r in known.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(sample // 2).collect()}
    each = sample / max(1, len(sizes))
    share = F.create_map(*[F.lit(x) for lang, n in sizes.items() for x in (lang, min(1.0, each / n))]) if sizes else None
    if share is None:
        return fit([])
    drawn = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < share[F.col("lang")] * (1 << 20))

    def run(batches):
        for batch in by_bytes(batches, "text"):
            rows = [(lang, features(t).astype(np.float16).tobytes()) for lang, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) if _LETTER.search(t)]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.binary())], ["lang", "x"])

    rows = sorted((r[0], bytes(r[1])) for r in drawn.select("lang", "text").mapInArrow(run, "lang string, x binary").collect())
    return fit([(lang, np.frombuffer(x, np.float16).astype(np.float32)) for lang, x in rows])


def identify(docs: DataFrame, model: dict, text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """`keep` columns, lang_pred and score of every row."""
    keep = keep or ["doc_id"]
    narrow = docs.select(F.col(text_col).alias("__text"), *keep)
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in by_bytes(batches, "__text", 4 << 20):
            for at in range(0, batch.num_rows, 1000):
                part = batch.slice(at, 1000)
                texts = part.column(0).to_pylist()
                spoken = np.array([bool(t and _LETTER.search(t)) for t in texts])
                x = np.stack([features(t) if s else np.zeros(DIM, np.float32) for t, s in zip(texts, spoken, strict=True)])
                names, score = predict(held.value, x)
                yield pa.RecordBatch.from_arrays([*part.columns[1:], pa.array([n if s else UNKNOWN for n, s in zip(names, spoken, strict=True)], pa.string()), pa.array(np.where(spoken, score, 0.0), pa.float64())], [*keep, "lang_pred", "score"])

    kept = ", ".join(f"`{c}` {narrow.schema[c].dataType.simpleString()}" for c in keep)
    return narrow.mapInArrow(run, f"{kept}, lang_pred string, score double")


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    held_out = F.coalesce(crc_mod("doc_id", 3) == 1, F.lit(False))
    model = train(docs.where(~held_out))
    return identify(docs, model).select("doc_id", held_out.alias("held_out"), "lang_pred", "score")
