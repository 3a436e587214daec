"""Personal data, also disguised: detection on a normalised text whose spans map back to the source.

Base detection finds emails, IP addresses, payment cards (Luhn) and phone numbers in the source text.
The disguise pass is a chain of transducers, each rewriting some stretches and keeping for every
character the source stretch it came from: look-alike characters become ASCII and invisible ones go;
spelled digits (English, German, French, Spanish; runs of four or more) become digits; bracketed or
spoken `at` and `dot` between host labels become @ and full stops. After a spoken dot any last label of two or
more letters counts, but for some common words; after a written full stop the last label is of a fixed list,
and where blanks stand beside the stop and `at` is a word, of its labels that are no words (`at home. In`).
The same detectors then run on the result, and a hit that touches a rewritten stretch is mapped back. Base
spans always stay; a mapped span that overlaps a base span of its kind is left out.

Defined cases: null texts count as empty; spans of different kinds may overlap; offsets are code points,
end exclusive.
"""

from __future__ import annotations

import bisect
import hashlib
import re
import sys
import unicodedata

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import by_bytes, table

KINDS = ("email", "ip", "card", "phone")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_HOST = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def _emails(text: str) -> list[tuple[int, int]]:
    found, done = [], 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _HOST.match(text, at)):
            found.append((start, m.end()))
            done = m.end()
            at = text.find("@", done)
        else:
            at = text.find("@", at + 1)
    return found


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def detect(text: str) -> list[tuple[int, int, int]]:
    """(start, end, kind number), sorted."""
    found = [(a, b, 0) for a, b in _emails(text)]
    for m in _IP.finditer(text):
        if all(len(p := part.lstrip("0") or "0") <= 3 and int(p) <= 255 for part in m[0].split(".")):
            found.append((m.start(), m.end(), 1))
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 12 and 12 <= len(d := _digits(m[0])) <= 19 and luhn(d):
            found.append((m.start(), m.end(), 2))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 9 <= len(_digits(m[0])) <= 15:
                found.append((m.start(), m.end(), 3))
    return sorted(found)


# Letters of other scripts that look like ASCII ones, and invisible characters.
_LOOKALIKE = dict(zip("аеорсухіјѕԁһԛԝАВЕКМНОРСТХІЈЅοαινρυΑΒΕΖΗΙΚΜΝΟΡΤΥΧ", "aeopcyxijsdhqwABEKMHOPCTXIJSoaivpuABEZHIKMNOPTYX", strict=True))
_INVISIBLE = "­​‌‍⁠﻿"
# Digit words of four languages, words for marks, and last labels of host names.
_NUMBER = {
    "zero": 0, "one": 1, "two": 2, "three": 3, "four": 4, "five": 5, "six": 6, "seven": 7, "eight": 8, "nine": 9,
    "null": 0, "eins": 1, "zwei": 2, "drei": 3, "vier": 4, "fünf": 5, "sechs": 6, "sieben": 7, "acht": 8, "neun": 9,
    "zéro": 0, "un": 1, "deux": 2, "trois": 3, "quatre": 4, "cinq": 5, "sept": 7, "huit": 8, "neuf": 9,
    "cero": 0, "uno": 1, "dos": 2, "tres": 3, "cuatro": 4, "cinco": 5, "seis": 6, "siete": 7, "ocho": 8, "nueve": 9,
}
_AT, _DOT = "at|arroba|arobase|klammeraffe", "dot|punkt|point|punto"
_LAST = "com|org|net|edu|gov|mil|int|io|co|info|biz|dev|app|ai|me|eu|uk|us|ca|au|de|at|ch|fr|be|es|mx|it|nl|pt|pl|ru|jp|cn|in|br|example|test|invalid|localhost"


def _glyphs() -> dict[str, str]:
    """Look-alikes: the fixed ones, and characters of the compatibility blocks whose NFKC form is one ASCII mark, letter or digit."""
    table_ = dict(_LOOKALIKE)
    for lo, hi in ((0x2070, 0x208F), (0x2460, 0x24FF), (0xFE50, 0xFE6F), (0xFF01, 0xFF5E), (0x1D400, 0x1D7FF), (0x2010, 0x2015), (0x2024, 0x2024)):
        for point in range(lo, hi + 1):
            c = chr(point)
            plain = unicodedata.normalize("NFKC", c)
            if len(plain) == 1 and (plain.isascii() and plain.isprintable()):
                table_[c] = plain
    for point in range(0x2010, 0x2016):
        table_[chr(point)] = "-"
    for point in range(0x660, sys.maxunicode + 1):
        if unicodedata.category(chr(point)) == "Nd":
            table_.setdefault(chr(point), str(unicodedata.digit(chr(point))))
    return table_ | dict.fromkeys(_INVISIBLE, "")


_GLYPH = _glyphs()
#: All look-alikes are in these ranges; one range is much faster to search than their set.
_GLYPH_RANGE = re.compile("[\u00ad\u0370-\U0010ffff]")
assert all(_GLYPH_RANGE.match(c) for c in _GLYPH)
_WORD = "|".join(sorted(_NUMBER, key=len, reverse=True))
_SPELLED_ANY = re.compile(rf"(?<!\w)(?:{_WORD})(?!\w)")
_SPELLED = re.compile(rf"(?<!\w)(?:plus[\s-]+)?(?:(?:{_WORD}|[0-9])(?:[\s,-]+(?:(?:{_DOT}|\.)[\s,-]+)?|\s*\.\s*)){{3,}}(?:{_WORD}|[0-9])(?!\w)", re.I)
_SPELLED_PART = re.compile(rf"({_WORD})|([0-9])|(plus)|({_DOT}|\.)|([\s,-]+)", re.I)
_OPEN, _CLOSE = r"[\[({<]", r"[\])}>]"
#: A mark in brackets; white space around them is looked for from there, so that long stretches of it are read once.
_BRACKET = re.compile(rf"{_OPEN}\s*+(?:({_AT}|@)|({_DOT}|\.))\s*+{_CLOSE}\s*+", re.I)
_LABEL = r"[A-Za-z0-9-]+"
_SAID = rf"\s+(?:{_DOT})\s+"
#: A last label after a full stop with blanks, where a sentence may begin: labels that are no words.
_SURE = "com|org|net|edu|gov|biz|uk|ch|fr|mx|nl|pt|pl|ru|jp|cn|br|localhost"
#: Words that are no label beside a spoken dot: `look at the dot on it`, `at sparse dot products`.
_ARTICLE = "the|a|an|this|that|these|those|each|every|some|any|which|what|one|its|his|her|my|your|our|their"
_NO_LAST = "on|and|or|of|the|an|that|this|these|those|with|for|from|was|were|has|had|have|are|when|where|which|who|you|your|we|he|she|they|but|if|then|than|into|onto|above|below|near|inside|between|will|would|can|could|should|may|might|must|over|under|after|before|because|while|there|here|not|only|just|also|product|products|matrix|plot|plots|notation"
_ANY_LAST = rf"(?!(?:{_NO_LAST})(?![\w-]))[A-Za-z]{{2,}}(?!{_SAID}[A-Za-z0-9])"
#: Most spoken dots before the `at`, and most labels between it and the last: chains of `dot` are read in linear time.
_CHAIN = 8
_SPOKEN = re.compile(
    rf"(?<![\w.%+-])[\w.%+-]+(?:{_SAID}[\w%+-]+){{0,{_CHAIN}}}(?:"
    rf"\s*@\s*{_LABEL}(?:(?:{_SAID}|\s*\.\s*){_LABEL}){{0,{_CHAIN}}}?(?:{_SAID}|\s*\.\s*)(?:{_LAST})"
    rf"|\s+(?:{_AT})\s+{_LABEL}(?:(?:{_SAID}|\s*\.(?=\S)|\s+\.\s+){_LABEL}){{0,{_CHAIN}}}?(?:(?:{_SAID}|\.)(?:{_LAST})|\s*\.\s*(?:{_SURE}))"
    # any last label after a spoken dot; `at` and `point` are common words, so one of the two marks is not such a word
    rf"|(?:\s*@\s*|\s+(?!at\s)(?:{_AT})\s+){_LABEL}(?:(?:{_SAID}|\.){_LABEL}){{0,{_CHAIN}}}?{_SAID}{_ANY_LAST}"
    rf"|\s+at\s+(?!(?:{_ARTICLE})\s){_LABEL}(?:(?:\s+dot\s+|\.){_LABEL}){{0,{_CHAIN}}}?\s+dot\s+{_ANY_LAST}"
    rf")(?![\w-])",
    re.I,
)
_SPOKEN_PART = re.compile(rf"\s+({_AT})\s+|\s*(@)\s*|\s+({_DOT})\s+|\s*(\.)\s*", re.I)
#: What every match of _SPOKEN holds, so texts without it may be passed over.
_SPOKEN_HINT = re.compile(rf"@|\s(?:{_DOT})\s|\s(?:{_AT})\s+{_LABEL}\s*\.", re.I)


class Tape:
    """A text, the source stretch [start, end) of each of its characters, and which of them were rewritten."""

    def __init__(self, text: str):
        self.text = text
        self.start = list(range(len(text)))
        self.end = list(range(1, len(text) + 1))
        self.changed = [False] * len(text)

    def rewrite(self, edits: list[tuple[int, int, str]]) -> None:
        """Replace stretches (start, end, new), in order and apart. New characters stand for the whole stretch."""
        if not edits:
            return
        text, start, end, changed, at = [], [], [], [], 0
        for a, b, new in edits:
            text.append(self.text[at:a])
            start += self.start[at:a]
            end += self.end[at:a]
            changed += self.changed[at:a]
            if new:
                text.append(new)
                start += [self.start[a]] * len(new)
                end += [self.end[b - 1]] * len(new)
                changed += [True] * len(new)
            elif changed:
                changed[-1] = True
            at = b
        text.append(self.text[at:])
        self.start = start + self.start[at:]
        self.end = end + self.end[at:]
        self.changed = changed + self.changed[at:]
        self.text = "".join(text)


def _spelled_edits(text: str) -> list[tuple[int, int, str]]:
    edits = []
    for run in _SPELLED.finditer(text):
        if not any(m[1] for m in _SPELLED_PART.finditer(run[0])):
            continue
        for m in _SPELLED_PART.finditer(text, run.start(), run.end()):
            if m[1]:
                edits.append((m.start(), m.end(), str(_NUMBER[m[1].lower()])))
            elif m[3]:
                edits.append((m.start(), m.end(), "+"))
            elif m[4]:
                edits.append((m.start(), m.end(), "."))
            elif m[5]:
                edits.append((m.start(), m.end(), ""))
    return edits


def _bracket_edits(text: str) -> list[tuple[int, int, str]]:
    edits: list[tuple[int, int, str]] = []
    for m in _BRACKET.finditer(text):
        start, least = m.start(), edits[-1][1] if edits else 0
        while start > least and text[start - 1].isspace():
            start -= 1
        edits.append((start, m.end(), "@" if m[1] else "."))
    return edits


def _spoken_edits(text: str) -> list[tuple[int, int, str]]:
    edits = []
    for whole in _SPOKEN.finditer(text):
        for m in _SPOKEN_PART.finditer(text, whole.start(), whole.end()):
            new = "@" if m[1] or m[2] else "."
            if m[0] != new:
                edits.append((m.start(), m.end(), new))
    return edits


def disguised(text: str) -> list[tuple[int, int, int]]:
    """Spans found only after rewriting, in source offsets."""
    glyphs = [] if text.isascii() else [(m.start(), m.end(), _GLYPH[m[0]]) for m in _GLYPH_RANGE.finditer(text) if m[0] in _GLYPH]
    low = text.lower()
    bracket = _BRACKET.search(low) if any(c in low for c in "[({<") else None
    spoken = _SPOKEN_HINT.search(text)
    spelled = _SPELLED_ANY.search(low)
    if not (glyphs or bracket or spoken or spelled):
        return []
    tape = Tape(text)
    if glyphs:
        tape.rewrite(glyphs)
    if spelled or glyphs:
        tape.rewrite(_spelled_edits(tape.text))
    if bracket or glyphs:
        tape.rewrite(_bracket_edits(tape.text))
    if spoken or glyphs or bracket:
        tape.rewrite(_spoken_edits(tape.text))
    if True not in tape.changed:
        return []
    return [(tape.start[a], tape.end[b - 1], kind) for a, b, kind in detect(tape.text) if True in tape.changed[a:b]]


def find(text: str | None) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """(base spans, all spans), each sorted by start, then kind."""
    text = text or ""
    base = detect(text)
    base.sort(key=lambda s: (s[0], s[2]))
    own = [[s for s in base if s[2] == k] for k in range(len(KINDS))]  # spans of a kind are apart and in order
    starts = [[s[0] for s in spans] for spans in own]
    added = []
    for a, b, k in disguised(text):
        at = bisect.bisect_left(starts[k], b)  # the last span that starts before the end
        if not (at and own[k][at - 1][1] > a):
            added.append((a, b, k))
    return base, sorted({*base, *added}, key=lambda s: (s[0], s[2]))


def _listed(spans) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, b, k in spans)


SPANS = "array<struct<kind:string,start:bigint,stop:bigint>>"


def private_spans(docs: DataFrame, text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """`keep` columns, base and spans: arrays of (kind, start, stop)."""
    keep = keep or ["doc_id"]
    narrow = docs.select(F.col(text_col).alias("__text"), *keep)
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("stop", pa.int64())]))

    def run(batches):
        for batch in by_bytes(batches, "__text"):
            found = [find(t) for t in batch.column(0).to_pylist()]
            columns = [pa.array([[{"kind": KINDS[k], "start": a, "stop": b} for a, b, k in pair[i]] for pair in found], kind) for i in (0, 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], *columns], [*keep, "base", "spans"])

    kept = ", ".join(f"`{c}` {narrow.schema[c].dataType.simpleString()}" for c in keep)
    return narrow.mapInArrow(run, f"{kept}, base {SPANS}, spans {SPANS}")


def mask(text: str | None) -> str | None:
    """The text with each span replaced by its kind in brackets; overlapping spans become one."""
    if not text:
        return text
    parts, at = [], 0
    merged: list[list[int]] = []
    for a, b, k in find(text)[1]:
        if merged and a < merged[-1][1]:
            merged[-1][1] = max(merged[-1][1], b)
        else:
            merged.append([a, b, k])
    for a, b, k in merged:
        parts += [text[at:a], f"[{KINDS[k].upper()}]"]
        at = b
    return "".join(parts) + text[at:] if parts else text


def masked(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs with the personal data of its text column masked; n_chars, where present, follows the text."""

    @F.arrow_udf("string")
    def mask_texts(texts: pa.Array) -> pa.Array:
        return pa.array([mask(t.as_py()) for t in texts], pa.string())

    out = docs.withColumn(text_col, mask_texts(F.col(text_col)))
    if "n_chars" not in docs.columns:
        return out
    return out.withColumn("n_chars", F.when(F.col(text_col).isNull(), F.col("n_chars")).otherwise(F.length(text_col)).cast(docs.schema["n_chars"].dataType))


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    names = ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans"]

    def run(batches):
        for batch in by_bytes(batches, "text"):
            found = [find(t) for t in batch.column(1).to_pylist()]
            counts = [pa.array([sum(s[2] == k for s in spans) for _, spans in found], pa.int64()) for k in range(len(KINDS))]
            base = pa.array([hashlib.sha256(_listed(b).encode()).hexdigest() for b, _ in found], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), *counts, base, pa.array([_listed(s) for _, s in found], pa.string())], names)

    return docs.mapInArrow(run, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string")
