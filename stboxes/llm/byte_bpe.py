"""Byte-level BPE encoding and decoding by recursive DuckDB queries inside each task.

A text is split by the public pattern. The distinct words of a batch that the task has not met become
token-position rows (word, position, id), starting with bytes. A recursive query joins neighbouring rows
to the merge table and contracts, in each word, the leftmost pair of least rank, until no word has a
pair left; an ordered list aggregation gives the ids. Decoding joins ids to the vocabulary and aggregates
the bytes in order. The merge table has every pair of tokens whose concatenation is a token, so its rank
is the rank of the joined bytes; a word that is a token is that token.

A query holds at most WORDS words of up to LONG bytes. A longer word takes one round of the query for
each merge, so it goes through the same rule with a heap instead. Each worker remembers at most CACHE stretches and words.

Defined cases: null and empty texts have no ids and decode to no bytes; bytes that are not whole
characters decode as they are.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import itertools

import numpy as np
from stboxes import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import HashStore, by_bytes, distinct_spans, gather, table, wide_keys

RANKS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
WORDS, LONG, CACHE = 25_000, 512, 1_500_000
_kept: dict[str, "ByteBpe"] = {}

_CONTRACT = """
WITH RECURSIVE step(w, pos, tok, nxt, done) AS (
  SELECT w, pos, tok, nxt, false FROM init
  UNION ALL
  (WITH scored AS (
     SELECT s.*, (CAST(rank AS BIGINT) << 20) | pos AS k
     FROM step s LEFT JOIN merges m ON m.l = s.tok AND m.r = s.nxt WHERE NOT s.done
   ), best AS (SELECT w, min(k) AS b FROM scored GROUP BY w)
   SELECT w, pos, tok, lead(tok) OVER (PARTITION BY w ORDER BY pos), done
   FROM (
     SELECT s.w, s.pos, CASE WHEN s.pos = (b & 1048575) THEN CAST(b >> 20 AS INTEGER) ELSE s.tok END AS tok,
            b IS NULL AS done, b, lag(s.pos) OVER (PARTITION BY s.w ORDER BY s.pos) AS prev
     FROM scored s JOIN best USING (w)
   )
   WHERE b IS NULL OR prev IS NULL OR prev <> (b & 1048575))
)
SELECT w, list(tok ORDER BY pos) AS ids FROM step WHERE done GROUP BY w ORDER BY w
"""
_DECODE = """
SELECT doc, string_agg(s, '') AS bytes
FROM (SELECT doc, pos, s FROM tokens JOIN vocabulary USING (id) ORDER BY doc, pos)
GROUP BY doc ORDER BY doc
"""


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class ByteBpe:
    def __init__(self, path: str):
        import duckdb

        self.ranks = read_ranks(path)
        self.pattern = regex.compile(_tokenizer_assets.PATTERN)
        self.db = duckdb.connect(config={"threads": 1, "memory_limit": "200MB"})
        pairs = [(self.ranks[t[:i]], self.ranks[t[i:]], r) for t, r in self.ranks.items() for i in range(1, len(t)) if t[:i] in self.ranks and t[i:] in self.ranks]
        self._table("merges", {n: np.array(c, np.int32) for n, c in zip(("l", "r", "rank"), zip(*pairs, strict=True), strict=True)})
        # a character for each byte, so that text aggregation joins bytes
        self._table("vocabulary", {"id": np.array(list(self.ranks.values()), np.int32), "s": [t.decode("latin-1") for t in self.ranks]})
        self.length, self.begin = (np.zeros(max(self.ranks.values()) + 1, np.int64) for _ in range(2))
        self.length[list(self.ranks.values())] = [len(t) for t in self.ranks]
        self.begin[list(self.ranks.values())] = np.cumsum([0, *map(len, self.ranks)])[:-1]
        self.bytes = np.frombuffer(b"".join(self.ranks), np.uint8)
        self.byte = np.array([self.ranks[bytes([i])] for i in range(256)], np.int32)
        self.forget()

    def _table(self, name: str, columns: dict) -> None:
        self.db.register("given", pa.table(columns))
        self.db.sql(f"CREATE TABLE {name} AS SELECT * FROM given")
        self.db.unregister("given")

    def forget(self) -> None:
        self.words, self.stretches = HashStore(), HashStore()

    def contract(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, sizes) of words, by the recursive query."""
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        raw = np.frombuffer(b"".join(words), np.uint8)
        number = np.repeat(np.arange(len(words), dtype=np.int32), sizes)
        position = (np.arange(len(raw)) - np.repeat(np.cumsum(sizes) - sizes, sizes)).astype(np.int32)
        following = np.r_[self.byte[raw][1:], -1].astype(np.int32)
        following[np.cumsum(sizes) - 1] = -1
        self.db.register("init", pa.table({"w": number, "pos": position, "tok": self.byte[raw], "nxt": following}))
        ids = self.db.sql(_CONTRACT).to_arrow_table()["ids"].combine_chunks()
        self.db.unregister("init")
        return ids.flatten().to_numpy(zero_copy_only=False).astype(np.int32), np.diff(ids.offsets.to_numpy())

    def contract_long(self, word: bytes) -> list[int]:
        """The same contraction of one long word: a heap of (rank, position) over a linked list."""
        parts: list[bytes | None] = [bytes([b]) for b in word]
        after, before = list(range(1, len(parts) + 1)), list(range(-1, len(parts) - 1))
        heap = [(r, i) for i in range(len(parts) - 1) if (r := self.ranks.get(word[i : i + 2])) is not None]
        heapq.heapify(heap)
        while heap:
            rank, i = heapq.heappop(heap)
            j = after[i] if parts[i] is not None else len(parts)
            if j >= len(parts) or self.ranks.get(parts[i] + parts[j]) != rank:
                continue
            parts[i], parts[j] = parts[i] + parts[j], None
            after[i] = after[j]
            if after[i] < len(parts):
                before[after[i]] = i
            for a in (before[i], i):
                if a >= 0 and after[a] < len(parts) and (r := self.ranks.get(parts[a] + parts[after[a]])) is not None:
                    heapq.heappush(heap, (r, a))
        return [self.ranks[p] for p in parts if p is not None]

    def learn(self, keys: np.ndarray, raw: list[bytes]) -> None:
        """Ids of new words."""
        for at in range(0, len(raw), WORDS):
            words = raw[at : at + WORDS]
            known = [i for i, b in enumerate(words) if b in self.ranks]
            long_ = [i for i, b in enumerate(words) if len(b) > LONG and b not in self.ranks]
            rest = [i for i, b in enumerate(words) if len(b) <= LONG and b not in self.ranks]
            sizes = np.ones(len(words), np.int64)
            parts = [np.array([self.ranks[words[i]] for i in known], np.int32)]
            if rest:
                ids, sizes[rest] = self.contract([words[i] for i in rest])
                parts.append(ids)
            for i in long_:
                parts.append(np.array(self.contract_long(words[i]), np.int32))
                sizes[i] = len(parts[-1])
            order = np.array(known + rest + long_, np.int64)
            self.words.add(keys[at : at + WORDS][order], np.concatenate(parts), sizes[order])

    def _learn_stretches(self, keys: np.ndarray, raw: list[str]) -> None:
        """Ids of new stretches: their words, and of these the new ones."""
        found = list(map(self.pattern.findall, raw))
        flat = list(itertools.chain.from_iterable(found))
        place = {w: i for i, w in enumerate(dict.fromkeys(flat))}
        words = [w.encode("utf-8", "surrogatepass") for w in place]
        hashes = wide_keys(words)
        new = np.flatnonzero(self.words.find(hashes) < 0)
        self.learn(hashes[new], [words[i] for i in new.tolist()])
        entries = self.words.find(hashes)[np.fromiter(map(place.__getitem__, flat), np.int64, len(flat))]
        ids, ends = self.words.take(entries)
        self.stretches.add(keys, ids, np.diff(np.r_[0, ends][np.cumsum([0, *map(len, found)])]))

    def encode(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in turn, number of ids of each).

        A single space between two characters that are no white space starts a stretch that the pattern
        matches by itself, so only stretches that are new to the task are matched. Stretches of a batch are told
        apart by their bytes; what is remembered is found by 128-bit keys, and a text whose tokens have not its
        bytes is encoded afresh.
        """
        if not texts:
            return np.empty(0, np.int32), np.empty(0, np.int64)
        if len(self.stretches) + len(self.words) > CACHE:
            self.forget()
        docs = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
        data = np.frombuffer(b"".join(docs), np.uint8)
        blank = (data == 32) | ((data >= 9) & (data <= 13)) | ((data >= 28) & (data <= 31))
        begins = np.zeros(len(data) + 1, bool)
        begins[1:-2] = (data[1:-1] == 32) & ~blank[:-2] & ~blank[2:]
        doc_sizes = np.array([len(d) for d in docs])
        doc_ends = np.cumsum(doc_sizes)
        begins[doc_ends] = True
        begins[0] = True
        edge = np.flatnonzero(begins)
        found, which = distinct_spans(data, edge)
        keys = wide_keys(found)
        new = np.flatnonzero(self.stretches.find(keys) < 0)
        self._learn_stretches(keys[new], [found[i].decode("utf-8", "surrogatepass") for i in new.tolist()])
        out, ends = self.stretches.take(self.stretches.find(keys)[which])
        bounds = np.r_[0, ends][np.r_[0, np.searchsorted(edge[:-1], doc_ends)]]
        made = np.diff(np.r_[0, np.cumsum(self.length[out])][bounds])
        if (made != doc_sizes).any() or not np.array_equal(gather(self.bytes, self.begin[out], self.length[out])[0], data):
            parts = np.split(out, bounds[1:-1])
            for i, d in enumerate(docs):
                if made[i] != doc_sizes[i] or gather(self.bytes, self.begin[parts[i]], self.length[parts[i]])[0].tobytes() != d:
                    words = [x.encode("utf-8", "surrogatepass") for x in self.pattern.findall(texts[i])]
                    parts[i] = np.array([k for w in words for k in ([self.ranks[w]] if w in self.ranks else self.contract_long(w))], np.uint32)
            return np.concatenate(parts).astype(np.int32), np.array([len(p) for p in parts], np.int64)
        return out.astype(np.int32), np.diff(bounds)

    def decode(self, ids: np.ndarray, sizes: np.ndarray) -> list[bytes]:
        """Bytes of each document, by ordered aggregation."""
        out = [b""] * len(sizes)
        number = np.repeat(np.arange(len(sizes), dtype=np.int32), sizes)
        self.db.register("tokens", pa.table({"doc": number, "pos": np.arange(len(ids), dtype=np.int32), "id": ids.astype(np.int32)}))
        found = self.db.sql(_DECODE).to_arrow_table()
        self.db.unregister("tokens")
        for doc, text in zip(found["doc"].to_pylist(), found["bytes"].to_pylist(), strict=True):
            out[doc] = text.encode("latin-1")
        return out


def coder(path: str) -> ByteBpe:
    if path not in _kept:
        _kept[path] = ByteBpe(path)
    return _kept[path]


_BATCH = 3 << 20


def _keep(docs: DataFrame, columns: list[str]) -> str:
    return ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in columns)


def encode(docs: DataFrame, text_col: str = "text", keep: list[str] | None = None, ranks: str = RANKS) -> DataFrame:
    """`keep` columns and ids array<int> of the text column."""
    keep = keep or ["doc_id"]
    narrow = docs.select(F.col(text_col).alias("__text"), *keep)

    def run(batches):
        for batch in by_bytes(batches, "__text", _BATCH):
            ids, sizes = coder(ranks).encode(batch.column(0).to_pylist())
            lists = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(sizes)], pa.int32()), pa.array(ids, pa.int32()))
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], lists], [*keep, "ids"])

    return narrow.mapInArrow(run, f"{_keep(narrow, keep)}, ids array<int>")


def decode(encoded: DataFrame, ids_col: str = "ids", keep: list[str] | None = None, ranks: str = RANKS) -> DataFrame:
    """`keep` columns and bytes binary, from an array column of ids; null ids decode to null."""
    keep = keep or ["doc_id"]
    narrow = encoded.select(F.col(ids_col).cast("array<int>").alias("__ids"), *keep)

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                part = batch.slice(at, 500)
                lists = part.column(0).to_pylist()
                sizes = np.array([len(x or ()) for x in lists], np.int64)
                out = coder(ranks).decode(np.fromiter(itertools.chain.from_iterable(x or () for x in lists), np.int32, sizes.sum()), sizes)
                yield pa.RecordBatch.from_arrays([*part.columns[1:], pa.array([None if x is None else b for x, b in zip(lists, out, strict=True)], pa.binary())], [*keep, "bytes"])

    return narrow.mapInArrow(run, f"{_keep(narrow, keep)}, bytes binary")


def digests(docs: DataFrame, ranks: str = RANKS) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256): encoded, then decoded from the ids, in one task."""

    def run(batches):
        decimal = None
        for batch in by_bytes(batches, "text", _BATCH):
            bpe = coder(ranks)
            ids, sizes = bpe.encode(batch.column(1).to_pylist())
            if decimal is None:
                decimal = np.array([str(i) for i in range(max(bpe.ranks.values()) + 1)], object)
            ends = np.cumsum(sizes)
            listed = [hashlib.sha256(",".join(decimal[ids[e - n : e]]).encode()).hexdigest() for e, n in zip(ends.tolist(), sizes.tolist(), strict=True)]
            back = [hashlib.sha256(b).hexdigest() for b in bpe.decode(ids, sizes)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(listed, pa.string()), pa.array(back, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    narrow = docs.select("doc_id", "text")
    return narrow.mapInArrow(run, f"{_keep(narrow, ['doc_id'])}, n_tokens long, ids_sha256 string, decoded_sha256 string")


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))
