"""Benchmark decontamination with suffix arrays of the training documents.

Documents are cut into shards of bounded size inside each task. A shard's words become numbers in the
vocabulary of the benchmark texts, told apart by their bytes, and its suffixes are sorted into a suffix array
by their first WINDOW words. Only suffixes that can match are sorted: those whose next m words all occur in
benchmark texts, m being the length of the shortest window; no other suffix can start an occurrence. Every
benchmark window, a test suffix cut to its window, is found in it by binary search, all windows at once;
neighbouring matches of an item are joined to its longest verbatim matches. Benchmark windows are written to the shared folder in blocks of
bounded size, and each shard is searched with one block at a time, so neither side must fit in memory.

Defined cases: null and wordless texts have no words, no windows and no hits; an item with fewer words
than a window is one window; items that repeat count once by id; a null item id counts as `null`.
"""

from __future__ import annotations

import hashlib
import io

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import by_bytes, distinct_spans, open_fs, scratch, table, under_plain_names

WINDOW = 10
_SHARD = 8 << 20
_BLOCK = 8 << 20
#: Bytes of words: digits, letters (lower-cased) and all bytes of non-ASCII characters.
_FOLD = np.zeros(256, np.uint8)
_FOLD[0x30:0x3A] = np.arange(0x30, 0x3A)
_FOLD[0x61:0x7B] = np.arange(0x61, 0x7B)
_FOLD[0x41:0x5B] = np.arange(0x61, 0x7B)
_FOLD[0x80:] = np.arange(0x80, 0x100)


class Shard:
    """The words of some texts: `found` distinct words, `number` of each word among them, the text `doc` of each place.

    Places are words with one more after each text, which holds no word; `at` are the places of words, `first`
    the first place of each text.
    """

    def __init__(self, texts: list[str | None]):
        raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
        data = _FOLD[np.frombuffer(b"\0".join(raw), np.uint8)]
        inside = np.zeros(len(data) + 2, np.int8)
        inside[1:-1] = data != 0
        edge = np.flatnonzero(inside[1:] != inside[:-1])
        start, end = edge[::2], edge[1::2]
        self.found, self.number = distinct_spans(data[inside[1:-1] > 0], np.r_[0, np.cumsum(end - start)])
        doc = np.searchsorted(np.cumsum([len(x) + 1 for x in raw]), start, "right")
        self.sizes = np.bincount(doc, minlength=len(raw))
        self.at = np.arange(len(start)) + doc
        self.doc = np.repeat(np.arange(len(raw)), self.sizes + 1)
        self.first = np.cumsum(self.sizes + 1) - (self.sizes + 1)

    def words(self, vocabulary: dict[bytes, int]) -> np.ndarray:
        """Number of the word at each place in a vocabulary whose numbers begin at 1; 0 for others and for ends of texts."""
        out = np.zeros(len(self.doc), np.int32)
        out[self.at] = np.fromiter((vocabulary.get(w, 0) for w in self.found), np.int32, len(self.found))[self.number]
        return out


class Windows:
    """Distinct windows of a block of items: `words` (n, width) padded with 0, `length`, the items of each, and where they are.

    Words are numbered from 1 by their bytes (`vocabulary`). spot_window, spot_item and spot_at list every occurrence.
    """

    def __init__(self, items: list[tuple[str, str]], width: int = WINDOW):
        shard = Shard([text for _, text in items])
        self.vocabulary = {w: i for i, w in enumerate(shard.found, 1)}
        self.names = [name for name, _ in items]
        self.shard, self.place = shard, shard.words(self.vocabulary)
        length = np.minimum(width, shard.sizes)
        count = np.where(length > 0, shard.sizes - length + 1, 0)
        item = np.repeat(np.arange(len(items)), count)
        self.spot_item, self.spot_at = item, np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
        begin = shard.first[item] + self.spot_at
        padded = np.r_[self.place, np.zeros(width, np.int32)]
        rows = np.stack([padded[begin + i] * (i < length[item]) for i in range(width)], 1) if len(item) else np.empty((0, width), np.int32)
        self.words, first, which = np.unique(rows, axis=0, return_index=True, return_inverse=True)
        self.spot_window = which.ravel()
        self.length = length[item][first].astype(np.int64)
        self.items: list[list[str]] = [[] for _ in first]
        for w, i in set(zip(self.spot_window.tolist(), item.tolist(), strict=True)):
            self.items[w].append(self.names[i])
        self.least = int(self.length.min()) if len(first) else 0
        order = np.argsort(self.spot_window, kind="stable")
        self.spot_order, self.spot_first = order, np.searchsorted(self.spot_window[order], np.arange(len(first) + 1))


class SuffixArray:
    """Suffixes of `words` at the positions given, sorted by their first `depth` words."""

    def __init__(self, words: np.ndarray, positions: np.ndarray, depth: int = WINDOW):
        self.words = np.concatenate([words, np.zeros(depth, words.dtype)])
        self.depth = depth
        columns = [self.words[positions + i] for i in range(depth)]
        self.order = positions[np.lexsort(columns[::-1])]

    def _bound(self, wanted: np.ndarray, length: np.ndarray, after: bool) -> np.ndarray:
        lo = np.zeros(len(wanted), np.int64)
        hi = np.full(len(wanted), len(self.order), np.int64)
        while (open_ := lo < hi).any():
            mid = (lo + hi) >> 1
            at = self.order[np.minimum(mid, len(self.order) - 1)]
            less = np.zeros(len(wanted), bool)
            same = np.ones(len(wanted), bool)
            for i in range(self.depth):
                live = same & (i < length)
                if not live.any():
                    break
                have = self.words[at + i]
                less |= live & (have < wanted[:, i])
                same &= ~live | (have == wanted[:, i])
            right = open_ & (less | (same if after else False))
            lo = np.where(right, mid + 1, lo)
            hi = np.where(open_ & ~right, mid, hi)
        return lo

    def search(self, wanted: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First and past-last rank of the suffixes that begin with each row's first `length` words."""
        if not len(self.order):
            return np.zeros(len(wanted), np.int64), np.zeros(len(wanted), np.int64)
        return self._bound(wanted, length, False), self._bound(wanted, length, True)


def _candidates(words: np.ndarray, least: int) -> np.ndarray:
    """Places from which at least so many words are of the vocabulary."""
    known = np.concatenate([[0], np.cumsum(words > 0)])
    return np.flatnonzero(known[least:] - known[:-least] == least) if len(words) >= least else np.empty(0, np.int64)


def occurrences(words: np.ndarray, windows: Windows) -> tuple[np.ndarray, np.ndarray]:
    """(window number, position) of every occurrence of a window in a shard's words."""
    if not len(windows.length) or not len(words):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    array = SuffixArray(words, _candidates(words, windows.least), windows.words.shape[1])
    lo, hi = array.search(windows.words, windows.length)
    count = hi - lo
    which = np.repeat(np.arange(len(count)), count)
    rank = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + np.repeat(lo, count)
    return which, array.order[rank]


def longest_runs(windows: Windows, which: np.ndarray, at: np.ndarray, doc: np.ndarray, documents: int) -> tuple[np.ndarray, np.ndarray]:
    """(words, place) of each document's longest verbatim match with an item, the first of equal ones; (0, -1) without one.

    Windows of an item that occur at neighbouring places, as far apart in the item, are one match.
    """
    words, place = np.zeros(documents, np.int64), np.full(documents, -1, np.int64)
    if not len(which):
        return words, place
    n = windows.spot_first[which + 1] - windows.spot_first[which]
    spot = windows.spot_order[np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(windows.spot_first[which], n)]
    begin, length = np.repeat(at, n), np.repeat(windows.length[which], n)
    item, shift = windows.spot_item[spot], begin - windows.spot_at[spot]
    order = np.lexsort((begin, shift, item))
    begin, item, shift, length = begin[order], item[order], shift[order], length[order]
    new = np.r_[True, (item[1:] != item[:-1]) | (shift[1:] != shift[:-1]) | (begin[1:] != begin[:-1] + 1)]
    start = np.flatnonzero(new)
    size = np.diff(np.r_[start, len(new)]) - 1 + length[start]
    begin = begin[start]
    order = np.lexsort((begin, -size, doc[begin]))
    own = doc[begin[order]]
    best = order[np.r_[True, own[1:] != own[:-1]]]
    words[doc[begin[best]]], place[doc[begin[best]]] = size[best], begin[best]
    return words, place


def _write_blocks(bench: DataFrame, folder: str, id_col: str, text_col: str) -> list[str]:
    """Items as Arrow files of at most _BLOCK bytes of text (one item at least); their paths."""

    def run(batches):
        at, n = TaskContext.get(), 0
        fs, root = open_fs(folder)
        fs.create_dir(root, recursive=True)
        for batch in by_bytes(batches, text_col, _BLOCK):
            path = f"{root}/items-{at.partitionId():06d}-{at.taskAttemptId()}-{n}.arrow"
            sink = io.BytesIO()
            with pa.ipc.new_stream(sink, batch.schema) as out:
                out.write_batch(batch)
            with fs.open_output_stream(path) as out:
                out.write(sink.getvalue())
            n += 1
            yield pa.RecordBatch.from_arrays([pa.array([path])], ["path"])

    rows = bench.select(F.coalesce(F.col(id_col).cast("string"), F.lit("null")).alias(id_col), text_col)
    return sorted(r[0] for r in rows.mapInArrow(run, "path string").collect())


def _read_block(path: str) -> Windows:
    fs, path = open_fs(path)
    with fs.open_input_stream(path) as src:
        block = pa.ipc.open_stream(src.read()).read_all()
    return Windows(list(zip(block.column(0).to_pylist(), block.column(1).to_pylist(), strict=True)))


OUT = "n_words long, n_hit long, n_items long, items array<string>, hits array<struct<start:bigint,stop:bigint>>, longest long, longest_at long"


def contamination(docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", columns: list[str] | None = None) -> DataFrame:
    """Per document: n_words, n_hit, n_items, the items whose windows occur (sorted as strings), the hit word ranges, and the
    words and first word of the longest verbatim match with an item (0 and -1 where no window occurs).

    `columns` are kept from docs beside the id; they may not have the names of OUT.
    """
    blocks = _write_blocks(bench, scratch(docs.sparkSession, "bench"), item_col, item_text)
    keep = columns or [id_col]
    narrow = docs.select(F.col(text_col).alias("__text"), *keep)

    def run(batches):
        ready = _read_block(blocks[0]) if len(blocks) == 1 else None
        for batch in by_bytes(batches, "__text", _SHARD):
            shard = Shard(batch.column(0).to_pylist())
            doc, first, n = shard.doc, shard.first, batch.num_rows
            cover = np.zeros(len(doc) + 1, np.int64)
            found: list[set[str]] = [set() for _ in range(n)]
            longest, place = np.zeros(n, np.int64), np.full(n, -1, np.int64)
            for path in blocks:
                windows = ready or _read_block(path)
                which, at = occurrences(shard.words(windows.vocabulary), windows)
                np.add.at(cover, at, 1)
                np.add.at(cover, at + windows.length[which], -1)
                for key in np.unique(doc[at] * len(windows.length) + which):
                    found[key // len(windows.length)].update(windows.items[key % len(windows.length)])
                size, begin = longest_runs(windows, which, at, doc, n)
                better = (size > longest) | ((size == longest) & (size > 0) & (begin < place))
                longest, place = np.where(better, size, longest), np.where(better, begin, place)
            hit = np.cumsum(cover[:-1]) > 0
            n_hit = np.bincount(doc, hit, n).astype(np.int64)
            edge = np.flatnonzero(np.diff(np.r_[0, hit.astype(np.int8), 0]))
            ranges: list[list[dict]] = [[] for _ in range(n)]
            for s, e in zip(edge[::2], edge[1::2], strict=True):
                d = doc[s]
                ranges[d].append({"start": int(s - first[d]), "stop": int(e - first[d])})
            place = np.where(longest > 0, place - first, -1)
            n_words = shard.sizes
            items = [sorted(x) for x in found]
            hits = pa.array(ranges, pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])))
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), pa.array([len(x) for x in items], pa.int64()), pa.array(items, pa.list_(pa.string())), hits, pa.array(longest, pa.int64()), pa.array(place, pa.int64())], [*keep, "n_words", "n_hit", "n_items", "items", "hits", "longest", "longest_at"])

    kept = ", ".join(f"`{c}` {narrow.schema[c].dataType.simpleString()}" for c in keep)
    return narrow.mapInArrow(run, f"{kept}, {OUT}")


def longest_matches(docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", least: int = WINDOW) -> DataFrame:
    """For every benchmark suffix, its longest verbatim match of at least `least` words in each shard, with a location.

    (item_id, item_pos, words, doc_id, doc_pos): word positions; the first place of the longest match
    in each shard. A search over all shards keeps the largest `words` of each (item_id, item_pos).
    """
    blocks = _write_blocks(bench, scratch(docs.sparkSession, "bench"), item_col, item_text)
    narrow = docs.select(F.col(text_col).alias("__text"), F.col(id_col).cast("long").alias("doc_id"))
    schema = pa.schema([("item_id", pa.string()), ("item_pos", pa.int64()), ("words", pa.int64()), ("doc_id", pa.int64()), ("doc_pos", pa.int64())])

    def run(batches):
        for batch in by_bytes(batches, "__text", _SHARD):
            shard = Shard(batch.column(0).to_pylist())
            doc, first = shard.doc, shard.first
            ids = batch.column(1).to_pylist()
            for path in blocks:
                block = _read_block(path)
                names, tests, owner, begin = block.names, block.place, block.shard.doc, block.shard.first
                words = shard.words(block.vocabulary)
                padded = np.concatenate([tests, np.zeros(least, tests.dtype)])
                whole = np.concatenate([[0], np.cumsum(padded == 0)])
                starts = np.flatnonzero(whole[least : least + len(tests)] - whole[: len(tests)] == 0)
                if not len(starts) or not len(words):
                    continue
                places = _candidates(words, least)
                array = SuffixArray(words, places, least)
                lo, hi = array.search(np.stack([padded[starts + i] for i in range(least)], 1), np.full(len(starts), least))
                count = hi - lo
                q = np.repeat(starts, count)
                p = array.order[np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + np.repeat(lo, count)]
                size = np.full(len(q), least)
                live = np.arange(len(q))
                while len(live):
                    a = np.minimum(q[live] + size[live], len(tests) - 1)
                    b = np.minimum(p[live] + size[live], len(words) - 1)
                    live = live[(tests[a] == words[b]) & (tests[a] != 0)]
                    size[live] += 1
                best = np.lexsort((p, -size, q))
                best = best[np.r_[True, q[best][1:] != q[best][:-1]]] if len(best) else best
                out = [(names[owner[q[i]]], int(q[i] - begin[owner[q[i]]]), int(size[i]), ids[doc[p[i]]], int(p[i] - first[doc[p[i]]])) for i in best]
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)

    per_shard = narrow.mapInArrow(run, "item_id string, item_pos long, words long, doc_id long, doc_pos long")
    return per_shard.groupBy("item_id", "item_pos").agg(F.max_by(F.struct("words", "doc_id", "doc_pos"), F.struct("words", -F.col("doc_id"), -F.col("doc_pos"))).alias("m")).select("item_id", "item_pos", "m.words", "m.doc_id", "m.doc_pos")


def decontaminate(docs: DataFrame, bench: DataFrame, text_col: str = "text") -> DataFrame:
    """Documents without any benchmark window."""
    return under_plain_names(docs, ["doc_id", text_col], lambda plain: contamination(plain, bench, text_col=text_col, columns=plain.columns).where("n_hit = 0"))


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    joined = F.concat_ws(",", "items")
    return found.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(joined, 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"), "longest", "longest_at")


OP5_SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, regexp_extract_all(regexp_replace(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+', ' ', 'g'), '[^ ]+') AS w FROM documents
), b AS (
  SELECT item_id, regexp_extract_all(regexp_replace(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+', ' ', 'g'), '[^ ]+') AS w FROM benchmark
), bw AS (
  SELECT DISTINCT item_id, n, array_to_string(w[i : i + n - 1], ' ') AS win
  FROM (SELECT item_id, w, least(10, len(w)) AS n, unnest(range(1, CAST(len(w) - least(10, len(w)) + 2 AS BIGINT))) AS i FROM b WHERE len(w) > 0)
), bp AS (
  SELECT item, n, i, array_to_string(w[i : i + n - 1], ' ') AS win
  FROM (SELECT item, w, least(10, len(w)) AS n, unnest(range(1, CAST(len(w) - least(10, len(w)) + 2 AS BIGINT))) AS i FROM (SELECT row_number() OVER () AS item, w FROM b WHERE len(w) > 0))
), ns AS (SELECT DISTINCT n FROM bw), dw AS (
  SELECT doc_id, n, i, array_to_string(w[i : i + n - 1], ' ') AS win
  FROM (SELECT doc_id, w, n, unnest(range(1, CAST(len(w) - n + 2 AS BIGINT))) AS i FROM d, ns WHERE len(w) >= n)
), occ AS (
  SELECT DISTINCT doc_id, n, i, win FROM dw SEMI JOIN bw USING (n, win)
), hit AS (
  SELECT doc_id, count(DISTINCT j) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS j FROM occ) GROUP BY doc_id
), runs AS (
  SELECT doc_id, count(*) + n - 1 AS size, min(i) - 1 AS place
  FROM (SELECT doc_id, item, n, o.i, o.i - bp.i AS shift, o.i - row_number() OVER (PARTITION BY doc_id, item, n, o.i - bp.i ORDER BY o.i) AS run FROM occ o JOIN bp USING (n, win))
  GROUP BY doc_id, item, n, shift, run
), far AS (
  SELECT doc_id, max(size) AS longest, arg_min(place, (-size, place)) AS longest_at FROM runs GROUP BY doc_id
), it AS (
  SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items
  FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM (SELECT DISTINCT doc_id, n, win FROM occ) JOIN bw USING (n, win)) GROUP BY doc_id
)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit,
       CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AS contaminated, CAST(coalesce(longest, 0) AS BIGINT) AS longest, CAST(coalesce(longest_at, -1) AS BIGINT) AS longest_at
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN it USING (doc_id) LEFT JOIN far USING (doc_id)
"""
