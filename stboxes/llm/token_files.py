"""Token-id files: each document's ids compressed by itself with a shared zstandard dictionary.

A dictionary is trained on serialised id arrays (little-endian unsigned 32-bit) of a bounded sample of
documents. Every document is encoded, serialised and compressed alone with it, and the frames are
written in ascending id order. A file is: 8 bytes of magic, 32 bytes SHA-256 of the dictionary, then the
frames; beside it lies an Arrow index of (doc_id, offset, length, n_tokens), so one document is read
without its neighbours. Rows are dealt to runs of neighbouring ids by quantiles of the ids; a run is a
file, and the manifest has the number of ids before each file.

The tokenizer drops white space, so a text's ids are those of its space-separated pieces in turn. The
distinct pieces of a batch are split into words; each task keeps the ids of words it has
met (at most CACHE and those of a batch) and asks the library for new ones only.

Defined cases: a null or empty text has the end id only; rows that repeat an id are ordered by frame;
null ids come first; a dictionary that can't be trained (too few samples) is empty.
"""

from __future__ import annotations

import hashlib
import io
import itertools
import os
import unicodedata
import zlib

import numpy as np
from stboxes import _tokenizer_assets
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Ragged, by_bytes, cut, distinct_spans, gather, open_fs, scratch, table

END = 2
MAGIC = b"IDZSTD01"
SAMPLE, DICT_BYTES, LEVEL = 4000, 64 << 10, 3
#: Longest sample taken for the dictionary, in ids.
SAMPLE_IDS = 2048
CACHE = 300_000
VOCABULARY = _tokenizer_assets.path("word_bpe_49k.json")
_kept: dict[str, "Pieces"] = {}


class Pieces:
    """Ids of texts by their distinct pieces and words; new words are encoded together.

    A word's last token carries the vocabulary's end-of-word mark, so the library encodes many words in
    one call. Pieces with the text of a special token, or with the one letter whose lower case depends on
    its place, go to the library as they are.
    """

    def __init__(self, path: str):
        import json

        import regex

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            told = json.load(f)
        split = told["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        self.word = regex.compile(split + "|\n")
        mark = told["model"]["end_of_word_suffix"]
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        self.closes = np.zeros(max(vocabulary.values()) + 1, bool)
        for token, i in vocabulary.items():
            self.closes[i] = token.endswith(mark)
        self.forget()

    def forget(self) -> None:
        self.words = Ragged()

    def _learn_words(self, fresh: list[str]) -> None:
        for at in range(0, len(fresh), 50_000):
            part = fresh[at : at + 50_000]
            texts = [" ".join(part[i : i + 250]) for i in range(0, len(part), 250)]
            ids = np.concatenate([np.array(e.ids, np.uint32) for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)])
            ends = np.flatnonzero(self.closes[ids]) + 1
            if len(ends) != len(part):  # some word has no end mark or several
                lists = [e.ids for e in self.tokenizer.encode_batch_fast(part, add_special_tokens=False)]
                ids, ends = np.fromiter(itertools.chain.from_iterable(lists), np.uint32), np.cumsum([len(x) for x in lists])
            self.words.add(part, ids, np.diff(np.r_[0, ends]))

    def _ids(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all pieces in turn, number of ids of each)."""
        text = b"\n".join(pieces).decode("utf-8", "surrogatepass")
        found = self.word.findall(unicodedata.normalize("NFC", text).lower() + "\n")
        if "\n" not in self.words.slot:
            self.words.add(["\n"], np.empty(0, np.uint32), np.zeros(1, np.int64))
        self._learn_words([w for w in dict.fromkeys(found) if w not in self.words.slot])
        ids, ends = self.words.take(found)
        breaks = np.fromiter((i for i, w in enumerate(found) if w == "\n"), np.int64)
        sizes = np.diff(np.r_[0, ends[breaks]]) if pieces else np.empty(0, np.int64)
        if "<|" in text or "\u03a3" in text:
            lists = np.split(ids, np.cumsum(sizes)[:-1])
            for i, p in enumerate(pieces):
                if b"<|" in p or "\u03a3".encode() in p:
                    lists[i] = np.array(self.tokenizer.encode(p.decode("utf-8", "surrogatepass"), add_special_tokens=False).ids, np.uint32)
            ids, sizes = np.concatenate(lists), np.array([len(x) for x in lists])
        return ids, sizes

    def encode(self, texts: list[str | None]) -> list[np.ndarray]:
        if not texts:
            return []
        if len(self.words.slot) > CACHE:
            self.forget()
        docs = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
        data = np.frombuffer(b" ".join(docs), np.uint8)
        inside = np.zeros(len(data) + 2, np.int8)
        inside[1:-1] = (data != 32) & (data != 10) & (data != 9)
        edge = np.flatnonzero(inside[1:] != inside[:-1])
        start, end = edge[::2], edge[1::2]
        doc_ends = np.cumsum([len(d) + 1 for d in docs])
        found, which = distinct_spans(data[inside[1:-1] > 0], np.r_[0, np.cumsum(end - start)])
        ids, sizes = self._ids(found)
        out, ends = gather(ids, (np.cumsum(sizes) - sizes)[which], sizes[which])
        return np.split(out, np.r_[0, ends][np.searchsorted(start, doc_ends)][:-1])


def encoder(path: str) -> Pieces:
    if path not in _kept:
        _kept[path] = Pieces(path)
    return _kept[path]


def _serial(ids: np.ndarray) -> bytes:
    return np.append(ids, np.uint32(END)).astype("<u4").tobytes()


def train_dictionary(docs: DataFrame, vocabulary: str = VOCABULARY, sample: int = SAMPLE, size: int = DICT_BYTES) -> bytes:
    """A dictionary from about `sample` documents drawn by a hash of the id (each cut to SAMPLE_IDS ids)."""
    import zstandard

    n = docs.count()
    drawn = docs if n <= sample else docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < int(1_000_000 * sample / n) + 1)

    def run(batches):
        for batch in by_bytes(batches, "text"):
            yield pa.RecordBatch.from_arrays([pa.array([_serial(x[:SAMPLE_IDS]) for x in encoder(vocabulary).encode(batch.column(0).to_pylist())])], ["ids"])

    samples = sorted(bytes(r[0]) for r in drawn.select("text").mapInArrow(run, "ids binary").collect())
    try:
        return zstandard.train_dictionary(min(size, max(1024, sum(map(len, samples)) // 8)), samples).as_bytes()
    except zstandard.ZstdError:
        return b""


def _codec(dictionary: bytes):
    import zstandard

    held = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
    return zstandard.ZstdCompressor(level=LEVEL, dict_data=held), zstandard.ZstdDecompressor(dict_data=held)


def write_ids(docs: DataFrame, folder: str, vocabulary: str = VOCABULARY) -> tuple[DataFrame, bytes]:
    """Token-id files of (doc_id, text) below folder; (manifest of run, path, docs, ids, before; the dictionary)."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    dictionary = train_dictionary(docs, vocabulary)
    runs = max(2, int(spark.conf.get("spark.sql.shuffle.partitions")))
    share = [i / runs for i in range(1, runs)]
    cuts = docs.agg(F.percentile_approx("doc_id", share, 100 * runs)).head()[0]
    held = spark.sparkContext.broadcast((np.array(sorted(set(cuts or [])), np.int64), dictionary))
    lowest = -(1 << 63)

    def encode(batches):
        bounds, dictionary = held.value
        squeeze = _codec(dictionary)[0].compress
        for batch in by_bytes(batches, "text", 8 << 20):
            ids = encoder(vocabulary).encode(batch.column(1).to_pylist())
            run = np.searchsorted(bounds, pa.compute.fill_null(batch.column(0), lowest).to_numpy(zero_copy_only=False))
            yield pa.RecordBatch.from_arrays([pa.array(run, pa.int32()), batch.column(0), pa.array([len(x) + 1 for x in ids], pa.int64()), pa.array([squeeze(_serial(x)) for x in ids], pa.binary())], ["run", "doc_id", "n_tokens", "frame"])

    index_schema = pa.schema([("doc_id", pa.int64()), ("offset", pa.int64()), ("length", pa.int64()), ("n_tokens", pa.int64())])

    def write(batches):
        at = TaskContext.get()
        fs, root = open_fs(folder)
        fs.create_dir(root, recursive=True)
        state: dict = {}

        def close():
            state["out"].close()
            sink = io.BytesIO()
            with pa.ipc.new_file(sink, index_schema) as out:
                out.write_table(pa.table([np.array(c, np.int64) if i else pa.array(c, pa.int64()) for i, c in enumerate(state["index"])], schema=index_schema))
            with fs.open_output_stream(state["path"] + ".idx", compression=None) as out:
                out.write(sink.getvalue())
            told = pa.RecordBatch.from_arrays([pa.array([state["run"]], pa.int32()), pa.array([state["path"]]), pa.array([len(state["index"][0])], pa.int64()), pa.array([sum(state["index"][3])], pa.int64())], ["run", "path", "docs", "ids"])
            state.clear()
            return told

        for batch in batches:
            for run, doc, n, frame in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if state and state["run"] != run:
                    yield close()
                if not state:
                    path = f"{root}/run-{run:06d}-{at.taskAttemptId()}.ids"
                    state.update(run=run, path=path, out=fs.open_output_stream(path, compression=None), index=([], [], [], []), offset=40)
                    state["out"].write(MAGIC + hashlib.sha256(held.value[1]).digest())
                state["out"].write(frame)
                for column, value in zip(state["index"], (doc, state["offset"], len(frame), n), strict=True):
                    column.append(value)
                state["offset"] += len(frame)
        if state:
            yield close()

    frames = docs.mapInArrow(encode, "run int, doc_id long, n_tokens long, frame binary")
    dealt = frames.repartition(runs, "run").sortWithinPartitions("run", F.asc_nulls_first("doc_id"), "frame")
    manifest = cut(dealt.mapInArrow(write, "run int, path string, docs long, ids long"), "manifest")
    # a row for each file: the ids before each are summed up here
    rows = sorted(manifest.collect(), key=lambda r: r["run"])
    before = itertools.accumulate([0, *(r["ids"] for r in rows)])
    listed = [(r["run"], r["path"], r["docs"], r["ids"], b) for r, b in zip(rows, before, strict=False)]
    return spark.createDataFrame(listed, "run int, path string, docs long, ids long, before long"), dictionary


def _open_checked(fs, path: str, dictionary: bytes):
    src = fs.open_input_file(path)
    if src.read(40) != MAGIC + hashlib.sha256(dictionary).digest():
        raise ValueError(f"{path} was written with another dictionary")
    return src


def _index(fs, path: str) -> pa.Table:
    with fs.open_input_stream(path + ".idx", compression=None) as src:
        return pa.ipc.open_file(pa.BufferReader(src.read())).read_all()


def read_document(path: str, dictionary: bytes, doc_id: int) -> list[np.ndarray]:
    """Ids of the rows with doc_id in one file, by its index, without reading other frames."""
    fs, path = open_fs(path)
    index = _index(fs, path)
    with _open_checked(fs, path, dictionary) as src:
        found = []
        for row in index.filter(pa.compute.equal(index["doc_id"], doc_id)).to_pylist():
            src.seek(row["offset"])
            found.append(np.frombuffer(_codec(dictionary)[1].decompress(src.read(row["length"])), "<u4"))
        return found


def read_ids(manifest: DataFrame, dictionary: bytes, with_ids: bool = False) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32[, ids]) of every document, read back from the files."""
    held = manifest.sparkSession.sparkContext.broadcast(dictionary)
    names = ["doc_id", "start", "n_tokens", "ids_crc32"] + ["ids"] * with_ids

    def run(batches):
        for batch in batches:
            for path, before in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                fs, path = open_fs(path)
                index = _index(fs, path)
                unpack = _codec(held.value)[1].decompress
                sizes = index["n_tokens"].to_numpy()
                start = before + np.cumsum(sizes) - sizes
                with _open_checked(fs, path, held.value) as src:
                    for at in range(0, len(index), 2000):
                        part = index.slice(at, 2000)
                        crc, ids = [], []
                        for offset, length, n in zip(*(part[c].to_pylist() for c in ("offset", "length", "n_tokens")), strict=True):
                            src.seek(offset)
                            raw = unpack(src.read(length))
                            if len(raw) != 4 * n:
                                raise ValueError(f"{path} holds a frame of another length than its index")
                            crc.append(zlib.crc32(raw))
                            if with_ids:
                                ids.append(np.frombuffer(raw, "<u4").astype(np.int64))
                        columns = [part["doc_id"].combine_chunks(), pa.array(start[at : at + 2000]), part["n_tokens"].combine_chunks(), pa.array(crc, pa.int64())]
                        yield pa.RecordBatch.from_arrays(columns + [pa.array(ids, pa.list_(pa.int64()))] * with_ids, names)

    schema = "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<long>" * with_ids
    files = manifest.select("path", "before")
    return files.repartition(max(1, files.count())).mapInArrow(run, schema)


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest, dictionary = write_ids(table(spark, sf_dir, "documents"), scratch(spark, "ids"))
    return read_ids(manifest, dictionary)
