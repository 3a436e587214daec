"""Helpers shared by the training-data operators: table access, shared scratch folders, stage cuts."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import ship_package

_own_root: list[str] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship_package(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a temporary one where it is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        set_by_code = spark.sparkContext._jsc.sc().getCheckpointDir()
        if set_by_code.isDefined():
            root = set_by_code.get()
    if not root:
        if not _own_root:
            _own_root.append(tempfile.mkdtemp(prefix="stboxes-"))
            atexit.register(shutil.rmtree, _own_root[0], ignore_errors=True)
        root = f"file://{_own_root[0]}"
    return root.rstrip("/")


def scratch(spark: SparkSession, label: str) -> str:
    """A fresh path below the shared folder."""
    return f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}"


def cut(df: DataFrame, label: str, **options: str) -> DataFrame:
    """Write df to the shared folder and read it back: a lineage cut that outlives any executor. Options are the writer's."""
    path = scratch(df.sparkSession, label)
    df.write.options(**options).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@contextlib.contextmanager
def small_batches(spark: SparkSession, most: int = 2 << 20, rows: int = 256):
    """In actions inside, rows go to Python workers in Arrow batches of about `most` bytes and come from files `rows` at a time, unless the session has limits of its own.

    Every row still goes there. Rows of long texts or blobs by the thousand make arrays of tens of MB, which leave holes of
    their size in and outside the heap.
    """
    limits = {"spark.sql.execution.arrow.maxBytesPerBatch": most, "spark.sql.parquet.columnarReaderBatchSize": rows}
    free = {k: str(v) for k, v in limits.items() if k not in spark.conf.getAll}
    try:
        for k, v in free.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k in free:
            spark.conf.unset(k)


def crc_mod(id_col: str, mod: int) -> F.Column:
    """crc32 of the id as decimal text, modulo mod; null ids give null."""
    return F.crc32(F.col(id_col).cast("string")) % mod


def open_fs(uri: str):
    """(filesystem, path) for a scratch uri, usable on executors."""
    from pyarrow import fs

    if "://" in uri or uri.startswith("file:"):
        if uri.startswith("file:") and not uri.startswith("file://"):
            uri = "file://" + uri[5:]
        return fs.FileSystem.from_uri(uri)
    return fs.LocalFileSystem(), uri


def by_bytes(batches, column: str, most: int = 8 << 20):
    """Slices of Arrow batches that hold at most `most` bytes of a string column (one row at least); at the end freed memory goes back."""
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        col = batch.column(batch.schema.get_field_index(column))
        if col.nbytes <= most:
            yield batch
            continue
        lengths = pa.compute.fill_null(pa.compute.binary_length(col), 0).to_pylist()
        start, total = 0, 0
        for i, size in enumerate(lengths):
            if i > start and total + size > most:
                yield batch.slice(start, i - start)
                start, total = i, 0
            total += size
        yield batch.slice(start)
    give_back_memory()


def in_slices(batches, column: str, most: int):
    """Arrow batches joined, or cut, to slices of about `most` bytes of a string column."""
    held, size = [], 0
    for batch in by_bytes(batches, column, most):
        n = batch.column(batch.schema.get_field_index(column)).nbytes
        if held and size + n > most:
            joined, held, size = pa.Table.from_batches(held).combine_chunks().to_batches()[0], [], 0
            yield joined
            del joined
        held.append(batch)
        size += n
    if held:
        yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
    give_back_memory()


_opened: dict[str, object] = {}


class Shared:
    """A value of bounded size for all tasks: broadcast compressed, opened once in each worker."""

    def __init__(self, spark: SparkSession, value):
        import pickle

        import zstandard

        self.name = uuid.uuid4().hex
        self.held = spark.sparkContext.broadcast(zstandard.ZstdCompressor(level=1).compress(pickle.dumps(value, protocol=5)))

    @property
    def value(self):
        if self.name not in _opened:
            import pickle

            import zstandard

            _opened.clear()
            _opened[self.name] = pickle.loads(zstandard.ZstdDecompressor().decompress(self.held.value))
        return _opened[self.name]


_BASE = 0x9E3779B97F4A7C15 | 1
_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n or more powers of an odd base and of its inverse, modulo 2**64."""
    if not _powers or len(_powers["up"]) < n:
        size = max(1 << 14, 1 << (n - 1).bit_length())
        for name, base in (("up", _BASE), ("down", pow(_BASE, -1, 1 << 64))):
            column = np.full(size, base, np.uint64)
            column[0] = 1
            _powers[name] = np.cumprod(column)
    return _powers["up"], _powers["down"]


class Ragged:
    """Growing lists of ids by name, in flat arrays."""

    def __init__(self):
        self.slot: dict[str, int] = {}
        self.flat = np.empty(1 << 16, np.uint32)
        self.start = np.zeros(1 << 14, np.int64)
        self.size = np.zeros(1 << 14, np.int64)
        self.used = 0

    def add(self, names: list[str], ids: np.ndarray, sizes: np.ndarray) -> None:
        first = len(self.slot)
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.empty_like(self.flat)])
        while first + len(names) > len(self.start):
            self.start, self.size = (np.concatenate([x, np.zeros_like(x)]) for x in (self.start, self.size))
        self.flat[self.used : self.used + len(ids)] = ids
        self.start[first : first + len(names)] = self.used + np.cumsum(sizes) - sizes
        self.size[first : first + len(names)] = sizes
        self.slot.update(zip(names, range(first, first + len(names)), strict=True))
        self.used += len(ids)

    def take(self, names: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all names in turn, running number of ids after each)."""
        slots = np.fromiter(map(self.slot.__getitem__, names), np.int64, len(names))
        return gather(self.flat, self.start[slots], self.size[slots])


def gather(flat: np.ndarray, start: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The stretches of flat one after another, and the running length after each."""
    ends = np.cumsum(size)
    where = np.repeat(start - (ends - size), size) + np.arange(ends[-1] if len(ends) else 0)
    return flat[where], ends


def distinct_spans(data: np.ndarray, edge: np.ndarray) -> tuple[list[bytes], np.ndarray]:
    """(distinct byte strings, number of each span's string) of the spans between neighbouring edges, told apart by their bytes."""
    offsets = pa.py_buffer(edge.astype(np.int32))
    spans = pa.Array.from_buffers(pa.binary(), len(edge) - 1, [None, offsets, pa.py_buffer(data)]).dictionary_encode()
    return spans.dictionary.to_pylist(), spans.indices.to_numpy()


def wide_keys(parts: list[bytes]) -> np.ndarray:
    """128-bit hashes of byte strings, as rows of two numbers."""
    import xxhash

    return np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, parts)), "<u8").reshape(-1, 2)


class HashStore:
    """Lists of ids by 128-bit key, in sorted numpy segments: about 30 bytes an entry beside the ids."""

    def __init__(self):
        self.segments: list[tuple[np.ndarray, np.ndarray]] = []  # sorted first halves, entry numbers
        self.other = np.empty(0, np.uint64)  # second half of each entry
        self.start = np.empty(0, np.int64)
        self.size = np.empty(0, np.int32)
        self.flat = np.empty(1 << 16, np.uint32)
        self.used = 0

    def __len__(self) -> int:
        return len(self.start)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Entry numbers of keys, -1 for unknown ones."""
        out = np.full(len(keys), -1, np.int64)
        left = np.arange(len(keys))
        for known, entry in self.segments:
            spot = np.searchsorted(known, keys[left, 0])
            while len(left):
                # entries that share the first half stand side by side
                same = spot < len(known)
                same[same] = known[spot[same]] == keys[left[same], 0]
                left_, spot_ = left[same], spot[same]
                hit = self.other[entry[spot_]] == keys[left_, 1]
                out[left_[hit]] = entry[spot_[hit]]
                left, spot = left_[~hit], spot_[~hit] + 1
            left = np.flatnonzero(out < 0)
            if not len(left):
                break
        return out

    def add(self, keys: np.ndarray, ids: np.ndarray, sizes: np.ndarray) -> None:
        """New entries for keys that are not known."""
        if not len(keys):
            return
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.empty_like(self.flat)])
        self.flat[self.used : self.used + len(ids)] = ids
        entry = np.arange(len(self.start), len(self.start) + len(keys))
        self.start = np.concatenate([self.start, self.used + np.cumsum(sizes) - sizes])
        self.size = np.concatenate([self.size, np.asarray(sizes, np.int32)])
        self.other = np.concatenate([self.other, keys[:, 1]])
        self.used += len(ids)
        order = np.argsort(keys[:, 0], kind="stable")
        self.segments.append((keys[order, 0], entry[order]))
        while len(self.segments) > 1 and len(self.segments[-1][0]) * 2 > len(self.segments[-2][0]):
            (a, x), (b, y) = self.segments.pop(), self.segments.pop()
            both, numbers = np.concatenate([a, b]), np.concatenate([x, y])
            order = np.argsort(both, kind="stable")
            self.segments.append((both[order], numbers[order]))

    def take(self, entries: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of the entries in turn, running number of ids after each)."""
        return gather(self.flat, self.start[entries], self.size[entries].astype(np.int64))


def under_plain_names(docs: DataFrame, needed: list[str], stage) -> DataFrame:
    """stage(docs) with all columns but the needed ones under names that clash with none; rows come back with docs' columns."""
    names = docs.columns
    plain = [c if c in needed else f"__c{i}" for i, c in enumerate(names)]
    return stage(docs.toDF(*plain)).select(*plain).toDF(*names)


def trim() -> None:
    """Hand freed memory back to the system, Arrow's too. No effect on the rest without glibc."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass


def give_back_memory() -> None:
    """Drop tables that are made anew when asked for, and hand freed memory back, at the end of a task: idle workers then hold little."""
    _opened.clear()
    _powers.clear()
    trim()
