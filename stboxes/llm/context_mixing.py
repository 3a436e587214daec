"""Language-model scores by online logistic mixing of hashed-context bit predictors.

The scored text is the sequence of its lower-cased (A-Z) words joined by spaces and closed by an end
byte. Each byte is a path of binary decisions in a prefix code that the three bytes before it choose (Huffman
trees of corpus counts), so likely bytes take few decisions. Predictors count the outcomes of each decision,
by the node of the code and in longer contexts hashed to slots, over all training documents; the nodes of a
context share a line of LINE slots. A document is
then coded online: the log odds of the predictors, each closed by a gate where its slot has little
evidence, are summed with weights, and a second unit refines the sum adaptively by a scale of its own; weights and
scale follow the document by gradient steps.

Steps are taken after blocks of decisions whose size depends on the place in the document alone (SCHEDULE),
and everything is carried through the whole of a document, however long. All documents of a batch advance
together, a block a step. A score depends on the text and the corpus alone, not on the batch.

The slots of CONTEXTS have a fixed size; what is gathered beside them grows with the corpus. Texts are cut into
stretches at words that a hash of the last two words chooses (about every STRETCH words), and exact counts are
kept of every word, of the words before a stretch and of these with the stretch. A second mixture, a
stretch a step, has three experts: the mixed bits; the words' add-one counts; and the memory, the
share of the stretch among what followed its words before, less one occurrence, so that a text is no evidence
of itself. The memory sleeps where nothing is known of the words before. Weights follow the experts' gains.

Counts of words and stretches are gathered as blobs of keys (96-bit hashes) by slice of texts and bucket of
keys: a bucket's blobs are added up in a task and the sums go back to the slices, so no table of all
words is ever in one place. Base score: the add-one counts alone.

Defined cases: a null or blank text is the end byte alone, one token; documents with null ids train and
are not held out; equal texts have equal scores; texts above PIECE bytes are coded piece by piece.
"""

from __future__ import annotations

import heapq
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Shared, by_bytes, crc_mod, cut, give_back_memory, in_slices, small_batches, table, trim

#: Hashed contexts and the bits of their slot numbers: the last n bytes, or `word`, the word so far.
CONTEXTS = ((5, 22), (7, 22), ("word", 22))
#: Bytes before a byte that choose its code, hashed to one of so many codes.
CODE_ORDER, CODES = 3, 4096
#: Bytes of texts that are coded together; bytes of a long text that are coded at a time.
BATCH, PIECE = 1 << 20, 1 << 20
#: Parts of a unit of log odds in a model's table.
STEPS = 14
#: Weight of each predictor at the start, and the step sizes of weights and scales.
START, RATE, REFINE = 0.4, 0.04, 0.01
#: Decisions of a block before each place in the document, and after the last of them.
SCHEDULE, LARGEST = ((512, 16), (8192, 64)), 256
#: Added to each count of a slot; evidence at which a slot's gate is half open.
PRIOR, GATE = np.float32(0.05), np.float32(0.1)
#: Slots of a context's line, and coded bytes that are handled together to stay in the caches.
LINE, SLAB = 64, 1 << 15
#: Odd numbers by the place of a byte in its word, from the start again after so many.
_places = np.arange(1, 4097, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
TIMES = (((_places ^ (_places >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)) >> np.uint64(32)).astype(np.uint32) | np.uint32(1)
PAD = 12
END_BYTE = 10
_BLOCK_BITS = 16
FAN = 64
_LOG2_10 = float(np.log2(10.0))
#: Mean words of a stretch, words before it that recall it, and bytes of text for each bucket of keys.
STRETCH, RECALL, BUCKET = 48, 4, 16 << 20
#: Bytes of texts whose words are told apart together, and bytes of a key.
SLICE, KEY = 8 << 20, 12
#: Bytes of a row at most, of what a slice hands on; files of blobs, which are compressed already, with small pages and row groups.
PART, PLAIN = 1 << 19, {"compression": "none", "parquet.block.size": str(8 << 20), "parquet.page.size.row.check.min": "2", "parquet.page.size.row.check.max": "16"}
#: Weights of the experts of a stretch (mixed bits, words, memory) at the start, and the share that returns to them.
EXPERTS, SHARE = (0.9, 0.05, 0.05), 0.02


def canonical(text: str | None) -> bytes:
    return b" ".join((text or "").encode("utf-8", "surrogatepass").lower().split()) + b"\n"


def _huffman(weights: list[int]) -> list[list[tuple[int, int]]]:
    """For each symbol its path from the root: (inner node, decision)."""
    heap = [(w, s, s) for s, w in enumerate(weights)]
    heapq.heapify(heap)
    parent, n = {}, len(weights)
    nodes = n
    while len(heap) > 1:
        a, b = heapq.heappop(heap), heapq.heappop(heap)
        parent[a[2]], parent[b[2]] = (nodes, 0), (nodes, 1)
        heapq.heappush(heap, (a[0] + b[0], nodes, nodes))
        nodes += 1
    paths = []
    for s in range(n):
        path, x = [], s
        while x in parent:
            up, bit = parent[x]
            path.append((up - n, bit))
            x = up
        paths.append(path[::-1])
    return paths


def code_rows(raw: np.ndarray) -> np.ndarray:
    """For every byte from the CODE_ORDER-th on, the code that the bytes before it choose."""
    wide = raw[: len(raw) - CODE_ORDER].astype(np.uint32)
    for i in range(1, CODE_ORDER):
        wide |= raw[i : len(raw) - CODE_ORDER + i].astype(np.uint32) << np.uint32(8 * i)
    return _code_row(wide)


def _code_row(wide: np.ndarray) -> np.ndarray:
    """The code that CODE_ORDER bytes, the first the lowest, choose."""
    wide *= np.uint32(0x9E3779B1)
    return (wide >> np.uint32(32 - (CODES - 1).bit_length())).astype(np.int32)


def code_counts(texts: list[bytes]) -> np.ndarray:
    """Bins of all coded bytes: the code that the bytes before choose << 8 | byte."""
    raw = np.frombuffer(b"".join(b"\n" * CODE_ORDER + t for t in texts), np.uint8)
    sizes = np.array([len(t) for t in texts], np.int64)
    at = np.repeat(CODE_ORDER * np.arange(len(texts)), sizes)
    at += np.arange(len(at))
    bins = code_rows(raw)
    bins <<= 8
    bins |= raw[CODE_ORDER:]
    return _at(bins, at)


class Code:
    """A prefix code of bytes for each row of counts; rows without counts share one.

    size and start give, for kept row * 256 + byte, the stretch of path: inner node << 1 | decision. A node of
    the model is kept row * 255 + inner node.
    """

    def __init__(self, counts: np.ndarray):
        counts = counts.reshape(CODES, 256)
        used = np.flatnonzero(counts.any(1))
        self.kept = np.zeros(CODES, np.int32)
        self.kept[used] = 1 + np.arange(len(used))
        of_all = counts.sum(0)
        # bytes that the corpus does not hold stand together behind one leaf, in a path of eight more decisions
        seen, unseen = np.flatnonzero(of_all), np.flatnonzero(of_all == 0)
        tail = [[(254 - len(unseen) + 2 + node, bit) for node, bit in p] for p in _huffman([1] * len(unseen))] if len(unseen) else []
        # 32 counts of all bytes' shares lie under each row, so rare rows fall back to them
        under = of_all[seen] * 8192 // max(1, int(of_all.sum())) + 1
        weights = 256 * counts[used][:, seen]
        weights = np.concatenate([np.zeros((1, len(seen)), np.int64), weights])
        weights = weights + np.maximum(under, weights.sum(1, keepdims=True) >> 12)
        # paths of bytes that the row has seen stand together at the front, which keeps them in the caches
        size, seen_here = np.zeros((len(weights), 256), np.int32), np.concatenate([np.zeros((1, 256), bool), counts[used] > 0])
        front, back = [], []
        for row, own in enumerate(weights.tolist()):
            found: list = [None] * 256
            made = _huffman([*own, 1] if len(unseen) else own)
            for b, p in zip(seen.tolist(), made, strict=False):
                found[b] = p
            for b, p in zip(unseen.tolist(), tail, strict=True):
                found[b] = made[-1] + p
            size[row] = list(map(len, found))
            for part, own_bytes in ((front, seen_here[row]), (back, ~seen_here[row])):
                part.append(np.array([(node << 1) | bit for b in np.flatnonzero(own_bytes).tolist() for node, bit in found[b]], np.uint16))
        self.rows = len(weights)
        self.size, at_front = size.ravel(), seen_here.ravel()
        sizes = [np.where(at_front, self.size, 0), np.where(at_front, 0, self.size)]
        ends = [np.cumsum(sizes[0]), np.cumsum(sizes[1]) + sizes[0].sum()]
        self.start = (np.where(at_front, *ends) - self.size).astype(np.int32)
        self.path = np.concatenate(front + back)


def _at(values: np.ndarray, where: np.ndarray) -> np.ndarray:
    """values[where] for places that are known to be inside, which saves the check of each."""
    return np.take(values, where, mode="clip")


def _runs(values: np.ndarray, n: int) -> np.ndarray:
    """For each place the n values from there on, as one item that is copied at once."""
    return np.ndarray(len(values) - n + 1, f"V{n * values.itemsize}", values, strides=values.strides)


def _expanded(code: Code, spot: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Path entries of the decisions of bytes (row << 8 | byte) with n decisions each, and the place of each one's byte."""
    ends = np.cumsum(n)
    byte = np.zeros(int(ends[-1]), np.intp)
    byte[ends[:-1]] = 1
    np.cumsum(byte, out=byte)
    where = _at(_at(code.start, spot) - (ends - n), byte)
    where += np.arange(len(byte))
    return _at(code.path, where) + _at((spot >> 8) * np.int32(510), byte), byte


class Stream:
    """The decisions of a batch of canonical texts, or pieces of them with the bytes before: their number for each byte, text bounds, and path entries by slabs."""

    def __init__(self, texts: list[bytes], code: Code, before: list[bytes] | None = None):
        raw = np.frombuffer(b"".join((b"\n" * PAD if before is None else before[i]) + t for i, t in enumerate(texts)), np.uint8)
        sizes = np.array([len(t) for t in texts])
        self.at = np.repeat(PAD * np.arange(1, len(texts) + 1), sizes)  # bytes that are coded
        self.at += np.arange(len(self.at))
        self.raw, self.code = raw, code
        # eight bytes that end at each byte, the first the lowest
        self.eight = _at(np.ndarray(len(raw) - 7, "<u8", raw, strides=(1,)), self.at - 7)
        before_ = (self.eight >> np.uint64(8 * (7 - CODE_ORDER))).astype(np.uint32)
        row = _at(code.kept, _code_row(before_ & np.uint32((1 << 8 * CODE_ORDER) - 1)))
        self.spot = (row << 8) | (self.eight >> np.uint64(56)).astype(np.int32)
        self.byte_ends = np.cumsum(sizes)

    @cached_property
    def n(self) -> np.ndarray:
        """Decisions of each coded byte."""
        return _at(self.code.size, self.spot)

    @cached_property
    def first(self) -> np.ndarray:
        """The first decision of each coded byte, and their number at the end."""
        first = np.zeros(len(self.n) + 1, np.int32)
        np.cumsum(self.n, out=first[1:])
        return first

    @cached_property
    def bounds(self) -> np.ndarray:
        """Where each text begins among the decisions, and their number at the end."""
        return self.first[np.r_[0, self.byte_ends]]

    def slabs(self, bytes_: int = SLAB):
        """Parts that stay in the caches: first and past-last decision, the slice of coded bytes, path entries and the byte (of the slice) of each decision."""
        lo = 0
        for a in range(0, len(self.spot), bytes_):
            own = slice(a, a + bytes_)
            entry, byte = _expanded(self.code, self.spot[own], self.n[own])
            yield lo, lo + len(byte), own, entry, byte
            lo += len(byte)

    @cached_property
    def entry(self) -> np.ndarray:
        """Path entries of all decisions."""
        return np.concatenate([entry for _, _, _, entry, _ in self.slabs()])

    @cached_property
    def byte(self) -> np.ndarray:
        """The coded byte of each decision."""
        return np.concatenate([own.start + byte for _, _, own, _, byte in self.slabs()])

    @cached_property
    def _words(self) -> tuple[np.ndarray, np.ndarray]:
        """Where the word before each byte begins, and sums of the bytes before each byte, times numbers that their places in words choose."""
        begin = np.zeros(len(self.raw), np.int32)
        spot = np.flatnonzero((self.raw == 32) | (self.raw == END_BYTE))
        begin[spot] = spot + 1
        np.maximum.accumulate(begin, out=begin)
        place = np.arange(len(begin), dtype=np.int32)
        place -= begin
        place &= len(TIMES) - 1
        part = _at(TIMES, place)
        part *= self.raw.astype(np.uint32) + np.uint32(1)
        sums = np.zeros(len(part) + 1, np.uint32)
        np.cumsum(part, out=sums[1:])
        return begin, sums

    def context(self, kind: int | str, own: slice = slice(None)) -> np.ndarray:
        """A 32-bit hash of what stands before each coded byte of a slice."""
        if kind == "word":
            begin, sums = self._words
            at = self.at[own]
            word = _at(sums, at) - _at(sums, _at(begin, at - 1))
            word ^= (self.spot[own] >> 8).astype(np.uint32) * np.uint32(0x85EBCA6B)  # at the begin of a word, the bytes before it
            word ^= word >> np.uint32(15)
            word *= np.uint32(0x9E3779B1)
            return word ^ (word >> np.uint32(16))
        mixed = self.eight[own] << np.uint64(8)  # without the byte itself
        if kind < 7:
            mixed >>= np.uint64(8 * (8 - kind))
        mixed *= np.uint64(0x9E3779B97F4A7C15)
        mixed ^= mixed >> np.uint64(31)
        mixed *= np.uint64(0xBF58476D1CE4E5B9)
        mixed >>= np.uint64(32)
        return mixed.astype(np.uint32)

    def contexts(self, own: slice = slice(None)) -> list[np.ndarray]:
        return [self.context(kind, own) for kind, _ in CONTEXTS]


def _lines(context: np.ndarray, bits: int) -> np.ndarray:
    """Slots of the places 0 of contexts' lines; other places of a line differ in their last bits alone."""
    return context >> np.uint32(32 - bits)


def _slots(context: np.ndarray, node: np.ndarray, bits: int) -> np.ndarray:
    """Slots of decisions: the nodes of a context are spread over LINE slots side by side, so a byte's decisions stay in a cache line."""
    return _lines(context, bits) ^ node


def _scrambled(entry: np.ndarray) -> np.ndarray:
    """The place of an entry's node in its context's line; LINE nodes next to the root of a code have places of their own."""
    return ((entry >> 1) & (LINE - 1)).astype(np.uint32)


class Counts:
    """Outcomes by (slot << 1 | decision), for the nodes of the code and each hashed context.

    Bytes are counted by code at once, and after each context by its sorted occurrences, so that equal ones are one addition.
    """

    def __init__(self, code: Code):
        self.code = code
        self.bytes = np.zeros(code.rows * 256, np.int64)
        self.hashed = [np.zeros(2 << bits, np.int32) for _, bits in CONTEXTS]

    @property
    def tables(self) -> list[np.ndarray]:
        nodes = np.zeros(self.code.rows * 255 * 2, np.int64)
        some = np.flatnonzero(self.bytes).astype(np.int32)
        if len(some):
            entry, byte = _expanded(self.code, some, self.code.size[some])
            np.add.at(nodes, entry, self.bytes[some][byte])
        return [nodes, *self.hashed]

    def add(self, texts: list[bytes], before: list[bytes] | None = None) -> None:
        stream = Stream(texts, self.code, before)
        np.add.at(self.bytes, stream.spot, 1)
        for table_, (kind, bits) in zip(self.hashed, CONTEXTS, strict=True):
            key = stream.context(kind).astype(np.uint64)
            key <<= np.uint64(32)
            key |= stream.spot.view(np.uint32)
            if kind == CONTEXTS[-1][0]:
                del stream
            key.sort()
            first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
            times = np.empty(len(first), np.int32)
            np.subtract(first[1:], first[:-1], out=times[:-1], casting="same_kind")
            times[-1] = len(key) - first[-1]
            key = _at(key, first)
            del first
            spot = key.astype(np.uint32).view(np.int32)
            key >>= np.uint64(32)
            line = _lines(key.astype(np.uint32), bits)
            del key
            for a in range(0, len(spot), SLAB):
                own = slice(a, a + SLAB)
                entry, byte = _expanded(self.code, spot[own], _at(self.code.size, spot[own]))
                slot = _at(line[own], byte) ^ _scrambled(entry)
                np.add.at(table_, (slot << np.uint32(1)) | (entry & 1).astype(np.uint32), _at(times[own], byte))


def log_odds(counts: np.ndarray) -> np.ndarray:
    """Log odds of each slot's outcomes, times its gate, in whole steps of 1 / STEPS: a byte a slot stays in the caches."""
    zero, one = counts.reshape(-1, 2).T.astype(np.float32)
    n = zero + one
    odds = np.log((one + PRIOR) / (zero + PRIOR)) * (n / (n + GATE))
    return np.rint(np.clip(odds, -9, 9, out=odds) * STEPS).astype(np.int8)


def _block_sizes(position: int, upto: int) -> tuple[np.ndarray, np.ndarray]:
    """Begins and sizes of the blocks from a place of a document until `upto`; a place is never inside a block but at its start."""
    begin, size = [], []
    for limit, width in (*SCHEDULE, (upto, LARGEST)):
        stop = min(limit, upto)
        if position < stop:
            own = np.arange(position, stop, width)
            begin.append(own)
            size.append(np.full(len(own), width))
            position = int(own[-1]) + width
    return np.concatenate(begin or [np.empty(0, np.int64)]), np.concatenate(size or [np.empty(0, np.int64)])


class Mixer:
    """Weights (predictors, documents) and scales of documents that are coded together."""

    def __init__(self, documents: int, predictors: int):
        self.weights = np.full((predictors, documents), START, np.float32)
        self.scale = np.ones((documents, 1), np.float32)

    def block(self, x: np.ndarray, cost: np.ndarray) -> None:
        """Cost (in nats) of a block of decisions of the first documents, then a step along the gradient.

        x (predictors, documents, decisions): log odds for the outcome that came, all 0 where there is no decision.
        """
        n, width = x.shape[1:]
        weights, scale = self.weights[:, :n], self.scale[:n]
        z = np.einsum("knb,kn->nb", x, weights)
        e = -scale * z
        np.clip(e, -16, 16, out=e)
        np.exp(e, out=e)
        grown = 1 + e
        np.log(grown, out=cost)
        e /= grown
        rate = np.float32(1 / np.sqrt(width))
        scale[:, 0] += (REFINE * rate) * np.vecdot(e, z)
        weights += (RATE * rate) * np.vecdot(e, x)


class Model:
    """The code, and the gated log odds of each predictor's slots."""

    def __init__(self, code: Code, odds: list[np.ndarray]):
        self.code, self.odds = code, odds

    def _inputs(self, stream: Stream) -> np.ndarray:
        """Log odds of all predictors for the outcomes that came (predictors, decisions and LARGEST more), in the order of the stream."""
        x = np.zeros((len(self.odds), int(stream.first[-1]) + LARGEST), np.int8)
        for lo, hi, own, entry, byte in stream.slabs():
            place, sign = _scrambled(entry), ((entry & 1) * 2 - 1).astype(np.int8)
            np.multiply(_at(self.odds[0], entry >> 1), sign, out=x[0, lo:hi])
            for k, (context, (_, bits)) in enumerate(zip(stream.contexts(own), CONTEXTS, strict=True), 1):
                np.multiply(_at(self.odds[k], _at(_lines(context, bits), byte) ^ place), sign, out=x[k, lo:hi])
        return x

    def bits(self, texts: list[bytes], starts: list[np.ndarray] | None = None) -> np.ndarray:
        """Code lengths by the mixed bits, of each text or of the parts of each that begin at the bytes given (the first at 0).

        Texts of like lengths are coded together, BATCH bytes at a time.
        """
        starts = [np.zeros(1, np.int64)] * len(texts) if starts is None else starts
        out: list = [None] * len(texts)
        order = sorted(range(len(texts)), key=lambda i: len(texts[i]))
        at = 0
        while at < len(order) and len(texts[order[at]]) <= PIECE:
            size = np.cumsum([len(texts[i]) for i in order[at : at + BATCH]])
            part = order[at : at + max(1, int(np.searchsorted(size, BATCH, "right")))]
            part = [i for i in part if len(texts[i]) <= PIECE]
            mixer = Mixer(len(part), len(self.odds))
            for i, own in zip(part, self._bits([texts[i] for i in part], [starts[i] for i in part], mixer), strict=True):
                out[i] = own
            at += len(part)
            trim()
        for i in order[at:]:
            out[i] = self._long(texts[i], starts[i])
        return np.concatenate(out) if out else np.empty(0)

    def _long(self, text: bytes, starts: np.ndarray) -> np.ndarray:
        mixer, position, out = Mixer(1, len(self.odds)), 0, np.zeros(len(starts))
        padded = b"\n" * PAD + text
        for lo in range(0, len(text), PIECE):
            part = text[lo : lo + PIECE]
            # the part that is open where the piece begins, then those that begin in it
            a, b = np.searchsorted(starts, [lo, lo + len(part)], "right" if lo else "left")
            a = a - 1 if lo else 0
            (found,) = self._bits([part], [np.maximum(starts[a:b] - lo, 0)], mixer, [padded[lo : lo + PAD]], position)
            out[a:b] += found
            position = SCHEDULE[-1][0]  # a piece is longer than the schedule's places
        return out

    def _bits(self, texts: list[bytes], starts: list[np.ndarray], mixer: Mixer, before: list[bytes] | None = None, position: int = 0) -> list[np.ndarray]:
        stream = Stream(texts, self.code, before)
        x = self._inputs(stream)
        length = np.diff(stream.bounds)
        order = np.argsort(-length, kind="stable")
        sorted_ = length[order]
        begin, width = _block_sizes(position, position + int(sorted_[0]))
        begin = begin - position
        # documents in descending length: those that go on at a step are the first, and those that fill its block the first of them
        active = np.searchsorted(-sorted_, -begin, "left")
        whole = np.searchsorted(-sorted_, -(begin + width), "right")
        start, cost = stream.bounds[:-1][order].astype(np.intp), np.empty(x.shape[1], np.float32)
        blocks = {int(b): ([_runs(row, int(b)) for row in x], _runs(cost, int(b))) for b in np.unique(width)}
        scale = np.float32(1 / STEPS)
        for n, filled, at, b in zip(active.tolist(), whole.tolist(), begin.tolist(), width.tolist(), strict=True):
            rows, costs = blocks[b]
            where = start[:n] + at
            odds, own = np.empty((len(rows), n, b), np.float32), np.empty((n, b), np.float32)
            for k, row in enumerate(rows):
                np.multiply(row[where].view(np.int8).reshape(n, b), scale, out=odds[k])
            left = [(i, upto - at) for i, upto in enumerate(sorted_[filled:n].tolist(), filled)]
            for i, upto in left:
                odds[:, i, upto:] = 0  # what follows is another text
            mixer.block(odds, own)
            costs[where[:filled]] = own[:filled].view(costs.dtype).ravel()
            for i, upto in left:
                cost[where[i] : where[i] + upto] = own[i, :upto]
        cost = cost[: int(stream.first[-1])]
        begins = np.concatenate([s + e - len(t) for s, e, t in zip(starts, stream.byte_ends.tolist(), texts, strict=True)])
        sums = np.add.reduceat(cost, stream.first[begins], dtype=np.float64) / np.log(2)
        return np.split(sums, np.cumsum([len(s) for s in starts])[:-1])


def _code_of(train: DataFrame) -> Code:
    """The codes from counts of bytes by code over all training texts, added up in the tasks and then by bin."""
    bins = CODES * 256

    def run(batches):
        total = np.zeros(bins, np.int64)
        for batch in by_bytes(batches, "text", 2 << 20):
            total += np.bincount(code_counts([canonical(t) for t in batch.column(0).to_pylist()]), minlength=bins)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(total[at])], ["bin", "n"])

    counts = np.zeros(bins, np.int64)
    # at most CODES * 256 rows of two numbers
    summed = train.select("text").mapInArrow(run, "bin int, n long").groupBy("bin").agg(F.sum("n").alias("n")).toArrow()
    counts[summed["bin"].to_numpy()] = summed["n"].to_numpy()
    return Code(counts)


def _pack(a: np.ndarray) -> bytes:
    """Counts as a plane of bytes and the positions and values of those of 255 or more, compressed."""
    import zstandard

    large = np.flatnonzero(a >= 255)
    plane = np.minimum(a, 255).astype(np.uint8)
    return zstandard.ZstdCompressor(level=1).compress(np.int64(len(a)).tobytes() + plane.tobytes() + large.astype("<u4").tobytes() + a[large].astype("<i8").tobytes())


def _unpack(b: bytes) -> np.ndarray:
    import zstandard

    raw = zstandard.ZstdDecompressor().decompress(b)
    n = int(np.frombuffer(raw, "<i8", 1)[0])
    out = np.frombuffer(raw, np.uint8, n, 8).astype(np.int64)
    many = (len(raw) - 8 - n) // 12
    out[np.frombuffer(raw, "<u4", many, 8 + n)] = np.frombuffer(raw, "<i8", many, 8 + n + 4 * many)
    return out


def _summed(blobs: DataFrame) -> DataFrame:
    """Blobs of equal (k, b, salt) added up, a row at a time, so a task holds one sum."""
    keys = ["k", "b", "salt"]

    def told(key, total):
        return pa.RecordBatch.from_arrays([*(pa.array([v], pa.int32()) for v in key), pa.array([_pack(total)])], [*keys, "blob"])

    def run(batches):
        key, total = None, None
        for batch in batches:
            for *now, blob in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if now != key:
                    if key is not None:
                        yield told(key, total)
                    key, total = now, _unpack(blob)
                else:
                    total += _unpack(blob)
        if key is not None:
            yield told(key, total)

    n = int(blobs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = blobs.select(*keys, "blob").repartition(n, *keys).sortWithinPartitions(*keys)
    return dealt.mapInArrow(run, "k int, b int, salt int, blob binary")


def _pieces(texts: list[bytes]) -> tuple[list[bytes], list[bytes]]:
    """Texts in pieces of at most PIECE bytes, and the PAD bytes before each."""
    parts, before = [], []
    for t in texts:
        for lo in range(0, len(t), PIECE):
            parts.append(t[lo : lo + PIECE])
            before.append(t[lo - PAD : lo] if lo else b"\n" * PAD)
    return parts, before


def train(docs: DataFrame) -> Model:
    """The model of all texts of docs."""
    code = _code_of(docs)
    held = Shared(docs.sparkSession, code)

    def run(batches):
        counts = Counts(held.value)
        for batch in by_bytes(batches, "text", BATCH):
            parts, before = _pieces([canonical(t) for t in batch.column(0).to_pylist()])
            step = 1 if len(parts) > batch.num_rows else max(1, len(parts))  # pieces of a long text one by one
            for i in range(0, len(parts), step):
                counts.add(parts[i : i + step], before[i : i + step])
        trim()
        salt = TaskContext.get().partitionId()
        for k, t in enumerate(counts.tables):
            for b, lo in enumerate(range(0, len(t), 2 << _BLOCK_BITS)):
                part = t[lo : lo + (2 << _BLOCK_BITS)]
                if part.any():
                    yield pa.RecordBatch.from_arrays([pa.array([x], pa.int32()) for x in (k, b, salt)] + [pa.array([_pack(part)])], ["k", "b", "salt", "blob"])
        del counts
        give_back_memory()

    parts = docs.select("text").mapInArrow(run, "k int, b int, salt int, blob binary")
    # blobs of FAN neighbouring tasks are added up at a time, until one is left
    left = docs.rdd.getNumPartitions()
    while True:
        left = -(-left // FAN)
        parts = _summed(parts.withColumn("salt", F.expr(f"salt div {FAN}").cast("int")))
        if left <= 1:
            break
    parts = cut(parts, "counts", **PLAIN)
    odds = []
    for k, empty in enumerate(Counts(code).tables):  # a fixed number of blocks of fixed size
        table_ = empty.astype(np.int64)
        for r in parts.where(F.col("k") == k).collect():
            block = _unpack(bytes(r["blob"]))
            table_[r["b"] * (2 << _BLOCK_BITS) :][: len(block)] += block
        odds.append(log_odds(table_))
    return Model(code, odds)


def _key(raw: bytes, seed: int = 0) -> bytes:
    return xxhash.xxh3_128_digest(raw, seed=seed)[:KEY]


END_KEY = _key(b"", 99)


def _halves(keys: list[bytes] | bytes) -> tuple[np.ndarray, np.ndarray]:
    """The first 64 and the other 32 bits of keys."""
    parts = np.frombuffer(keys if isinstance(keys, bytes) else b"".join(keys), "<u4").reshape(-1, 3)
    return np.ascontiguousarray(parts[:, :2]).view("<u8").ravel(), parts[:, 2]


class Slice:
    """Words and stretches of a slice of distinct canonical texts.

    `keys` are the slice's distinct words (the end among them, the first n_words), then recalled words and these with
    their stretch; `word` numbers the words of all texts; a stretch s has words upto[s - 1] to upto[s], bytes to
    byte_upto[s], the numbers recall[s] and pair[s] of its keys, and belongs to text doc[s].
    """

    def __init__(self, texts: list[bytes]):
        data = np.frombuffer(b"".join(texts), np.uint8).copy()
        spaced = np.flatnonzero((data == 32) | (data == END_BYTE)).astype(np.int32)
        data[spaced] = 32
        words = pa.Array.from_buffers(pa.binary(), len(spaced), [None, pa.py_buffer(np.concatenate([np.zeros(1, np.int32), spaced + np.int32(1)])), pa.py_buffer(data)]).dictionary_encode()
        found = words.dictionary
        edges, held = np.frombuffer(found.buffers()[1], np.int32, len(found) + 1, 4 * found.offset).tolist(), found.buffers()[2].to_pybytes() if len(found) else b""
        self.keys = [xxhash.xxh3_128_digest(held[a:b])[:KEY] for a, b in zip(edges[:-1], edges[1:], strict=True)]
        lead = _halves(self.keys)[0]
        number = words.indices.to_numpy()
        text_ends = np.cumsum([len(t) for t in texts])
        begins = np.concatenate([np.zeros(1, np.int32), spaced[:-1] + np.int32(1)])[: len(spaced)]
        full = spaced > begins  # a blank text is an end without a word
        begins, number = begins[full], number[full]
        del words, found, held, edges, spaced, full
        self.keys.append(END_KEY)
        self.n_words, self.end = len(self.keys), len(self.keys) - 1
        owner = np.searchsorted(text_ends, begins, "right").astype(np.int32)
        self.word, self.sizes = number.astype(np.int32), np.bincount(owner, minlength=len(texts))
        # a stretch ends at a chosen word, and at the end of its text
        own = lead[number]
        first = np.r_[True, owner[1:] != owner[:-1]] if len(owner) else np.empty(0, bool)
        mixed = own * np.uint64(0x9E3779B97F4A7C15) + np.where(first, np.uint64(0), np.r_[np.uint64(0), own[:-1]] if len(own) else own)
        mixed ^= mixed >> np.uint64(29)
        mixed *= np.uint64(0xBF58476D1CE4E5B9)
        last = np.r_[first[1:], True] if len(first) else first
        stops = np.flatnonzero(((mixed >> np.uint64(40)) % np.uint64(STRETCH) == 0) | last) + 1
        blank = np.flatnonzero(self.sizes == 0)
        upto, doc = np.r_[stops, (np.cumsum(self.sizes) - self.sizes)[blank]], np.r_[owner[stops - 1], blank]
        order = np.lexsort((upto, doc))
        self.upto, self.doc = upto[order], doc[order]
        new = np.r_[True, self.doc[1:] != self.doc[:-1]] if len(self.doc) else np.empty(0, bool)
        closes = np.r_[new[1:], True] if len(new) else new
        words_before = np.cumsum(self.sizes) - self.sizes
        start = np.where(new, words_before[self.doc], np.r_[0, self.upto[:-1]] if len(new) else 0)
        self.closes = closes
        byte_of = np.r_[begins, len(data)]
        self.byte_upto = np.where(closes, text_ends[self.doc], byte_of[self.upto])
        byte_start = np.r_[0, self.byte_upto[:-1]] if len(new) else self.byte_upto
        recalled = np.minimum(RECALL, start - words_before[self.doc])
        byte_recalled = np.where(recalled > 0, byte_of[np.maximum(0, start - recalled)], byte_start)
        raw, place = data.tobytes(), {}
        self.recall, self.pair = np.empty(len(new), np.int32), np.empty(len(new), np.int32)
        for i, (a, b, c, n) in enumerate(zip(byte_recalled.tolist(), byte_start.tolist(), self.byte_upto.tolist(), recalled.tolist(), strict=True)):
            self.recall[i] = place.setdefault(_key(raw[a:b], 100 + n), self.n_words + len(place))
            self.pair[i] = place.setdefault(_key(raw[a:c], 200 + n), self.n_words + len(place))
        self.keys += place

    def byte_starts(self) -> list[np.ndarray]:
        """For each text, the bytes of it where its stretches begin."""
        n = np.bincount(self.doc, minlength=len(self.sizes))
        text_starts = np.r_[0, self.byte_upto[np.cumsum(n)[:-1] - 1]]
        starts = np.r_[0, self.byte_upto[:-1]] - np.repeat(text_starts, n)
        return np.split(starts, np.cumsum(n)[:-1])

    def counts(self, copies: np.ndarray) -> np.ndarray:
        """Occurrences of each key when text i occurs copies[i] times."""
        owner = np.repeat(np.arange(len(self.sizes)), self.sizes)
        out = np.bincount(self.word, copies[owner], len(self.keys)) if len(self.word) else np.zeros(len(self.keys))
        out[self.end] += copies.sum()
        for keys in (self.recall, self.pair):
            out += np.bincount(keys, copies[self.doc], len(self.keys)) if len(keys) else 0
        return out.astype(np.int64)


def _squeeze(a: np.ndarray) -> bytes:
    import zstandard

    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(a).tobytes())


def _loosen(b: bytes, dtype) -> np.ndarray:
    import zstandard

    return np.frombuffer(zstandard.ZstdDecompressor().decompress(b), dtype)


def _buckets(keys: list[bytes], n_words: int, buckets: int) -> np.ndarray:
    """Bucket of each key; those of stretches have buckets of their own."""
    out = (_halves(keys)[1] % np.uint32(buckets)).astype(np.int32)
    out[n_words:] += buckets
    return out


GATHERED = "slice long, bucket int, blob binary"


def _gather(docs: DataFrame, model, buckets: int, keep: list[str]) -> DataFrame:
    """Rows of (slice, bucket, keys and counts), and for each slice rows of buckets -n to -1: parts, in this order, of its texts' words, stretches and mixed bits."""

    def run(batches):
        import pickle

        opened, slices = model.value, 0
        for batch in in_slices(batches, "__text", SLICE):
            name = (TaskContext.get().taskAttemptId() << 24) | slices
            slices += 1
            texts = [canonical(t) for t in batch.column(0).to_pylist()]
            place = {t: i for i, t in enumerate(dict.fromkeys(texts))}
            distinct, which = list(place), np.array([place[t] for t in texts])
            del texts, place
            own = Slice(distinct)
            count = own.counts(np.bincount(which, np.array(batch.column(1).to_pylist(), bool), len(distinct)))
            bucket = _buckets(own.keys, own.n_words, buckets)
            keys = np.frombuffer(b"".join(own.keys), np.uint8).reshape(-1, KEY)
            order = np.argsort(bucket, kind="stable")
            rank = np.empty(len(order), np.int32)
            rank[order] = np.arange(len(order))
            edge = np.flatnonzero(np.r_[True, np.diff(bucket[order]) != 0, True]).tolist()
            for a, b in zip(edge[:-1], edge[1:], strict=True):
                part = order[a:b]
                blob = keys[part].tobytes() + _squeeze(count[part])
                yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([bucket[part[0]]], pa.int32()), pa.array([np.int64(b - a).tobytes() + blob])], ["slice", "bucket", "blob"])
            own.keys = keys = order = bucket = count = part = blob = None  # what was sent goes before the texts are coded
            trim()
            bits = opened.bits(distinct, own.byte_starts())
            sink = pa.BufferOutputStream()
            rows = batch.select(list(range(2, batch.num_columns)))
            with pa.ipc.new_stream(sink, rows.schema) as out:
                out.write_batch(rows)
            told = {
                "rows": sink.getvalue().to_pybytes(), "which": which, "bytes": np.array([len(t) for t in distinct]), "sizes": own.sizes, "word": rank[own.word], "end": int(rank[own.end]),
                "upto": own.upto, "doc": own.doc, "closes": own.closes, "recall": rank[own.recall], "pair": rank[own.pair], "bits": bits,
            }
            blob = _squeeze(np.frombuffer(pickle.dumps(told), np.uint8))
            del told, rows, sink, bits
            for i, a in enumerate(range(0, len(blob), PART), -len(blob) // PART):
                yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([i], pa.int32()), pa.array([blob[a : a + PART]])], ["slice", "bucket", "blob"])

    return docs.mapInArrow(run, GATHERED)


def _added_up(gathered: DataFrame, buckets: int, tasks: int) -> DataFrame:
    """(slice, bucket, blob of the whole corpus's counts of the slice's keys; n, v: tokens and distinct words of a bucket, once)."""

    def told(bucket, slices, blobs):
        sizes = [int(np.frombuffer(b, "<i8", 1)[0]) for b in blobs]
        counts = np.concatenate([_loosen(b[8 + KEY * n :], "<i8") for b, n in zip(blobs, sizes, strict=True)])
        high, low = _halves(b"".join(b[8 : 8 + KEY * n] for b, n in zip(blobs, sizes, strict=True)))
        order = np.argsort(high, kind="stable")
        if ((high[order][1:] == high[order][:-1]) & (low[order][1:] != low[order][:-1])).any():  # the first bits alone are not enough
            order = np.lexsort((low, high))
        high, low = high[order], low[order]
        first = np.flatnonzero(np.r_[True, (high[1:] != high[:-1]) | (low[1:] != low[:-1])])
        sums = np.add.reduceat(counts[order], first)
        whole = np.empty(len(order), np.int64)
        whole[order] = np.repeat(sums, np.diff(np.r_[first, len(order)]))
        ends = np.cumsum(sizes)
        back = [_squeeze(x) for x in np.split(whole, ends[:-1])]
        own = bucket < buckets
        n = [int(sums.sum()) if own else 0] + [0] * (len(slices) - 1)
        v = [int((sums > 0).sum()) if own else 0] + [0] * (len(slices) - 1)
        columns = [pa.array(slices, pa.int64()), pa.array([bucket] * len(slices), pa.int32()), pa.array(back, pa.binary()), pa.array(n, pa.int64()), pa.array(v, pa.int64())]
        return pa.RecordBatch.from_arrays(columns, ["slice", "bucket", "blob", "n", "v"])

    def run(batches):
        now, slices, blobs = None, [], []
        for batch in batches:
            for name, bucket, blob in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if bucket != now and blobs:
                    yield told(now, slices, blobs)
                    slices, blobs = [], []
                now = bucket
                slices.append(name)
                blobs.append(blob)
        if blobs:
            yield told(now, slices, blobs)
        give_back_memory()

    dealt = gathered.where("bucket >= 0").repartition(tasks, "bucket").sortWithinPartitions("bucket")
    return dealt.mapInArrow(run, GATHERED + ", n long, v long")


def mix_stretches(doc: np.ndarray, mixed: np.ndarray, words: np.ndarray, recalled: np.ndarray, paired: np.ndarray, documents: int) -> np.ndarray:
    """Bits of each document: its stretches, in order, by the mixture of three experts that follows their gains.

    mixed and words are bits of each stretch by two experts; recalled and paired the counts of the memory.
    """
    first = np.searchsorted(doc, np.arange(documents))
    n = np.diff(np.r_[first, len(doc)])
    order = np.argsort(-n, kind="stable")
    first, n = first[order], n[order]
    prior = np.array(EXPERTS)[:, None]
    weight, total = np.repeat(prior, documents, 1), np.zeros(documents)
    with np.errstate(divide="ignore"):
        memory = np.where(paired > 1, np.log2(np.maximum(recalled, 1)) - np.log2(np.maximum(paired - 1, 1)), np.inf)
    for t in range(int(n[0]) if documents else 0):
        live = int(np.searchsorted(-n, -t, "left"))
        at = first[:live] + t
        awake = np.array([np.ones(live), np.ones(live), recalled[at] > 1])
        w = weight[:, :live] * awake
        mass = w.sum(0)
        gain = -np.stack([mixed[at], words[at], memory[at]])
        with np.errstate(divide="ignore", invalid="ignore"):
            share = np.log2(w / mass) + np.where(awake > 0, gain, -np.inf)
        top = share.max(0)
        power = np.exp2(share - top)
        total[:live] -= top + np.log2(power.sum(0))
        after = power / power.sum(0)
        base = prior * awake
        after = (1 - SHARE) * after + SHARE * base / base.sum(0)
        weight[:, :live] = np.where(awake > 0, after * mass, weight[:, :live])
    out = np.empty(documents)
    out[order] = total
    return out


def _finish(gathered: DataFrame, counted: DataFrame, n: int, v: int, kept: str, names: list[str], tasks: int) -> DataFrame:
    """`keep` columns and the measures of each row, from its slice and the counts that came back to it."""

    def told(parts, blobs):
        import pickle

        own = pickle.loads(_loosen(b"".join(parts), np.uint8))
        count = np.concatenate([_loosen(b, "<i8") for b in blobs])
        sizes, doc, which = own["sizes"], own["doc"], own["which"]
        of_word = count[own["word"]]
        logs = np.r_[0.0, np.cumsum(np.log10(of_word + 1.0))]
        # sums of a text begin at its first word, so that they do not depend on the slice
        owner = np.repeat(np.arange(len(sizes)), sizes)
        by_text = np.bincount(owner, np.log10(of_word + 1.0), len(sizes)) + np.log10(count[own["end"]] + 1.0)
        known = np.bincount(owner, of_word > 0, len(sizes)).astype(np.int64) + int(count[own["end"]] > 0)
        tokens = sizes + 1
        each = float(np.log10(n + v + 1))
        start = np.r_[0, own["upto"][:-1]] if len(doc) else doc
        by_stretch = logs[own["upto"]] - logs[start] - (own["upto"] - start) * each + own["closes"] * (np.log10(count[own["end"]] + 1.0) - each)
        bits = mix_stretches(doc, own["bits"], np.round(-by_stretch * _LOG2_10, 6), count[own["recall"]], count[own["pair"]], len(sizes))
        rows = pa.ipc.open_stream(own["rows"]).read_all().combine_chunks().to_batches()[0]
        measures = [tokens[which], known[which], (by_text - tokens * each)[which], bits[which], bits[which] / own["bytes"][which]]
        types = [pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64()]
        return pa.RecordBatch.from_arrays([*rows.columns, *(pa.array(m, t) for m, t in zip(measures, types, strict=True))], names)

    def run(batches):
        now, parts, blobs = None, [], []
        for batch in batches:
            for name, bucket, blob in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if name != now and parts:
                    yield told(parts, blobs)
                    parts, blobs = [], []
                now = name
                (parts if bucket < 0 else blobs).append(blob)
        if parts:
            yield told(parts, blobs)
        give_back_memory()

    both = gathered.where("bucket < 0").unionByName(counted.select("slice", "bucket", "blob"))
    return both.repartition(tasks, "slice").sortWithinPartitions("slice", "bucket").mapInArrow(run, f"{kept}, n_tokens long, n_known long, base_score double, bits double, bits_per_byte double")


MEASURES = ["n_tokens", "n_known", "base_score", "bits", "bits_per_byte"]


def scores(docs: DataFrame, in_train: F.Column, keep: list[str] | None = None, text_col: str = "text") -> tuple[DataFrame, int]:
    """(`keep` columns of every row with n_tokens, n_known, base_score, bits and bits_per_byte; training tokens).

    Texts of rows that in_train marks are learned; all rows are scored. Kept columns may not have the names of the measures.
    """
    spark = docs.sparkSession
    keep = keep or ["doc_id"]
    with small_batches(spark):
        model = Shared(spark, train(docs.where(in_train).select(F.col(text_col).alias("text"))))
    size = docs.agg(F.sum(F.octet_length(text_col))).head()[0] or 0
    buckets = max(8, size // BUCKET)
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    tasks = max(least, size // (4 * BUCKET))
    narrow = docs.select(F.col(text_col).alias("__text"), in_train.alias("__train"), *keep)
    with small_batches(spark):
        gathered = cut(_gather(narrow, model, buckets, keep), "gathered", **PLAIN)
        counted = cut(_added_up(gathered, buckets, tasks), "counted", **PLAIN)
    n, v = counted.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum("v"), F.lit(0))).head()
    kept = ", ".join(f"`{c}` {narrow.schema[c].dataType.simpleString()}" for c in keep)
    with small_batches(spark):
        return cut(_finish(gathered, counted, int(n), int(v), kept, [*keep, *MEASURES], tasks), "scored"), int(n)


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held_out = F.coalesce(crc_mod("doc_id", 7) == 2, F.lit(False))
    found, n = scores(docs, ~held_out)
    return found.select("doc_id", held_out.alias("held_out"), "n_tokens", "n_known", F.lit(n).cast("long").alias("train_tokens"), "base_score", (-F.col("bits") / _LOG2_10).alias("score"), "bits_per_byte")
