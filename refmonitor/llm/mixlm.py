"""A byte-level language model by logistic context mixing, at the scale of a corpus.

A token is a word's lower-cased bytes and a closing blank (the end of a document is the empty word). Every bit of every
word, known or not, is predicted in several hashed contexts:

* the last 2, 3 and 4 bytes of the word, counted over distinct words: how words are spelled;
* the whole word so far, counted over tokens: which words there are, and how often;
* the whole word so far and the class of the text (its language), counted over tokens. A text's class is not given: all
  classes are followed, and the words read so far move the weight from class to class.

The predictions are mixed in the logistic domain under weights chosen by a gate (place in the word, confidence of the
second context), learnt online over the words block by block, and the mix is refined by an adaptive probability map that
is learnt in the same pass. Across words, the two words before a token are a further hashed context: the words that
followed them elsewhere share the probability that an adaptive escape bit leaves to them, gated by how often the context
was seen and with how many continuations.

A token of a training text is predicted by this last context without its own occurrence, as an online model would when
it meets the token; so a text that occurs twice is predicted by its copy, and one that occurs once is not predicted by
itself. The mixer learns in the same way: without the token at hand.

Words are counted per split, which is a run of neighbouring rows, and meet by their bytes; a distinct word is predicted once for each class, and every
split that has it gets the answer as packed arrays. Words are dealt into blocks by their first bytes, so the contexts of
longer beginnings are whole within a block; for the others a block asks for the corpus-wide counts. A beginning with too
many words is cut at longer ones, which are asked for as well, so blocks are of bounded size. Word pairs meet by
the hash of the two words before. All counts cover the whole training part and grow with it; the driver gets a row of
sums and, from each task, the mixer's weights and the map, of fixed size. The rows of one pair of words before are at
most one for each split and distinct next word, and are handled by one task.

Defined cases: null text is empty (one end token); null ids count as training; repeated rows are rows of their own;
without training tokens every counter is empty and all words are scored by the untrained mix; beyond PREFIX_BYTES bytes
of a word only the spelling contexts speak, so very long words and texts cost no more a byte; an empty table gives an
empty result; extra columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from itertools import groupby

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import discard, forget, materialize
from .wordarrays import Words, chunks, mix64

ORDERS = (2, 3, 4)
CLASSES = 8
PLACES, LEVELS = 4, 6
GATES = PLACES * LEVELS
INPUTS = len(ORDERS) + 2
BUCKETS, REACH = 33, 8.0
#: First bytes by which words are dealt into blocks, and bytes up to which the word so far is a context.
HEAD_BYTES, PREFIX_BYTES = 3, 64
BLOCK_BYTES, PART_TOKENS, FLUSH_WORDS, FLUSH_TOKENS = 1 << 23, 1_000_000, 500_000, 4_000_000
BATCH_WORDS, RATE = 4_096, 0.1
#: What a block's words may weigh by their bytes and by the splits that have them, before it is cut; a piece weighs at most twice as much.
BLOCK_WEIGHT = 1 << 20
#: Text of a split on the average; what a reader keeps of the answers goes by it.
SPLIT_BYTES = 1 << 25
SCALE = 12.0  # stretched predictions are kept as eighths and less of a nat in one byte
DELTA = 0.25
_U = np.uint64
_MIX, _STEP, _NEXT = _U(0x9E3779B97F4A7C15), _U(0xD6E8FEB86659FD93), _U(0xD1342543DE82EF95)
_SALT = mix64(np.arange(1, 2 + ORDERS[-1], dtype=_U))
#: Leading zero bits of a byte.
_LEAD = np.array([8] + [8 - int(x).bit_length() for x in range(1, 256)], np.int8)
_END = mix64(np.array([0x7F4A7C15F39CC060], _U))[0]  # the empty word


def _stretch(own: np.ndarray, rest: np.ndarray) -> np.ndarray:
    """Log odds of the bit that comes, by counts of it and of the other, as bytes; most counts are small and looked up."""
    n = len(_SMALL)
    if not len(own) or max(own.max(), rest.max()) < n:
        return _SMALL.ravel().take(own * n + rest)
    small = (own < n) & (rest < n)
    out = _SMALL[np.where(small, own, 0), np.where(small, rest, 0)]
    large = np.flatnonzero(~small)
    out[large] = _log_odds(own[large], rest[large])
    return out


def _log_odds(own: np.ndarray, rest: np.ndarray) -> np.ndarray:
    return np.rint(np.clip(np.log((own + DELTA) / (rest + DELTA)), -REACH, REACH) * SCALE).astype(np.int8)


_SMALL = _log_odds(np.arange(256)[:, None], np.arange(256)[None, :])


def _squash(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-z))


def _bucket(z: np.ndarray) -> np.ndarray:
    return np.rint((np.clip(z, -REACH, REACH) + REACH) * ((BUCKETS - 1) / (2 * REACH))).astype(np.int32)


# counts along the bits of a byte


def path_stretches(lead: np.ndarray, mass: np.ndarray, sides: tuple[int, ...] = (0, 1)) -> list[np.ndarray]:
    """Stretched predictions of the eight bits of sorted rows, with all counts (side 0) and without an own one (side 1).

    lead: how many leading bits a row's byte shares with that of the row before in the same context, -1 in another one.
    mass: counts of the rows. Rows that share a context and the first t bits are neighbours, so their sums are sums of
    segments.
    """
    n = len(mass)
    out = [np.zeros((n, 8), np.int8) for _ in sides]
    if not n:
        return out
    sums = None
    for t in range(9):
        starts = np.flatnonzero(lead < t)
        here = np.repeat(np.add.reduceat(mass, starts), np.diff(np.append(starts, n)))
        if sums is not None:
            rest = sums - here
            for x, side in zip(out, sides, strict=True):
                x[:, t - 1] = _stretch(np.maximum(here - 1, 0) if side else here, rest)
        sums = here
    return out


def _leads(context: np.ndarray, byte: np.ndarray) -> np.ndarray:
    """The first argument of path_stretches for distinct (context, byte) in order."""
    lead = np.full(len(byte), -1, np.int8)
    same = context[1:] == context[:-1]
    lead[1:][same] = _LEAD[(byte[1:] ^ byte[:-1])[same]]
    return lead


# words as bytes


class Block:
    """Distinct words in the order of their bytes, each closed by a blank, with their counts by class.

    depth: bytes of each word whose contexts may reach into other blocks, HEAD_BYTES unless given.
    """

    def __init__(self, words: pa.Array, counts: np.ndarray, depth: np.ndarray | None = None) -> None:
        closed = _closed(words)
        order = pa.compute.sort_indices(closed).to_numpy()
        closed = closed.take(pa.array(order))
        self.order, self.counts = order, counts[order].astype(np.int64)
        self.depth = np.full(len(order), HEAD_BYTES) if depth is None else depth[order].astype(np.int64)
        offsets = np.frombuffer(closed.buffers()[1], np.int32)[: len(closed) + 1].astype(np.int64)
        self.byte = np.frombuffer(closed.buffers()[2], np.uint8)[: offsets[-1]]
        self.first, self.size = offsets[:-1], np.diff(offsets)
        self.place = np.arange(len(self.byte)) - np.repeat(self.first, self.size)
        self._shared: list | None = None
        self._lead: np.ndarray | None = None

    def spelling(self) -> list[np.ndarray]:
        """For every byte a hash of the last bytes of the word, one array for each order."""
        out, h = [], np.zeros(len(self.byte), _U)
        where = np.arange(len(self.byte))
        for k in range(1, ORDERS[-1] + 1):
            before = np.where(self.place >= k, self.byte[np.maximum(where - k, 0)].astype(_U) + _U(1), _U(0))
            h = (h ^ before) * _MIX + _STEP
            h ^= h >> _U(29)
            if k in ORDERS:
                out.append(mix64(h ^ _SALT[k]).view(np.int64))
        return out

    def heads(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(bytes within the depth of a word, a hash of the word before each and of a class)."""
        at = np.flatnonzero(self.place < np.repeat(self.depth, self.size))
        h = np.full(len(at), mix64(np.array([k + 77], _U))[0])
        for j in range(1, int(self.depth.max(initial=1))):
            inside = np.flatnonzero(self.place[at] >= j)
            h[inside] = mix64(h[inside] * _MIX + self.byte[at[inside] - j].astype(_U) + _U(1))
        return at, mix64(h + self.place[at].astype(_U)).view(np.int64)

    def deep(self, mass: np.ndarray, side: int, some: np.ndarray | None = None) -> np.ndarray:
        """One side of path_stretches of the word so far for all bytes from HEAD_BYTES on, up to PREFIX_BYTES; zero elsewhere.

        some: the words that it is wanted for, if no other has mass.
        """
        out = np.zeros((len(self.byte), 8), np.int8)
        tail = np.full(len(self.size), PREFIX_BYTES)
        for j, alive, lead in self.shared(some):
            if lead is None:
                tail[alive] = j
            else:
                (out[self.first[alive] + j],) = path_stretches(np.clip(lead - 8 * j, -1, 8).astype(np.int8), mass[alive], (side,))
        # alone in their contexts: all bits are foretold by the word's own count
        size = np.maximum(np.minimum(self.size, PREFIX_BYTES) - tail, 0)
        alone = _stretch(np.maximum(mass - 1, 0) if side else mass, np.zeros_like(mass))
        out[np.repeat(self.first + tail, size) + _ramp(size)] = np.repeat(alone, size)[:, None]
        return out

    def shared(self, some: np.ndarray | None = None) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(place, words that reach it, leading bits each shares with the one before it of these), of some words; None for bits: the words are alone from that place on."""
        if some is not None:
            yield from self._levels(some)
            return
        if self._shared is None:
            self._shared = list(self._levels(np.arange(len(self.size))))
        yield from self._shared

    def _levels(self, alive: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        wide = int(min(self.size.max(), PREFIX_BYTES)) if len(alive) else 0
        if wide <= HEAD_BYTES:
            return
        if self._lead is None:
            n = len(self.size)
            square = np.zeros((n, wide), np.uint8)
            kept = np.flatnonzero(self.place < wide)
            square[np.repeat(np.arange(n), np.minimum(self.size, wide)), self.place[kept]] = self.byte[kept]
            other = square[1:] != square[:-1]
            where = np.where(other.any(axis=1), other.argmax(axis=1), wide)
            last, rows = np.minimum(where, wide - 1), np.arange(n - 1)
            bits = np.where(where < wide, 8 * where + _LEAD[square[1:][rows, last] ^ square[:-1][rows, last]], 8 * wide)
            self._lead = np.concatenate(([-1], bits)).astype(np.int64)
        # what lies between two words of the selection: the least they all share
        lead = np.minimum.reduceat(self._lead[: alive[-1] + 1], np.concatenate(([0], alive[:-1] + 1)))
        for j in range(HEAD_BYTES, wide):
            left = np.flatnonzero(self.size[alive] > j)
            if not len(left):
                return
            if len(left) < len(alive):
                lead = np.minimum.reduceat(lead[: left[-1] + 1], np.concatenate(([0], left[:-1] + 1)))
                alive = alive[left]
            new = np.append(lead < 8 * j, True)
            alone = new[:-1] & new[1:]
            if alone.any():
                yield j, alive[alone], None
                # a word without a neighbour shares too few bits with any, and so does the next one
                alive, lead = alive[~alone], lead[~alone]
                if not len(alive):
                    return
            yield j, alive, lead


def _closed(words: pa.Array) -> pa.Array:
    """Words, each with a blank behind it."""
    offsets = np.frombuffer(words.buffers()[1], np.int32)[words.offset : words.offset + len(words) + 1].astype(np.int64)
    data = np.frombuffer(words.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]
    size = np.diff(offsets)
    out = np.full(len(data) + len(words), 32, np.uint8)
    out[np.arange(len(data)) + np.repeat(np.arange(len(words)), size)] = data
    ends = (offsets - offsets[0] + np.arange(len(words) + 1)).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(words), [None, pa.py_buffer(ends.tobytes()), pa.py_buffer(out.tobytes())])


def _cut(closed: pa.Array, weight: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """(piece, depth) of closed words in order, so that a piece weighs at most twice most unless it is one word.

    Words of different pieces share less than their depth, so a context of that many bytes or more lies in one piece.
    The depth is HEAD_BYTES, and more where the words with a common beginning outweigh most; at PREFIX_BYTES there are no
    longer contexts, and any cut will do.
    """
    n = len(closed)
    offsets = np.frombuffer(closed.buffers()[1], np.int32)[closed.offset : closed.offset + n + 1].astype(np.int64)
    data, first, size = np.frombuffer(closed.buffers()[2], np.uint8), offsets[:-1], np.diff(offsets)
    total = np.concatenate(([0], np.cumsum(weight)))
    depth = np.full(n, HEAD_BYTES, np.uint8)
    if total[-1] <= most:
        return np.zeros(n, np.int64), depth

    def edges(a: int, b: int, j: int) -> np.ndarray:
        """Where neighbours of a range differ in their byte at a place."""
        y = np.where(size[a:b] > j, data[np.minimum(first[a:b] + j, len(data) - 1)].astype(np.int16), -1)
        return a + 1 + np.flatnonzero(y[1:] != y[:-1])

    new = np.zeros(n, bool)
    new[0] = True
    for j in range(HEAD_BYTES):
        new[edges(0, n, j)] = True
    starts = np.flatnonzero(new)

    def heavy(starts: np.ndarray, end: int) -> list[tuple[int, int]]:
        ends = np.append(starts[1:], end)
        some = np.flatnonzero((total[ends] - total[starts] > most) & (ends - starts > 1))
        return list(zip(starts[some].tolist(), ends[some].tolist(), strict=True))

    left = heavy(starts, n)
    for j in range(HEAD_BYTES, PREFIX_BYTES):
        more = []
        for a, b in left:
            depth[a:b] = j + 1
            inner = edges(a, b, j)
            new[inner] = True
            more += heavy(np.append(a, inner), b)
        left = more
    for a, b in left:
        new[a:b] = True
    leaf = np.flatnonzero(new)
    piece = total[leaf] // most
    return np.repeat(np.cumsum(np.concatenate(([0], np.diff(piece) != 0))), np.diff(np.append(leaf, n))), depth


@dataclass
class Model:
    weights: np.ndarray = field(default_factory=lambda: np.full((INPUTS, GATES), 0.3, np.float32))
    refine: np.ndarray | None = None  # probability of a one by node and bucket of the mix

    @staticmethod
    def gates(s: np.ndarray, place: np.ndarray) -> np.ndarray:
        """By place and by how sure the word so far is of its next bit, whichever bit that is."""
        sure = np.minimum(np.abs(s[len(ORDERS)].astype(np.int16)) // int(SCALE * 1.4), LEVELS - 1)
        return np.minimum(place, PLACES - 1)[:, None] * LEVELS + sure

    def mix(self, s: np.ndarray, gate: np.ndarray) -> np.ndarray:
        """Log odds of the bits that come. s: stretched predictions, input by byte by bit."""
        z = np.zeros(gate.shape, np.float32)
        for k in range(INPUTS):
            z += self.weights[k].take(gate) * s[k]
        return z * np.float32(1 / SCALE)

    def common(self, s: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(part of the mix that is the same in every class, weights of the class's own input)."""
        gate = self.gates(s, place)
        z = np.zeros(gate.shape, np.float32)
        for k in range(INPUTS - 1):
            z += self.weights[k].take(gate) * s[k]
        return z, self.weights[INPUTS - 1].take(gate)

    def table(self) -> np.ndarray | None:
        """The refining map by the partial byte with the bit that comes, and by the bucket of that bit's mix."""
        if self.refine is None:
            return None
        out = np.empty((256, 2, BUCKETS), np.float32)
        out[:, 0], out[:, 1] = 1 - self.refine[:, ::-1], self.refine
        return out.ravel()

    @staticmethod
    def logs(z: np.ndarray, table: np.ndarray | None, row: np.ndarray) -> np.ndarray:
        """Natural log of the probability of every byte, by the mix of its bits; row: where each bit's part of the table begins."""
        p = _squash(z)
        if table is not None:
            p += table.take(row + _bucket(z))
            p *= np.float32(0.5)
        np.clip(p, np.float32(1e-6), np.float32(1 - 1e-6), out=p)
        # four factors stay well above the smallest number
        pairs = p[:, ::2] * p[:, 1::2]
        return np.log(pairs[:, 0] * pairs[:, 1]).astype(np.float64) + np.log(pairs[:, 2] * pairs[:, 3])


def _nodes(byte: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(partial byte with a leading one, 1 or -1 for a one or a zero) of the eight bits, the highest first."""
    j = np.arange(8, dtype=np.uint32)
    b = byte.astype(np.uint32)[:, None]
    return ((b | np.uint32(256)) >> (np.uint32(8) - j)).astype(np.int32), np.where((b >> (np.uint32(7) - j)) & np.uint32(1), 1, -1).astype(np.float32)


# the corpus: words and pairs by split


def _merged(parts: list[tuple[np.ndarray, ...]]) -> tuple[np.ndarray, ...]:
    """Rows (key, counts, ...) of several chunks with equal keys added up; the other columns are those of the first."""
    key, counts, *rest = (np.concatenate(x) if isinstance(x[0], np.ndarray) else pa.concat_arrays(x) for x in zip(*parts, strict=True))
    order = np.argsort(key, kind="stable")
    new = np.flatnonzero(np.concatenate(([True], np.diff(key[order]) != 0)))
    first = order[new]
    return (key[first], np.add.reduceat(counts[order], new, axis=0), *[x[first] if isinstance(x, np.ndarray) else x.take(pa.array(first)) for x in rest])


def _distinct(key: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(distinct keys, where each is first, number of its distinct key for every key), by a hash table."""
    number, code = pd.factorize(key)
    at = np.empty(len(code), np.int64)
    at[number[::-1]] = np.arange(len(key) - 1, -1, -1)
    return code, at, number


def _by_split(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.RecordBatch]]:
    """Neighbouring rows of one split; the split is the first column."""
    for b in batches:
        split = b.column(0).to_numpy()
        edges = [0, *(np.flatnonzero(np.diff(split)) + 1).tolist(), len(split)] if len(split) else [0]
        for s, e in zip(edges[:-1], edges[1:], strict=True):
            yield int(split[s]), b.slice(s, e - s)


def _head_code(words: list[bytes] | pa.Array) -> np.ndarray:
    """A hash of the first HEAD_BYTES bytes of words."""
    offsets = np.frombuffer(words.buffers()[1], np.int32)[words.offset : words.offset + len(words) + 1].astype(np.int64)
    data = np.append(np.frombuffer(words.buffers()[2] or b"", np.uint8), np.zeros(HEAD_BYTES, np.uint8))
    size = np.diff(offsets)
    h = np.zeros(len(words), _U)
    for j in range(HEAD_BYTES):
        h = h * _U(257) + np.where(size > j, data[offsets[:-1] + j].astype(_U) + _U(1), _U(0))
    return mix64(h)


def _joined(words: pa.Array) -> bytes:
    """Words end to end, each closed by a line end, which no word holds."""
    return b"\n".join(words.to_pylist()) + b"\n"


def _split_words(blob: bytes) -> pa.Array:
    data = np.frombuffer(blob, np.uint8)
    ends = np.flatnonzero(data == 10)
    offsets = np.concatenate(([0], ends - np.arange(len(ends)))).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(ends), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(data[data != 10].tobytes())])


def count_words(docs: DataFrame, classes: int, blocks: int) -> DataFrame:
    """(block, split, words, counts): the distinct words of every split by block, packed; counts by class of its training texts, zeros for words of held-out texts alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, parts, held = None, [], 0

        def flush() -> Iterator[pa.RecordBatch]:
            if parts:
                _, counts, words = _merged(parts)
                block = (_head_code(words) % _U(blocks)).astype(np.int64)
                order = np.argsort(block, kind="stable")
                edges = np.searchsorted(block[order], np.arange(blocks + 1))
                some = np.flatnonzero(np.diff(edges))
                words, counts = words.take(pa.array(order)), counts[order].astype("<i8")
                cuts = [(edges[b], edges[b + 1]) for b in some.tolist()]
                blobs = [[_joined(words.slice(s, e - s)) for s, e in cuts], [counts[s:e].tobytes() for s, e in cuts]]
                yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(np.full(len(some), current)), *[pa.array(x, pa.binary()) for x in blobs]], names=["block", "split", "words", "counts"])

        for split, b in _by_split(batches):
            if split != current or held > FLUSH_WORDS:
                yield from flush()
                current, parts, held = split, [], 0
            cls = np.where(b.column(2).to_numpy(zero_copy_only=False), classes, b.column(1).to_numpy())
            for lo, hi, data, offsets in chunks(b.column(3)):
                w = Words(data, offsets)
                code, at, number = _distinct(w.hash)
                table = np.bincount(number * (classes + 1) + cls[lo:hi][w.text], minlength=len(code) * (classes + 1))
                table = table.reshape(-1, classes + 1)[:, :classes].astype(np.int64)
                ends = np.bincount(cls[lo:hi], minlength=classes + 1)[None, :classes].astype(np.int64)
                parts.append((np.append(code, _END), np.concatenate((table, ends)), pa.concat_arrays([w.spelled(at), pa.array([b""], pa.binary())])))
                held += len(code)
            if len(parts) > 24:
                parts = [_merged(parts)]
        yield from flush()

    return docs.select("split", "cls", "held_out", "text").mapInArrow(run, "block long, split long, words binary, counts binary")


def _tokens(w: Words, texts: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(token hash, hash of the two tokens before, text) of all tokens, each text closed by its end."""
    n = np.bincount(w.text, minlength=texts)
    last = np.cumsum(n + 1) - 1
    token = np.full(len(w.hash) + texts, _END)
    inner = np.ones(len(token), bool)
    inner[last] = False
    token[inner] = w.hash
    text = np.repeat(np.arange(texts), n + 1)
    place = np.arange(len(token)) - np.repeat(last - n, n + 1)
    one = np.where(place >= 1, np.roll(token, 1), _U(1))
    two = np.where(place >= 2, np.roll(token, 2), _U(2))
    return token, mix64(one * _MIX + mix64(two + _STEP)), text


def context_bits(tokens: int) -> int:
    """Bits of a pair's 64 that are its context's: enough for a corpus of so many tokens, the rest are the next word's."""
    return min(48, max(40, math.ceil(math.log2(max(tokens, 1))) + 8))


def _pairs(context: np.ndarray, token: np.ndarray, bits: int) -> np.ndarray:
    """A context and the word that follows it as one number; pairs of a context are neighbours in order."""
    rest = _U(64 - bits)
    return ((context >> rest) << rest) | (mix64(token * _NEXT + _STEP) >> _U(bits))


KEY_BYTES = 5


def _code(pairs: np.ndarray) -> np.ndarray:
    """What a split looks its pairs up by: KEY_BYTES bytes of a hash."""
    return mix64(pairs) >> _U(64 - 8 * KEY_BYTES)


def _short(pairs: np.ndarray) -> bytes:
    return np.ascontiguousarray(_code(pairs).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :KEY_BYTES]).tobytes()


def _long(blob: bytes) -> np.ndarray:
    """The inverse of _short, up to the hash."""
    out = np.zeros((len(blob) // KEY_BYTES, 8), np.uint8)
    out[:, :KEY_BYTES] = np.frombuffer(blob, np.uint8).reshape(-1, KEY_BYTES)
    return out.view("<u8").ravel().astype(_U)


def _runs(pairs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values of sorted pairs, and how often each occurs."""
    at = np.flatnonzero(np.concatenate(([True], pairs[1:] != pairs[:-1]))) if len(pairs) else np.zeros(0, np.int64)
    return pairs[at], np.diff(np.append(at, len(pairs)))


def _pair_rows(docs: DataFrame, parts: int, bits: int) -> DataFrame:
    """(part, split, pairs, often, away): the distinct pairs of a split by part of the range of contexts, packed.

    pairs: those of training texts in order, 8 bytes each. often: place and count of those that occur more than once.
    away: the pairs of held-out texts.
    """
    # a part is a range of the context's leading bits
    edges = np.array([(k << 32) // parts for k in range(1, parts)], _U) << _U(32)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, held, size = None, [], 0

        def flush() -> Iterator[pa.RecordBatch]:
            if not held:
                return
            own, away = (np.sort(np.concatenate(x)) for x in zip(*held, strict=True))
            own, n = _runs(own)
            away, _ = _runs(away)
            a = np.concatenate(([0], np.searchsorted(own, edges), [len(own)]))
            b = np.concatenate(([0], np.searchsorted(away, edges), [len(away)]))
            out: list[list] = [[], [], [], [], []]
            for k in np.flatnonzero((np.diff(a) > 0) | (np.diff(b) > 0)).tolist():
                part, count = own[a[k] : a[k + 1]], n[a[k] : a[k + 1]]
                many = np.flatnonzero(count > 1)
                often = np.stack((many, count[many]), axis=1).astype("<u4")
                for column, x in zip(out, (k, current, part.tobytes(), often.tobytes(), away[b[k] : b[k + 1]].tobytes()), strict=True):
                    column.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(out, (pa.int64(), pa.int64(), *[pa.binary()] * 3), strict=True)], names=["part", "split", "pairs", "often", "away"])

        for split, b in _by_split(batches):
            if split != current or size > FLUSH_TOKENS:
                yield from flush()
                current, held, size = split, [], 0
            out = b.column(1).to_numpy(zero_copy_only=False)
            for lo, hi, data, offsets in chunks(b.column(2)):
                token, context, text = _tokens(Words(data, offsets), hi - lo)
                pair, away = _pairs(context, token, bits), out[lo:hi][text]
                held.append((pair[~away], pair[away]))
                size += len(pair)
        yield from flush()

    return docs.select("split", "held_out", "text").mapInArrow(run, "part long, split long, pairs binary, often binary, away binary")


CONTEXT_GATES = 24


def _escape_gate(total: np.ndarray, kinds: np.ndarray) -> np.ndarray:
    """Of a context seen total times with so many next words."""
    level = np.minimum(np.log2(np.maximum(total, 1)).astype(np.int64), 7)
    return level * 3 + np.minimum(np.maximum(kinds, 1), 3) - 1


def _share_code(own: np.ndarray, total: np.ndarray) -> np.ndarray:
    """own / total as a byte, in sixteenths of a bit; 255 for nothing."""
    with np.errstate(divide="ignore"):
        code = np.rint(-16 * np.log2(own / np.maximum(total, 1)))
    return np.where(own > 0, np.minimum(code, 254), 255).astype(np.uint8)


_SHARES = np.append(2.0 ** (-np.arange(255) / 16), 0.0)


def follow(docs: DataFrame, tokens: int) -> DataFrame:
    """What followed the two words before, elsewhere: per split packed answers, and per part the counts that teach the escape bit.

    (split, pairs, gates, hits, trials): for every pair of a split whose context was seen elsewhere its short code and four
    bytes of gates:
    the escape gate and the share of the next word among all that followed, then the same without one occurrence (gate
    255: nothing is left). hits and trials are of the split -1.
    """
    bits = context_bits(tokens)
    rows = _pair_rows(docs, max(1, min(1 << 31, math.ceil(tokens / PART_TOKENS))), bits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, held = None, []

        def solve() -> Iterator[pa.RecordBatch]:
            pair = np.concatenate([x for _, own, _, away in held for x in (own, away)])
            n = np.concatenate([x for _, own, count, away in held for x in (count, np.zeros(len(away), np.int64))])
            out = np.concatenate([np.full(len(x), k, np.int32) for k, (_, own, _, away) in enumerate(held) for x in (own, away)])
            away = np.concatenate([np.full(len(x), f) for _, own, _, away in held for x, f in ((own, False), (away, True))])
            order = np.argsort(pair)
            pair, n, out, away = pair[order], n[order], out[order], away[order]
            context = pair >> _U(64 - bits)
            new_pair = np.concatenate(([True], pair[1:] != pair[:-1]))
            new_context = np.concatenate(([True], context[1:] != context[:-1]))
            at = np.flatnonzero(new_pair)
            own = np.add.reduceat(n, at)
            group = (np.cumsum(new_context) - 1)[at]
            total = np.add.reduceat(n, np.flatnonzero(new_context))
            kinds = np.bincount(group, weights=own > 0, minlength=len(total)).astype(np.int64)
            t, d = total[group], kinds[group]
            # without one occurrence of the pair
            t_less, own_less, d_less = t - 1, np.maximum(own - 1, 0), d - (own == 1)
            gate_less = np.where(t_less > 0, _escape_gate(t_less, d_less), 255)
            cells = np.stack((_escape_gate(t, d), _share_code(own, t), gate_less, _share_code(own_less, t_less)), axis=1).astype(np.uint8)
            taught = (own > 0) & (t_less > 0)
            trials = np.bincount(gate_less[taught], weights=own[taught], minlength=CONTEXT_GATES)
            hits = np.bincount(gate_less[taught], weights=(own * (own > 1))[taught], minlength=CONTEXT_GATES)
            number = np.cumsum(new_pair) - 1
            asked = np.flatnonzero((t[number] > 1) | (away & (t[number] > 0)))
            asked = asked[np.argsort(out[asked], kind="stable")]
            edges = np.searchsorted(out[asked], np.arange(len(held) + 1))
            result: list[list] = [[-1], [None], [None], [hits.tolist()], [trials.tolist()]]
            for k, (split, *_) in enumerate(held):
                some = asked[edges[k] : edges[k + 1]]
                if len(some):
                    for column, x in zip(result, (split, _short(pair[some]), cells[number[some]].tobytes(), None, None), strict=True):
                        column.append(x)
            kinds_of = [pa.int64(), pa.binary(), pa.binary(), *[pa.list_(pa.float64())] * 2]
            yield pa.RecordBatch.from_arrays([pa.array(x, kind) for x, kind in zip(result, kinds_of, strict=True)], names=["split", "pairs", "gates", "hits", "trials"])

        for b in batches:
            for i in range(b.num_rows):
                part, split, own, often, away = (b.column(j)[i].as_py() for j in range(5))
                if held and part != current:
                    yield from solve()
                    held = []
                current, own = part, np.frombuffer(own, "<u8")
                count, many = np.ones(len(own), np.int64), np.frombuffer(often, "<u4").reshape(-1, 2)
                count[many[:, 0]] = many[:, 1]
                held.append((split, own, count, np.frombuffer(away, "<u8")))
        if held:
            yield from solve()

    dealt = rows.repartition("part").sortWithinPartitions("part", "split")
    return materialize(dealt.mapInArrow(run, "split long, pairs binary, gates binary, hits array<double>, trials array<double>"), "lm-follow")


# the words' bits

_PACKED = "to long, kind int, block long, a binary, b binary, c binary, d binary, e binary, tokens long, known long"


def _packed(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int32(), pa.int64(), *[pa.binary()] * 5, pa.int64(), pa.int64()]
    return pa.RecordBatch.from_arrays([pa.array(x, kind) for x, kind in zip(zip(*rows, strict=True), kinds, strict=True)], names=["to", "kind", "block", "a", "b", "c", "d", "e", "tokens", "known"])


def _sliced(batches: Iterable[pa.RecordBatch], most: int = 1 << 24) -> Iterator[pa.RecordBatch]:
    """The rows of batches, of counts (the fourth column) about so many bytes at a time."""
    for b in batches:
        piece = np.cumsum(pa.compute.binary_length(b.column(3)).to_numpy().astype(np.int64)) // most
        edges = [0, *(np.flatnonzero(np.diff(piece)) + 1).tolist(), b.num_rows]
        for s, e in zip(edges[:-1], edges[1:], strict=True):
            if e > s:
                yield b.slice(s, e - s)


def _distinct_words(batches: Iterator[pa.RecordBatch], classes: int) -> tuple[pa.Array, np.ndarray, np.ndarray, np.ndarray]:
    """(words, counts, splits end to end, splits of each) of the rows of a block, which come by split; they are added up as they come."""
    held, size, codes, splits = [], 0, [], []
    for b in batches:
        words = [_split_words(x) for x in b.column(2).to_pylist()]
        splits.append(np.repeat(b.column(1).to_numpy(), [len(w) for w in words]))
        words, counts = pa.concat_arrays(words), np.frombuffer(b"".join(b.column(3).to_pylist()), "<i8").reshape(-1, classes)
        codes.append(_codes(words))
        held.append((codes[-1], counts, words))
        size += len(words)
        if len(held) > 1 and size > max(FLUSH_WORDS, len(held[0][0])):
            held, size = [_merged(held)], 0
    code, counts, words = _merged(held)
    held.clear()
    number = np.searchsorted(code, np.concatenate(codes)).astype(np.int32)
    codes.clear()
    order = np.argsort(number, kind="stable")
    number, split = number[order], np.concatenate(splits)[order]
    # a split that was flushed in several pieces names a word several times
    kept = np.concatenate(([True], (number[1:] != number[:-1]) | (split[1:] != split[:-1])))
    return words, counts, split[kept], np.bincount(number[kept], minlength=len(code))


def gather(counted: DataFrame, classes: int, blocks: int, most: int = BLOCK_WEIGHT) -> DataFrame:
    """Of every block a row with its words (kind 1: words, counts, splits, splits of each, depths), and rows of what it asks (kind 0: contexts, bytes, counts), dealt by context.

    A block that weighs too much, as the words with a common beginning do in a large corpus, is cut into several.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, rows in groupby(_by_split(batches), key=lambda x: x[0]):
            words, counts, split, sizes = _distinct_words(_sliced(b for _, b in rows), classes)
            closed = _closed(words)
            order = pa.compute.sort_indices(closed).to_numpy()
            piece, depth = _cut(closed.take(pa.array(order)), np.diff(np.frombuffer(closed.buffers()[1], np.int32))[order].astype(np.int64) + sizes[order], most)
            del closed
            begin = np.cumsum(sizes) - sizes
            edges = np.concatenate((np.flatnonzero(np.diff(piece, prepend=-1)), [len(piece)])).tolist()
            for k, (s, e) in enumerate(zip(edges[:-1], edges[1:], strict=True)):
                some = order[s:e]
                held = split[np.repeat(begin[some], sizes[some]) + _ramp(sizes[some])]
                yield from piece_rows(block + k * blocks, words.take(pa.array(some)), counts[some], held, sizes[some], depth[s:e])

    def piece_rows(block: int, words: pa.Array, counts: np.ndarray, split: np.ndarray, sizes: np.ndarray, depth: np.ndarray) -> Iterator[pa.RecordBatch]:
        total = counts.sum(axis=1)
        own = (_joined(words), *[x.tobytes() for x in (counts.astype("<i8"), split.astype("<i8"), sizes.astype("<i8"), depth)])
        yield _packed([(block, 1, block, *own, int(total.sum()), int((total > 0).sum()))])
        x = Block(words, counts, depth)
        total = x.counts.sum(axis=1)
        asked = [(c, x.byte, np.repeat((total > 0).astype(np.int64), x.size)) for c in x.spelling()]
        for k in range(classes + 1):
            at, context = x.heads(k)
            mass = total if k == classes else x.counts[:, k]
            asked.append((context, x.byte[at], np.repeat(mass, np.minimum(x.size, x.depth))))
        c, y, n = (np.concatenate(z) for z in zip(*[_summed(*a) for a in asked], strict=True))
        part = (mix64(c.view(_U)) % _U(blocks)).astype(np.int64)
        order = np.argsort(part, kind="stable")
        edges = np.searchsorted(part[order], np.arange(blocks + 1))
        c, y, n = c[order].astype("<i8"), y[order].astype("u1"), n[order].astype("<i8")
        out = []
        for to in np.flatnonzero(np.diff(edges)).tolist():
            s, e = edges[to], edges[to + 1]
            out.append((to, 0, block, c[s:e].tobytes(), y[s:e].tobytes(), n[s:e].tobytes(), None, None, None, None))
        yield _packed(out)

    dealt = counted.repartition("block").sortWithinPartitions("block", "split")
    return materialize(dealt.mapInArrow(run, _PACKED), "lm-words")


def answer(asked: DataFrame) -> DataFrame:
    """To every block the predictions of the bits in the contexts it asked for, by the counts of all blocks (kind 0: contexts, bytes, predictions)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, rows in _by_block(batches):
            context, byte, n = (np.concatenate([np.frombuffer(x, t) for x in rows[k].to_pylist()]) for k, t in (("a", "<i8"), ("b", "u1"), ("c", "<i8")))
            block = np.repeat(rows["block"].to_numpy(), [len(x) for x in rows["b"].to_pylist()])
            order = np.lexsort((byte, context))
            context, byte, block, n = context[order], byte[order], block[order], n[order]
            new = np.concatenate(([True], (np.diff(context) != 0) | (byte[1:] != byte[:-1])))
            at = np.flatnonzero(new)
            full, less = path_stretches(_leads(context[at], byte[at]), np.add.reduceat(n, at))
            s = np.concatenate((full, less), axis=1)[np.cumsum(new) - 1]
            order = np.argsort(block, kind="stable")
            context, byte, block, s = context[order], byte[order], block[order], s[order]
            edges = [0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), len(block)]
            yield _packed([(int(block[a]), 0, int(block[a]), context[a:b].tobytes(), byte[a:b].tobytes(), s[a:b].tobytes(), None, None, None, None) for a, b in zip(edges[:-1], edges[1:], strict=True)])

    return asked.where("kind = 0").repartition("to").sortWithinPartitions("to", "block").mapInArrow(run, _PACKED)


def _summed(context: np.ndarray, byte: np.ndarray, mass: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (context, byte) in order, and their masses."""
    order = np.lexsort((byte, context))
    c, y = context[order], byte[order]
    new = np.flatnonzero(np.concatenate(([True], (np.diff(c) != 0) | (y[1:] != y[:-1]))))
    return c[new], y[new], np.add.reduceat(mass[order], new)


def _by_block(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.Table]]:
    """The rows of every block in sorted batches whose first column is the block."""
    current, parts = None, []
    for block, b in _by_split(batches):
        if parts and block != current:
            yield current, pa.Table.from_batches(parts).combine_chunks()
            parts = []
        current = block
        parts.append(b)
    if parts:
        yield current, pa.Table.from_batches(parts).combine_chunks()


def _taken(s: np.ndarray, at: np.ndarray) -> np.ndarray:
    """s[:, at] where the last axis are eight bytes, each eight as one number."""
    return s.view(np.int64)[..., 0].take(at, axis=1)[..., None].view(np.int8)


def _predictors(x: Block, told: tuple[np.ndarray, ...], classes: int, side: int) -> Iterator[tuple[int, np.ndarray]]:
    """(class, predictions of all bytes of a block: input by byte by bit), with all counts (side 0) or without an own one (side 1)."""
    context, byte, s = told
    code, s = pd.Index(mix64(context + byte.astype(_U) * _NEXT)), np.ascontiguousarray(s[:, 8 * side : 8 * side + 8])

    def look(c: np.ndarray, y: np.ndarray) -> np.ndarray:
        return _taken(s[None], code.get_indexer(mix64(c.view(_U) + y.astype(_U) * _NEXT)))[0]

    out = np.zeros((INPUTS, len(x.byte), 8), np.int8)
    for k, c in enumerate(x.spelling()):
        out[k] = look(c, x.byte)
    for k in (classes, *range(classes)):
        slot = len(ORDERS) + (k < classes)
        # without an own one, only words that have one are looked at
        mass = x.counts.sum(axis=1) if k == classes else x.counts[:, k]
        out[slot] = x.deep(mass, side, np.flatnonzero(mass) if side else None)
        at, c = x.heads(k)
        out[slot, at] = look(c, x.byte[at])
        if k < classes:
            yield k, out


_BLOBS = ("context", "byte", "s", "words", "counts", "splits", "sizes", "depth")


def _feed(asked: DataFrame) -> DataFrame:
    """One row for each block: the answers it got, its words, their counts, and the splits that have them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, rows in _by_block(batches):
            kind = rows["kind"].to_numpy()
            told = [b"".join(x for x, k in zip(rows[c].to_pylist(), kind, strict=True) if k == 0) for c in "abc"]
            own = rows.slice(int((kind == 0).sum()), 1)
            blobs = (*told, *[own[c][0].as_py() for c in "abcde"])
            yield pa.RecordBatch.from_arrays([pa.array([block]), *[pa.array([x], pa.binary()) for x in blobs]], names=["block", *_BLOBS])

    dealt = answer(asked).unionByName(asked.where("kind = 1")).repartition("to").sortWithinPartitions("to", "kind")
    return materialize(dealt.mapInArrow(run, "block long, " + ", ".join(f"{c} binary" for c in _BLOBS)), "lm-blocks")


def _blocks(batches: Iterator[pa.RecordBatch], classes: int) -> Iterator[tuple[Block, tuple, tuple]]:
    """(block, its answers, (words as given, splits end to end, splits of each)) of the rows of _feed."""
    for b in batches:
        for i in range(b.num_rows):
            context, byte, s, words, counts, splits, sizes, depth = (b.column(j + 1)[i].as_py() for j in range(len(_BLOBS)))
            told = (np.frombuffer(context, "<u8"), np.frombuffer(byte, "u1"), np.frombuffer(s, np.int8).reshape(-1, 16))
            given = _split_words(words)
            yield Block(given, np.frombuffer(counts, "<i8").reshape(-1, classes), np.frombuffer(depth, "u1")), told, (given, np.frombuffer(splits, "<i8"), np.frombuffer(sizes, "<i8"))


def train(spark, feed: DataFrame, classes: int) -> Model:
    """Weights by online gradient steps over the tokens of all training words, and the refining map of what they give.

    A word stands for its tokens in a class, each predicted without itself. Steps are scaled by the gradients so far, and
    later weights count more in a task's mean. Tasks learn apart; weights are averaged by tokens, maps are added. A task returns one row of fixed size.
    """

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, seen, steps = Model(), 0.0, 0
        past, mean = np.full((INPUTS, GATES), 1e-6), np.zeros((INPUTS, GATES))
        tally = np.zeros((2, 256 * BUCKETS))
        for x, told, _ in _blocks(batches, classes):
            node, sign = _nodes(np.arange(256, dtype=np.uint8))
            # the tokens of all classes, in an order that has nothing to do with the alphabet
            examples = []
            for k, s in _predictors(x, told, classes, 1):
                some = np.flatnonzero(x.counts[:, k])
                at = np.repeat(x.first[some], x.size[some]) + _ramp(x.size[some])
                examples.append((_taken(s, at), x.place[at], x.byte[at], x.size[some], x.counts[some, k]))
            part, place, byte, size, mass = (np.concatenate(y, axis=y[0].ndim - 2 if y[0].ndim == 3 else 0) for y in zip(*examples, strict=True))
            first = np.cumsum(size) - size
            order = np.random.default_rng(len(size)).permutation(len(size))
            for lo in range(0, len(order), BATCH_WORDS):
                words = order[lo : lo + BATCH_WORDS]
                at = np.repeat(first[words], size[words]) + _ramp(size[words])
                here, weight = _taken(part, at), np.repeat(mass[words], size[words]).astype(np.float64)[:, None]
                gate = model.gates(here, place[at])
                z = model.mix(here, gate)
                ones = sign[byte[at]]
                cell, each = (node[byte[at]] * BUCKETS + _bucket(z * ones)).ravel(), np.repeat(weight.ravel(), 8)
                tally[0] += np.bincount(cell, weights=each, minlength=tally.shape[1])
                one = np.flatnonzero(ones.ravel() > 0)
                tally[1] += np.bincount(cell[one], weights=each[one], minlength=tally.shape[1])
                flat, pull = gate.ravel(), (1 - _squash(z)) * weight.astype(np.float32)
                total = weight.sum()
                for i in range(INPUTS):
                    move = np.bincount(flat, weights=(pull * here[i]).ravel(), minlength=GATES) / (SCALE * total)
                    past[i] += move * move
                    model.weights[i] += (RATE * move / np.sqrt(past[i])).astype(np.float32)
                seen += float(weight.sum())
                steps += 1
                mean += (model.weights - mean) * min(1.0, 2 / (steps + 1))
        if seen:
            yield pa.RecordBatch.from_arrays([pa.array([seen]), *[pa.array([y.ravel().astype(float).tolist()], pa.list_(pa.float64())) for y in (mean, tally)]], names=["seen", "weights", "tally"])

    found = sorted((r["seen"], r["weights"], r["tally"]) for r in feed.mapInArrow(learn, "seen double, weights array<double>, tally array<double>").collect())
    model = Model()
    if found:
        model.weights = (sum(n * np.array(w) for n, w, _ in found) / sum(n for n, _, _ in found)).reshape(INPUTS, GATES).astype(np.float32)
    n, ones = sum((np.array(t) for _, _, t in found), np.zeros(2 * 256 * BUCKETS)).reshape(2, 256, BUCKETS)
    start = _squash((np.arange(BUCKETS) / (BUCKETS - 1) * 2 - 1) * REACH)
    model.refine = ((ones + 4 * start) / (n + 4)).astype(np.float32)
    return model


def _ramp(sizes: np.ndarray) -> np.ndarray:
    """0 .. size - 1 for every size, end to end."""
    return np.arange(sizes.sum()) - np.repeat(np.cumsum(sizes) - sizes, sizes)


def predict(spark, feed: DataFrame, model: Model, classes: int) -> DataFrame:
    """(split, codes, counts, logs): per split and block the hashes of its words, their training counts and their log probability in every class."""
    shared = spark.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, table = shared.value, shared.value.table()
        node, sign = _nodes(np.arange(256, dtype=np.uint8))
        rows = (2 * node + (sign > 0)) * BUCKETS
        for x, told, (given, split, size) in _blocks(batches, classes):
            logs = np.zeros((len(x.size), classes), np.float16)
            z, weight = np.empty((2, len(x.byte), 8), np.float32)
            spans = [(lo, min(lo + 2_048, len(x.size))) for lo in range(0, len(x.size), 2_048)]
            for k, s in _predictors(x, told, classes, 0):
                for lo, hi in spans:
                    a, b = x.first[lo], x.first[hi - 1] + x.size[hi - 1]
                    if k == 0:
                        z[a:b], weight[a:b] = m.common(s[:, a:b], x.place[a:b])
                    each = m.logs((z[a:b] + weight[a:b] * s[-1, a:b]) * np.float32(1 / SCALE), table, rows[x.byte[a:b]])
                    logs[lo:hi, k] = np.add.reduceat(each, x.first[lo:hi] - a)
            back = np.empty(len(x.order), np.int64)
            back[x.order] = np.arange(len(x.order))
            code, word = _codes(given), np.repeat(np.arange(len(size)), size)
            order = np.argsort(split, kind="stable")
            split, word = split[order], word[order]
            edges = [0, *(np.flatnonzero(np.diff(split)) + 1).tolist(), len(split)]
            c = x.counts.sum(axis=1)[back]
            out: list[list] = [[], [], [], []]
            for s, e in zip(edges[:-1], edges[1:], strict=True):
                w = word[s:e]
                for column, y in zip(out, (int(split[s]), code[w].astype("<u8").tobytes(), c[w].astype("<f4").tobytes(), logs[back[w]].astype("<f2").tobytes()), strict=True):
                    column.append(y)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), *[pa.array(y, pa.binary()) for y in out[1:]]], names=["split", "codes", "counts", "logs"])

    return feed.mapInArrow(run, "split long, codes binary, counts binary, logs binary")


def _codes(words: pa.Array) -> np.ndarray:
    """The hashes that Words gives these words; the empty word is the end."""
    offsets = np.frombuffer(words.buffers()[1], np.int32)[words.offset : words.offset + len(words) + 1].astype(np.int64)
    data = np.frombuffer(words.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]
    out = np.full(len(words), _END)
    w = Words(data, offsets - offsets[0])
    out[w.text] = w.hash
    return out


def _classes(docs: DataFrame, column: str | None) -> tuple[Column, list[float], int, int]:
    """(class of a training row, the classes' prior, bytes of all texts, rows); docs has held_out. The CLASSES - 1 most common values are classes, and the rest if there are more."""
    value = F.lit("") if column is None or column not in docs.columns else F.coalesce(F.col(column).cast("string"), F.lit(""))
    counts = docs.groupBy(value.alias("v")).agg(F.count_if(~F.col("held_out")).alias("n"), F.sum(F.octet_length("text")).alias("bytes"), F.count(F.lit(1)).alias("rows"))
    counts = counts.withColumn("place", F.row_number().over(W.orderBy(F.desc("n"), "v")))
    # one row a class; the rest is one row
    few = counts.groupBy(F.least("place", F.lit(CLASSES)).alias("place")).agg(F.min("v").alias("v"), F.sum("n").alias("n"), F.sum("bytes").alias("bytes"), F.sum("rows").alias("rows")).orderBy("place").collect()
    names = [r["v"] for r in few if r["place"] < CLASSES and r["n"]] or [""]
    sizes = [r["n"] for r in few if r["place"] < CLASSES and r["n"]] or [0]
    rest = sum(r["n"] for r in few) - sum(sizes)
    sizes += [rest] if rest else []
    number = F.lit(len(sizes) - 1)
    for k, name in enumerate(names):
        number = F.when(value == name, F.lit(k)).otherwise(number)
    return number, [(n + 1) / (sum(sizes) + len(sizes)) for n in sizes], sum(r["bytes"] or 0 for r in few), sum(r["rows"] for r in few)


def _split_column(docs: DataFrame, rows: int, splits: int) -> Column:
    """The split of a row: so many neighbouring rows of a file, however Spark cuts the file; rows that come from no file are dealt by a hash."""
    where = F.col("_metadata.row_index")
    try:
        docs.select(where)
    except AnalysisException:  # not Parquet, or no file at all
        name, start = F.input_file_name(), F.input_file_block_start()
        return F.when(name == "", F.pmod(F.xxhash64("doc_id", "text"), F.lit(splits))).otherwise(F.xxhash64(name, start))
    return F.xxhash64(F.col("_metadata.file_path"), F.floor(where / rows))


class Reader:
    """Scores the texts of one split by the answers that came ahead of them."""

    def __init__(self, prior: np.ndarray, escape: np.ndarray, per_token: float, bits: int) -> None:
        self.prior, self.escape, self.per_token, self.bits = prior, escape, per_token, bits
        self.words: list[tuple] = []
        self.pairs: list[tuple] = []
        self.ready = False

    def settle(self) -> None:
        """A hash table for words and a sorted array for the many pairs, which are the largest thing in a task's memory."""
        code, c, self.logs = (np.concatenate(x) for x in zip(*self.words, strict=True))
        self.words, self.code = [], pd.Index(code)
        self.known, self.base = c > 0, np.log10(c.astype(np.float64) + 0.5) - self.per_token
        pair, cells = (np.concatenate(x) for x in zip(*self.pairs, strict=True)) if self.pairs else (np.zeros(0, _U), np.zeros((0, 4), np.uint8))
        self.pairs = []
        # a split that was flushed in several pieces is answered for each
        order = np.argsort(pair)
        pair = pair[order]
        new = np.concatenate(([True], pair[1:] != pair[:-1])) if len(pair) else np.zeros(0, bool)
        self.pair, self.cells, self.ready = pair[new], cells[order[new]], True

    def score(self, data: np.ndarray, offsets: np.ndarray, away: np.ndarray) -> list[np.ndarray]:
        """(tokens, known tokens, base score, natural log of the probability) of texts."""
        texts = len(away)
        token, context, text = _tokens(Words(data, offsets), texts)
        at = self.code.get_indexer(token)
        first = np.searchsorted(text, np.arange(texts))
        logs = self.logs[at].astype(np.float32)
        if len(self.pair):
            # looked up in order: neighbours are near each other in memory
            asked = _code(_pairs(context, token, self.bits))
            order = np.argsort(asked)
            asked = asked[order]
            found = np.minimum(np.searchsorted(self.pair, asked), len(self.pair) - 1)
            hit = self.pair[found] == asked
            some, found = order[hit], found[hit]
            # of held-out texts with all occurrences, of training texts without the one at hand
            cell = 4 * found + np.where(away[text[some]], 0, 2)
            gate = self.cells.ravel().take(cell)
            left = np.flatnonzero(gate != 255)
            some, gate, cell = some[left], gate[left], cell[left]
            e, r = self.escape[gate][:, None], _SHARES[self.cells.ravel().take(cell + 1)][:, None]
            logs[some] = np.log((1 - e) * r + e * np.exp(logs[some].astype(np.float64)))
        under = self.prior + np.add.reduceat(logs.astype(np.float64), first, axis=0)
        top = under.max(axis=1)
        total = top + np.log(np.exp(under - top[:, None]).sum(axis=1))
        size = np.diff(np.append(first, len(token)))
        return [size, np.add.reduceat(self.known[at].astype(np.int64), first), np.add.reduceat(self.base[at], first), total]


def score(docs: DataFrame, fold: int = 5, held: int = 1, class_column: str | None = "lang") -> DataFrame:
    """One row per document: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte.

    Scores are log10 probabilities of the tokens; the base model is the add-half unigram over the training tokens. The
    class column is read for training rows only. bits_per_byte is the score in bits by the text's bytes.
    """
    spark = docs.sparkSession
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("long").cast("string").cast("binary")) % fold == held, F.lit(False))
    marked = docs.withColumn("held_out", held_out)
    number, prior, size, n_rows = _classes(marked, class_column)
    classes, blocks = len(prior), max(1, math.ceil(size / BLOCK_BYTES))
    split = _split_column(docs, max(1, SPLIT_BYTES * n_rows // max(size, 1)), max(64, math.ceil(size / SPLIT_BYTES)))
    cut = docs.select(F.col("doc_id").cast("long").alias("doc_id"), number.cast("int").alias("cls"), F.col("text").cast("string").alias("text"), split.alias("split"))
    cut = cut.withColumn("held_out", held_out).withColumn("text", F.coalesce("text", F.lit("")))

    asked = gather(count_words(cut, classes, blocks), classes, blocks)
    n, v = asked.agg(F.sum("tokens"), F.sum("known")).first()
    n, v = n or 0, v or 0
    feed = _feed(asked)
    discard(asked)
    forget(spark)
    model = train(spark, feed, classes)
    vocabulary = predict(spark, feed, model, classes)

    answers = follow(cut, n)
    forget(spark)
    taught = answers.where("hits is not null")
    sums = taught.select(F.posexplode(F.arrays_zip("hits", "trials")).alias("gate", "x")).groupBy("gate").agg(F.sum("x.hits").alias("h"), F.sum("x.trials").alias("t")).collect()
    escape = np.full(CONTEXT_GATES, 0.5)
    for r in sums:
        escape[r["gate"]] = (r["t"] - r["h"] + 1) / (r["t"] + 2)
    per_token = math.log10(n + 0.5 * (v + 1))
    weight = np.log(np.array(prior))

    texts = cut.select("split", F.lit(1).alias("kind"), "doc_id", "held_out", "text")
    told = vocabulary.select("split", F.lit(0).alias("kind"), "codes", "counts", "logs")
    followed = answers.where("pairs is not null").select("split", F.lit(0).alias("kind"), "pairs", "gates")
    blobs = ["codes", "counts", "logs", "pairs", "gates"]
    bits = context_bits(n)
    rows = texts.unionByName(told, allowMissingColumns=True).unionByName(followed, allowMissingColumns=True).select("split", "kind", "doc_id", "held_out", "text", *blobs)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, reader = None, None
        for split, b in _by_split(batches):
            if split != current:
                current, reader = split, Reader(weight, escape, per_token, bits)
            kind = b.column(1).to_numpy()
            for i in np.flatnonzero(kind == 0).tolist():
                codes, counts, logs, pairs, gates = (b.column(5 + j)[i].as_py() for j in range(5))
                if codes is not None:
                    reader.words.append((np.frombuffer(codes, "<u8"), np.frombuffer(counts, "<f4"), np.frombuffer(logs, "<f2").reshape(-1, classes)))
                else:
                    reader.pairs.append((_long(pairs), np.frombuffer(gates, "u1").reshape(-1, 4)))
            own = b.slice(int((kind == 0).sum()))
            if not own.num_rows:
                continue
            if not reader.ready:
                reader.settle()
            away = own.column(3).to_numpy(zero_copy_only=False)
            for lo, hi, data, offsets in chunks(own.column(4)):
                size, known, base, total = reader.score(data, offsets, away[lo:hi])
                columns = [own.column(2).slice(lo, hi - lo), own.column(3).slice(lo, hi - lo), *[pa.array(x) for x in (size, known, base, total / math.log(10), np.diff(offsets))]]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "held_out", "n_tokens", "n_known", "base_score", "score", "n_bytes"])

    # a split is one task's work: more partitions than splits keep most of them apart
    splits = cut.select("split").distinct().count()
    scored = rows.repartition(max(1, 2 * splits), "split").sortWithinPartitions("split", "kind").mapInArrow(read, "doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double, n_bytes long")
    per_byte = -F.col("score") * math.log2(10) / F.greatest(F.col("n_bytes"), F.lit(1))
    return scored.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(n).cast("long").alias("train_tokens"), "base_score", "score", per_byte.alias("bits_per_byte"))
