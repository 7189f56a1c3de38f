"""Words of many texts as arrays: places in the bytes and 64-bit hashes, without a Python step for each word."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

_U = np.uint64
BASE = _U(0x9E3779B97F4A7C15 | 1)
#: Texts are laid out together up to so many bytes; a longer text is laid out alone.
CHUNK = 1 << 19
_table = np.ones(1, _U)


def mix64(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> _U(27))) * _U(0x94D049BB133111EB)
    return h ^ (h >> _U(31))


def powers(base: int, n: int) -> np.ndarray:
    """base ** 0 .. base ** n modulo 2 ** 64."""
    out = np.full(n + 1, base, _U)
    out[0] = 1
    return np.cumprod(out)


def power_table(n: int) -> np.ndarray:
    """At least n powers of BASE, kept between calls."""
    global _table
    if len(_table) < n:
        _table = powers(int(BASE), max(n, 2 * len(_table)) - 1)
    return _table


class Words:
    """The words of texts that lie end to end: maximal runs without ASCII blanks, A-Z lower-cased, none across texts.

    begin, end: places in the bytes. text: the text of each word. hash: 64 bits of its bytes. low: lower-cased bytes.
    """

    def __init__(self, data: np.ndarray, offsets: np.ndarray) -> None:
        self.data, self.offsets = data, offsets
        blank = (data == 32) | ((data >= 9) & (data <= 13))
        flags = np.concatenate(([True], blank, [True]))
        begins, ends = np.flatnonzero(flags[:-1] & ~flags[1:]), np.flatnonzero(~flags[:-1] & flags[1:])
        # a word also ends where its text does
        inner = np.unique(offsets[1:-1])
        inner = inner[(inner > 0) & (inner < len(data))]
        split = inner[~blank[inner] & ~blank[inner - 1]]
        if len(split):
            begins, ends = np.sort(np.concatenate((begins, split))), np.sort(np.concatenate((ends, split)))
        self.begin, self.end = begins, ends
        self.text = np.searchsorted(offsets, begins, side="right") - 1
        self.low = data + ((data >= 65) & (data <= 90)).astype(np.uint8) * np.uint8(32)
        if not len(begins):
            self.hash = np.zeros(0, _U)
            return
        size = ends - begins
        letters = self.low[~blank].astype(_U) + _U(1)
        at = np.cumsum(size) - size
        place = np.arange(len(letters)) - np.repeat(at, size)
        self.hash = mix64(np.add.reduceat(letters * power_table(int(size.max()))[place], at) + size.astype(_U))

    def spelled(self, some: np.ndarray) -> pa.Array:
        """The bytes of some words."""
        size = self.end[some] - self.begin[some]
        ends = np.cumsum(size)
        at = np.repeat(self.begin[some] - (ends - size), size) + np.arange(ends[-1] if len(ends) else 0)
        offsets = np.concatenate(([0], ends)).astype(np.int32)
        return pa.Array.from_buffers(pa.binary(), len(some), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(self.low[at].tobytes())])


def raw_bytes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of texts end to end (null: none) and where each begins."""
    offsets = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]
    return data, offsets - offsets[0]


def chunks(texts: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first text, text after the last, bytes, offsets) of neighbouring texts."""
    if not len(texts):
        return
    data, offsets = raw_bytes(texts)
    lo = 0
    while lo < len(texts):
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + CHUNK, side="right")) - 1)
        yield lo, hi, data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi
