"""Substring dedup by sliding sentence spans.

A text is cut into sentence units: a sentence ends with a word that ends in a stop mark, or at a line end; one longer
than UNIT_WORDS words is cut before each word whose hash with its predecessor is the least within REACH words, so that
cuts go with the words and not with where the sentence began. Words are runs without ASCII blanks, compared with A-Z in
lower case. A unit reaches from its first word to the next unit's first, so units joined are the text.
A run is a sequence of units with at least RUN_UNITS units and RUN_WORDS words; its first occurrence in the corpus, by
(doc_id, text hash, unit), stays, and every unit that another occurrence covers is removed. Only the shortest runs from
and to each unit are hashed (two 64-bit sums of mixed word hashes, so a run's digest is its words'): a longer run that repeats is made of shortest runs that
repeat with it, so the units covered are the same.

Runs are counted with map-side combination, so a run that a third of all documents share is one row per task; the
repeated runs are joined back on their hash, where adaptive execution splits hot keys.

Defined cases: null text stays null; texts without a run are returned as they are, however long; a text that loses all
its units becomes empty; rows alike in doc_id and text are one document given several times, and are cut alike, while
another text under the same doc_id is a document of its own; rows with a null doc_id pass unchanged; an empty table
gives an empty result; extra columns are carried, and one named like a result column gives way to it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import materialize
from .wordarrays import Words, chunks, mix64, powers

UNIT_WORDS, RUN_UNITS, RUN_WORDS, REACH = 12, 2, 20, 2
_U = np.uint64
_FAR = _U((1 << 64) - 1)
#: Odd multipliers of the two run digests and their inverses modulo 2**64.
_BASES = (0x9E3779B97F4A7C15, 0xD1342543DE82EF95)
_INVERSES = tuple(pow(b, -1, 1 << 64) for b in _BASES)
_STOP = np.zeros(256, bool)
_STOP[[ord(c) for c in ".!?"]] = True


class Layout:
    """Words and units of several texts, end to end.

    first, last: a text's units are first[t] .. last[t] - 1. start: a unit's first byte in the data. word: its first word.
    """

    def __init__(self, data: np.ndarray, offsets: np.ndarray) -> None:
        self.data, self.offsets = data, offsets
        found = Words(data, offsets)
        self.begin, self.end, self.hash, text = found.begin, found.end, found.hash, found.text
        n = len(self.begin)
        if not n:
            self.word, self.start, self.text = np.zeros(1, np.int64), np.zeros(0, np.int64), text
            self.first = self.last = np.zeros(len(offsets) - 1, np.int64)
            return

        lines = np.concatenate(([0], np.cumsum(data == 10)))
        new = np.ones(n, bool)
        new[1:] = _STOP[data[self.end[:-1] - 1]] | (lines[self.begin[1:]] > lines[self.end[:-1]]) | (text[1:] != text[:-1])
        head = np.flatnonzero(new)
        length = np.diff(np.append(head, n))
        sentence = np.cumsum(new) - 1
        pair = np.full(n + 2 * REACH, _FAR)
        pair[REACH + 1 : REACH + n] = mix64(self.hash[1:] * _U(_BASES[0]) + self.hash[:-1])
        pair[REACH + head] = _FAR
        here, least = pair[REACH : REACH + n], ~new & (length[sentence] > UNIT_WORDS)
        number = np.full(n + 2 * REACH, -1)
        number[REACH : REACH + n] = sentence
        for k in range(1, REACH + 1):
            before, after = slice(REACH - k, REACH - k + n), slice(REACH + k, REACH + k + n)
            least &= (number[before] != sentence) | (here < pair[before])
            least &= (number[after] != sentence) | (here <= pair[after])
        word = np.flatnonzero(new | least)
        self.word = np.append(word, n)
        self.text = text[word]
        # the first unit of a text begins with the text
        self.start = self.begin[word].copy()
        lead = np.concatenate(([True], self.text[1:] != self.text[:-1]))
        self.start[lead] = offsets[self.text[lead]]
        self.first = np.searchsorted(self.text, np.arange(len(offsets) - 1))
        self.last = np.searchsorted(self.text, np.arange(len(offsets) - 1), side="right")

    def runs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(first unit, unit after the last, two digests) of the shortest runs from and to each unit, each run once."""
        n = len(self.text)
        at, size = np.arange(n), self.word
        ends = np.maximum(at + RUN_UNITS, np.searchsorted(size, size[:-1] + RUN_WORDS))
        starts = np.minimum(at + 1 - RUN_UNITS, np.searchsorted(size, size[1:] - RUN_WORDS, side="right") - 1)
        good = ends <= self.last[self.text]
        back = starts >= self.first[self.text]
        # a run to a unit that is also the shortest from its own first unit is there already
        back[back] = ends[starts[back]] != at[back] + 1
        s = np.concatenate((at[good], starts[back]))
        e = np.concatenate((ends[good], at[back] + 1))
        a, b = size[s], size[e]
        out = []
        for base, inverse in zip(_BASES, _INVERSES, strict=True):
            words = mix64(self.hash + _U(base)) * powers(base, len(self.hash))[:-1]
            total = np.concatenate((np.zeros(1, _U), np.cumsum(words)))
            out.append(mix64((total[b] - total[a]) * powers(inverse, len(self.hash))[a] + (b - a).astype(_U)).view(np.int64))
        return s, e, out[0], out[1]


def _chunks(texts: pa.Array) -> Iterator[tuple[int, Layout]]:
    """(number of the first text, layout) of neighbouring texts."""
    for lo, _, data, offsets in chunks(texts):
        yield lo, Layout(data, offsets)


def units(text: str) -> list[str]:
    """Sentence units; joined they are the text."""
    raw = text.encode()
    found = Layout(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))
    cuts = [*found.start.tolist(), len(raw)]
    return [raw[a:b].decode() for a, b in zip(cuts[:-1], cuts[1:], strict=True)] if len(cuts) > 1 else [text] if text else []


def _run_rows(docs: DataFrame) -> DataFrame:
    """(hi, lo, doc_id, code, span): every run of every whole text; span is first unit * 2**32 + unit after the last."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, codes = b.column(0).to_numpy(), b.column(1).to_numpy()
            for lo, found in _chunks(b.column(2)):
                s, e, high, low = found.runs()
                text = found.text[s]
                base = found.first[text]
                span = (s - base << 32) | (e - base)
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (high, low, ids[lo + text], codes[lo + text], span)], names=["hi", "lo", "doc_id", "code", "span"])

    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    thin = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(F.col("text").cast("string")).alias("code"), text.alias("text"))
    return thin.mapInArrow(run, "hi long, lo long, doc_id long, code long, span long")


def repeated_spans(docs: DataFrame) -> DataFrame:
    """(doc_id, code, spans): per document the unit ranges [first, last) that repeat an earlier occurrence."""
    # half digests that occur more than once, then the few runs that carry them, told apart by whole digests
    twice = materialize(_run_rows(docs).groupBy("hi").count().where("count > 1").select("hi"), "spans-twice")
    again = materialize(_run_rows(docs).join(twice, "hi", "left_semi"), "spans-again")
    # written first: a join of two plain tables is one whose hot keys adaptive execution splits
    heads = materialize(again.groupBy("hi", "lo").agg(F.min(F.struct("doc_id", "code", "span")).alias("head")), "spans-heads")
    later = again.join(heads, ["hi", "lo"]).where(F.struct("doc_id", "code", F.shiftright("span", 32)) > F.struct("head.doc_id", "head.code", F.shiftright("head.span", 32)))
    return later.groupBy("doc_id", "code").agg(F.collect_set("span").alias("spans"))


ADDED = ("n_units", "removed_units", "removed_words")


def dedup(docs: DataFrame) -> DataFrame:
    """The documents with `text` cut, and n_units, removed_units, removed_words added."""
    kept = [F.col("text") if c == "text" else F.col(f"row.`{c}`").alias(c) for c in docs.columns if c not in ADDED]
    return cut_rows(docs).select(*kept, *ADDED)


def cut_rows(docs: DataFrame) -> DataFrame:
    """(row, text, n_units, removed_units, removed_words): the cut text beside the struct of all other columns."""
    columns = [c for c in docs.columns if c != "text"]
    spans = repeated_spans(docs).select(F.col("doc_id").alias("_doc"), F.col("code").alias("_code"), "spans")
    text = F.col("text").cast("string")
    boxed = docs.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("row"), F.col("doc_id").cast("long").alias("_key"), F.xxhash64(text).alias("_hash"), text.alias("text"))
    joined = boxed.join(spans, (F.col("_key") == F.col("_doc")) & (F.col("_hash") == F.col("_code")), "left").select("row", "text", "spans")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts, spans = b.column(1), b.column(2)
            kept: list[pa.Array] = []
            totals, gone, gone_words = (np.zeros(b.num_rows, np.int64) for _ in range(3))
            for lo, found in _chunks(texts.fill_null("")):
                hi = lo + len(found.first)
                part = texts.slice(lo, hi - lo)
                totals[lo:hi] = found.last - found.first
                named = spans.slice(lo, hi - lo)
                marked = np.flatnonzero(named.is_valid().to_numpy(zero_copy_only=False))
                if len(marked):
                    out = part.to_pylist()
                    for t in marked.tolist():
                        first, last = int(found.first[t]), int(found.last[t])
                        mark = np.zeros(last - first, bool)
                        for s in named[t].as_py():
                            mark[s >> 32 : s & 0xFFFFFFFF] = True
                        cuts = np.append(found.start[first:last], found.offsets[t + 1]).tolist()
                        gone[lo + t] = mark.sum()
                        gone_words[lo + t] = np.diff(found.word[first : last + 1])[mark].sum()
                        out[t] = b"".join(found.data[cuts[k] : cuts[k + 1]].tobytes() for k in np.flatnonzero(~mark).tolist()).decode()
                    part = pa.array(out, pa.string())
                kept.append(part)
            text = pa.concat_arrays(kept) if kept else texts
            yield pa.RecordBatch.from_arrays([b.column(0), text, pa.array(totals), pa.array(gone), pa.array(gone_words)], names=["row", "text", *ADDED])

    long = T.LongType()
    return joined.mapInArrow(run, T.StructType([joined.schema["row"], joined.schema["text"], *[T.StructField(c, long) for c in ADDED]]))
