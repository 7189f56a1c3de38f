"""Count-only Viterbi over a unigram vocabulary: how many pieces a text has, without the pieces.

An Aho-Corasick automaton enumerates the vocabulary matches of a text; a dynamic programme carries the best score and
the piece count of every prefix. Ties fall as in the public unigram tokenizers: candidates for one end arrive longest
first and only a strictly better score replaces. A character without a piece of its own costs the unknown score and as
many pieces as it has UTF-8 bytes (byte fallback).

Scores must be whole numbers, else ValueError, so sums are exact in doubles and a text may be cut where no piece can cross: before a
run of word marks, and around characters that occur in no piece. Equal units are solved once per worker while they fit
a bounded memo; forgetting changes the time only.

Defined cases: null text counts as empty; empty text has no pieces; very long texts and very long units are solved
whole; repeated rows and null ids are rows like any other; extra columns are ignored; an empty table gives an empty
result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MARK = "▁"
MEMO = 400_000


class PieceCounter:
    def __init__(self, pieces: list[tuple[str, float]], memo: int = MEMO) -> None:
        import ahocorasick

        if any(s != int(s) for _, s in pieces):
            raise ValueError("scores must be whole numbers: sums are exact then, and equal scores are ties")
        self.scores = dict(pieces)
        self.unknown = min(s for _, s in pieces) - 10.0
        self.automaton = ahocorasick.Automaton()
        for piece, score in pieces:
            self.automaton.add_word(piece, (len(piece), float(score)))
        self.automaton.make_automaton()
        self.single = frozenset(p for p in self.scores if len(p) == 1)
        known = {c for p in self.scores for c in p}
        if any(MARK in p.lstrip(MARK) for p in self.scores):
            raise ValueError("a piece with an inner word mark crosses units")
        # a unit: word marks and what follows them, up to the next mark or a character of no piece
        barrier = "".join(re.escape(c) for c in "\n\t\r" if c not in known)
        self.split = re.compile(f"{MARK}*[^{MARK}{barrier}]+|{MARK}+|[{barrier}]" if barrier else f"{MARK}*[^{MARK}]+|{MARK}+").findall
        self.memo: dict[str, int] = {}
        self.limit = memo

    def unit(self, text: str) -> int:
        """Pieces of the best segmentation of one unit."""
        n = len(text)
        best: list[float | None] = [None] * (n + 1)
        count = [0] * (n + 1)
        best[0] = 0.0
        if self.single.issuperset(text):
            for end, (length, score) in self.automaton.iter(text):
                start = end + 1 - length
                new = best[start] + score
                old = best[end + 1]
                if old is None or new > old:
                    best[end + 1], count[end + 1] = new, count[start] + 1
            return count[n]
        matches: dict[int, list[tuple[int, float]]] = {}
        for end, (length, score) in self.automaton.iter(text):
            matches.setdefault(end + 1, []).append((end + 1 - length, score))
        for end in range(1, n + 1):
            found = [(s, x, 1) for s, x in matches.get(end, ())]
            if text[end - 1] not in self.single:
                found.append((end - 1, self.unknown, len(text[end - 1].encode("utf-8", "surrogatepass"))))
            for start, score, pieces in found:
                if best[start] is not None and (best[end] is None or best[start] + score > best[end]):
                    best[end], count[end] = best[start] + score, count[start] + pieces
        return count[n]

    def text(self, text: str | None) -> int:
        if not text:
            return 0
        units = self.split(MARK + text.replace(" ", MARK))
        memo = self.memo
        try:
            return sum(map(memo.__getitem__, units))
        except KeyError:
            pass
        for u in units:
            if u not in memo:
                if len(memo) >= self.limit:
                    memo.clear()
                    return self._slow(units)
                memo[u] = self.unit(u)
        return sum(map(memo.__getitem__, units))

    def _slow(self, units: list[str]) -> int:
        own: dict[str, int] = {}
        for u in units:
            if u not in own:
                own[u] = self.unit(u)
        return sum(map(own.__getitem__, units))


def read_pieces(model_file: str) -> list[tuple[str, float]]:
    """Text pieces and scores of a public vocabulary file; byte, control and unknown pieces are left out."""
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=model_file)
    return [(m.id_to_piece(i), m.get_score(i)) for i in range(m.get_piece_size()) if not (m.is_byte(i) or m.is_control(i) or m.is_unknown(i))]


_counters: dict[str, PieceCounter] = {}


def counter(model_file: str) -> PieceCounter:
    if model_file not in _counters:
        _counters[model_file] = PieceCounter(read_pieces(model_file))
    return _counters[model_file]


def count_pieces(docs: DataFrame, model_file: str) -> DataFrame:
    """doc_id, n_chars, n_pieces: one narrow pass, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counted = counter(model_file)
        for b in batches:
            n = [counted.text(t.as_py()) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(n, pa.int64())], names=["doc_id", "n_chars", "n_pieces"])

    thin = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.coalesce(F.length("text"), F.lit(0)).cast("long").alias("n_chars"))
    return thin.mapInArrow(run, "doc_id long, n_chars long, n_pieces long")
