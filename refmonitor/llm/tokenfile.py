"""Token ids in a compact binary file: frequency-ranked, byte-aligned variable-length coding with separate controls.

A file is a table of self-contained blocks in ascending document order. A block holds its documents' ids and lengths,
a dictionary that lists its token ids from the most to the least frequent, and the ranks of its tokens: two bits for
each rank in the control bytes (its length in bytes less one, four ranks a byte), and the rank's low bytes in the data
bytes. Decoding is a table lookup: a control byte selects a row of a 256 x 16 mask that places the data bytes.

Blocks are written by Spark's own committer into a folder that all executors see, so a lost executor's blocks are
written again and never twice. A task holds one block's tokens, never a partition's.

Defined cases: null text is encoded as empty (the end id alone); null ids come first; repeated rows are rows of their
own, equal ids in order of text; a text longer than a block makes a block of its own; an empty table is an empty file.
"""

from __future__ import annotations

import os
import re
import uuid
import zlib
from array import array
from collections.abc import Callable, Iterator
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import shared_dir

BLOCK_TOKENS = 1 << 20
MEMO = 2_000_000
#: Fixed value: the public pre-token pattern of the byte-level vocabularies, for letters and digits of USUAL characters.
PRE_TOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?[^\W\d_]+| ?\d+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+"
#: Characters on which all regular-expression engines agree; texts with others go to the tokenizer whole.
USUAL = r"\t\n\r\x20-\x7e\xa1-\xa9\xab\xac\xae-\xb1\xb4\xb6-\xb8\xbb\xbf-ɏΑ-ΡΣ-ώА-я‐-‧‰-⁞"

_BYTES = np.arange(256)
_RARE = ((_BYTES < 32) & ~np.isin(_BYTES, (9, 10, 13))) | (_BYTES == 127) | (_BYTES == 0xC2) | (_BYTES > 0xC9)

#: MASK[c] tells which of 4 x 4 little-endian bytes are stored for the control byte c.
_CODES = (np.arange(256)[:, None] >> np.array([0, 2, 4, 6])) & 3
MASK = (np.arange(4)[None, None, :] <= _CODES[:, :, None]).reshape(256, 16)


def encode_ranks(ranks: np.ndarray) -> tuple[bytes, bytes]:
    """Control bytes and data bytes of unsigned 32-bit values."""
    padded = np.zeros(-(-len(ranks) // 4) * 4, dtype="<u4")
    padded[: len(ranks)] = ranks
    code = ((padded > 0xFF).astype(np.uint8) + (padded > 0xFFFF) + (padded > 0xFFFFFF)).reshape(-1, 4)
    control = (code[:, 0] | code[:, 1] << 2 | code[:, 2] << 4 | code[:, 3] << 6).astype(np.uint8)
    return control.tobytes(), padded.view(np.uint8).reshape(-1, 16)[MASK[control]].tobytes()


def decode_ranks(control: bytes, data: bytes, n: int) -> np.ndarray:
    mask = MASK[np.frombuffer(control, np.uint8)]
    out = np.zeros(mask.shape, np.uint8)
    out[mask] = np.frombuffer(data, np.uint8)
    return out.reshape(-1).view("<u4")[:n]


_U = np.uint64
_BASE = _U(0x9E3779B97F4A7C15)
_powers = np.ones(1, np.uint64)


def _power(n: int) -> np.ndarray:
    global _powers
    if len(_powers) < n:
        grown = np.full(max(n, 2 * len(_powers)), _BASE, np.uint64)
        grown[0] = 1
        _powers = np.cumprod(grown)
    return _powers


def _digests(data: np.ndarray, starts: np.ndarray, end: int, step: int = 1 << 20) -> np.ndarray:
    """Digests of the units that begin at starts and reach to the next start: a 64-bit hash, and bytes and their sum to check it."""
    out = np.empty((len(starts), 2), np.uint64)
    edges = np.append(starts, end)
    i = 0
    while i < len(starts):
        j = max(i + 1, int(np.searchsorted(edges, edges[i] + step)) - 1)
        first = edges[i:j] - edges[i]
        sizes = np.diff(edges[i : j + 1])
        place = np.arange(edges[j] - edges[i], dtype=np.int32) - np.repeat(first.astype(np.int32), sizes)
        letters = data[edges[i] : edges[j]].astype(np.uint64) + _U(1)
        h = np.add.reduceat(letters * _power(int(sizes.max()))[place], first) + sizes.astype(np.uint64)
        out[i:j, 0] = (h ^ (h >> _U(29))) * _U(0xBF58476D1CE4E5B9) ^ (h >> _U(32))
        out[i:j, 1] = np.add.reduceat(letters, first) << _U(32) | sizes.astype(np.uint64)
        i = j
    return out


class _Clash(Exception):
    """Two units share half a digest: the texts at hand are encoded whole."""


class TextEncoder:
    """The tokenizers library behind a bounded memo of units; whole batches of UTF-8 are cut and joined as arrays.

    A text is cut before single blanks, where a pre-token always starts (runs of white space with a blank inside are
    the exception: such texts go to the tokenizer whole). Only units whose digest is new are encoded, each distinct
    pre-token of them once.
    """

    def __init__(self, path: str, memo: int = MEMO) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.whole = re.compile("|".join([f"[^{USUAL}]", r"\s (?:\s|\Z)", r" \Z", *map(re.escape, added)])).search
        self.added = [a.encode() for a in added]
        self.split = re.compile(PRE_TOKEN).findall
        self.limit = memo
        self.parts: dict[str, bytes] = {}
        self._forget()

    def _forget(self) -> None:
        self.known = np.zeros(0, np.uint64)  # sorted first halves of digests
        self.check = np.zeros(0, np.uint64)  # their second halves
        self.slot = np.zeros(0, np.int64)
        self.offset = np.zeros(1, np.int64)  # of each slot in the pool
        self.pool = np.zeros(0, "<u4")

    def _solve(self, units: list[str]) -> list[bytes]:
        split = [self._parts(u) for u in units]
        if len(self.parts) > self.limit * 3 // 10:
            self.parts.clear()
        new = list(set(chain.from_iterable(split)).difference(self.parts))
        for at in range(0, len(new), 4096):
            some = new[at : at + 4096]
            for p, e in zip(some, self.tokenizer.encode_batch_fast(some, add_special_tokens=False), strict=True):
                self.parts[p] = array("I", e.ids).tobytes()
        get = self.parts.__getitem__
        return [get(p[0]) if len(p) == 1 else b"".join(map(get, p)) for p in split]

    def _parts(self, u: str) -> list[str]:
        """The pre-tokens of a unit; a blank and letters, with or without one stop mark, need no pattern."""
        if u[:1] == " ":
            if u[1:].isalpha():
                return [u]
            if u[-1] in ".,!?;:" and u[1:-1].isalpha():
                return [u[:-1], u[-1]]
        return self.split(u)

    def _slots(self, digests: np.ndarray, read: Callable[[np.ndarray], list[str]]) -> np.ndarray:
        """The pool slot of every digest, after encoding the new ones; read gives the units at some places."""
        codes, distinct = pd.factorize(digests[:, 0])
        order = np.argsort(distinct)
        place = np.empty(len(distinct), np.int64)
        first = np.empty(len(distinct), np.int64)
        first[codes[::-1]] = np.arange(len(codes))[::-1]
        if (digests[first[codes], 1] != digests[:, 1]).any():
            raise _Clash
        if len(self.known) + len(distinct) > self.limit:
            self._forget()
        ordered, at = distinct[order], np.searchsorted(self.known, distinct[order])
        hit = np.zeros(len(order), bool)
        inside = at < len(self.known)
        hit[inside] = self.known[at[inside]] == ordered[inside]
        place[order[hit]] = self.slot[at[hit]]
        if (self.check[at[hit]] != digests[first[order[hit]], 1]).any():
            raise _Clash
        lost = order[~hit]
        if len(lost):
            solved = self._solve(read(first[lost]))
            place[lost] = np.arange(len(lost)) + len(self.offset) - 1
            self.offset = np.concatenate((self.offset, self.offset[-1] + np.cumsum([len(x) // 4 for x in solved])))
            self.pool = np.concatenate((self.pool, np.frombuffer(b"".join(solved), "<u4")))
            self.known = np.insert(self.known, at[~hit], ordered[~hit])
            self.check = np.insert(self.check, at[~hit], digests[first[lost], 1])
            self.slot = np.insert(self.slot, at[~hit], place[lost])
        return place[codes]

    def _odd(self, texts: pa.Array, data: np.ndarray, raw: bytes, offsets: np.ndarray) -> np.ndarray:
        """Texts that must be encoded whole. Bytes that could make a text so are found at once, the pattern decides."""
        edge = np.flatnonzero(data == 32)
        after = np.append(data, 32)[edge + 1]
        before = np.insert(data[:-1], 0, 0)[edge]
        last = np.zeros(len(data) + 1, bool)
        last[offsets[1:]] = True
        blank_after = (after == 32) | ((after >= 9) & (after <= 13)) | last[edge + 1]
        doubtful = edge[blank_after & ((before == 32) | ((before >= 9) & (before <= 13)) | last[edge + 1])]
        # below the blank, the delete sign, and all leads but those of U+00C0..U+024F
        rare = np.flatnonzero(_RARE[data])
        hit = np.unique(np.searchsorted(offsets, np.concatenate((doubtful, rare)), side="right") - 1)
        if any(a in raw for a in self.added):
            hit = np.arange(len(texts))
        odd = np.zeros(len(texts), bool)
        for i in hit.tolist():
            odd[i] = self.whole(texts[i].as_py() or "") is not None
        return odd

    def column(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts end to end, ids in each text)."""
        offsets = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
        data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]
        offsets = offsets - offsets[0]
        lengths = np.zeros(len(texts), np.int64)
        filled = np.flatnonzero(np.diff(offsets))
        if not len(filled):
            return np.zeros(0, "<u4"), lengths
        raw = data.tobytes()
        odd = self._odd(texts, data, raw, offsets)
        mark = data == 32
        mark[offsets[filled]] = True
        starts = np.flatnonzero(mark)
        owner = np.searchsorted(offsets[filled], starts, side="right") - 1
        plain = ~odd[filled][owner]
        digests = _digests(data, starts, len(data))
        ends = np.append(starts[1:], len(data))
        chosen = np.flatnonzero(plain)
        s, e = starts[chosen], ends[chosen]
        try:
            slots = self._slots(digests[chosen], lambda at: [raw[x:y].decode() for x, y in zip(s[at].tolist(), e[at].tolist(), strict=True)]) if len(chosen) else np.zeros(0, np.int64)
        except _Clash:
            odd[:], chosen, slots = True, chosen[:0], np.zeros(0, np.int64)
        size = self.offset[slots + 1] - self.offset[slots]
        total = int(size.sum())
        ids = self.pool[np.repeat(self.offset[slots] - (np.cumsum(size) - size), size) + np.arange(total)]
        lengths[filled] = np.bincount(owner[chosen], weights=size, minlength=len(filled)).astype(np.int64)
        if odd.any():
            pieces, at = [], 0
            for i in range(len(texts)):
                if odd[i]:
                    own = np.array(self.tokenizer.encode(texts[i].as_py(), add_special_tokens=False).ids, "<u4")
                    lengths[i] = len(own)
                    pieces.append(own)
                else:
                    pieces.append(ids[at : at + lengths[i]])
                    at += lengths[i]
            ids = np.concatenate(pieces)
        return ids, lengths


_encoders: dict[str, TextEncoder] = {}


def encoder(path: str) -> TextEncoder:
    if path not in _encoders:
        _encoders[path] = TextEncoder(path)
    return _encoders[path]


_BLOCK = "part int, block int, n_tokens long, doc_ids array<bigint>, lengths array<bigint>, dictionary binary, control binary, data binary"
_SCHEMA = pa.schema([("part", pa.int32()), ("block", pa.int32()), ("n_tokens", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("lengths", pa.list_(pa.int64())), ("dictionary", pa.binary()), ("control", pa.binary()), ("data", pa.binary())])


def pack_block(part: int, block: int, doc_ids: list[int | None], lengths: np.ndarray, ids: np.ndarray) -> pa.RecordBatch:
    counts = np.bincount(ids)
    by_rank = np.lexsort((np.arange(len(counts)), -counts))[: np.count_nonzero(counts)]
    rank = np.zeros(len(counts), "<u4")
    rank[by_rank] = np.arange(len(by_rank), dtype="<u4")
    control, data = encode_ranks(rank[ids])
    row = [part, block, len(ids), doc_ids, lengths, by_rank.astype("<u4").tobytes(), control, data]
    return pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip(row, _SCHEMA, strict=True)], schema=_SCHEMA)


def _small(batches: Iterator[pa.RecordBatch], size: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of about so many bytes: the arrays over a slice's units and tokens are many times its text."""
    for b in batches:
        step = max(1, int(b.num_rows * size / max(b.nbytes, 1)))
        for at in range(0, b.num_rows, step):
            yield b.slice(at, step)


def write(docs: DataFrame, path: str, tokenizer: str, end_id: int, block_tokens: int = BLOCK_TOKENS) -> None:
    """Encode every whole text, append end_id, and write blocks in ascending doc_id order below path."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, part, block = encoder(tokenizer), TaskContext.get().partitionId(), 0
        for b in _small(batches):
            ids, lengths = enc.column(b.column(1))
            ends = np.cumsum(lengths)
            ids = np.insert(ids, ends, np.array(end_id, "<u4"))
            ends = ends + np.arange(1, len(ends) + 1)
            doc_ids, i = b.column(0).to_pylist(), 0
            while i < len(doc_ids):
                before = int(ends[i - 1]) if i else 0
                j = max(i + 1, int(np.searchsorted(ends, before + block_tokens, side="right")))
                yield pack_block(part, block, doc_ids[i:j], lengths[i:j] + 1, ids[before : int(ends[j - 1])])
                i, block = j, block + 1

    thin = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    ordered = thin.repartitionByRange(F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), F.col("text").asc_nulls_first())
    ordered.mapInArrow(run, _BLOCK).write.option("compression", "snappy").parquet(path)


def block_ids(row: dict) -> np.ndarray:
    """The token ids of a block."""
    return np.frombuffer(row["dictionary"], "<u4")[decode_ranks(row["control"], row["data"], row["n_tokens"])]


def _starts(spark: SparkSession, path: str) -> DataFrame:
    """Tokens before each block: sums within a part, plus the sums of the parts before it."""
    blocks = spark.read.parquet(path).select("part", "block", "n_tokens")
    parts = blocks.groupBy("part").agg(F.sum("n_tokens").alias("n"))
    before = parts.select("part", (F.sum("n").over(W.partitionBy().orderBy("part")) - F.col("n")).alias("part_start"))
    inside = F.sum("n_tokens").over(W.partitionBy("part").orderBy("block")) - F.col("n_tokens")
    return blocks.withColumn("inside", inside).join(before, "part").select("part", "block", (F.col("inside") + F.col("part_start")).alias("block_start"))


def read(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """Per document, from the file alone: doc_id, start, n_tokens, ids_crc32 (and ids)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                row = b.slice(i, 1).to_pylist()[0]
                ids = block_ids(row)
                lengths = np.array(row["lengths"], np.int64)
                ends = np.cumsum(lengths)
                raw = memoryview(np.ascontiguousarray(ids, "<u4")).cast("B")
                crcs = [zlib.crc32(raw[4 * (e - n) : 4 * e]) for e, n in zip(ends.tolist(), lengths.tolist(), strict=True)]
                n = len(lengths)
                columns = [pa.array([row["part"]] * n, pa.int32()), pa.array([row["block"]] * n, pa.int32()), pa.array(row["doc_ids"], pa.int64()), pa.array(ends - lengths), pa.array(lengths), pa.array(crcs, pa.int64())]
                names = ["part", "block", "doc_id", "inside", "n_tokens", "ids_crc32"]
                if with_ids:
                    columns.append(pa.ListArray.from_arrays(pa.array(np.concatenate(([0], ends)), pa.int32()), pa.array(ids.astype(np.int64))))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(columns, names=names)

    schema = "part int, block int, doc_id long, inside long, n_tokens long, ids_crc32 long" + (", ids array<bigint>" if with_ids else "")
    rows = spark.read.schema(_BLOCK).parquet(path).mapInArrow(run, schema)
    return rows.join(_starts(spark, path), ["part", "block"]).select("doc_id", (F.col("block_start") + F.col("inside")).alias("start"), "n_tokens", "ids_crc32", *["ids"] * with_ids)


def round_trip(docs: DataFrame, tokenizer: str, end_id: int = 2) -> DataFrame:
    """Write the documents to a new file in the shared folder and read them back."""
    spark = docs.sparkSession
    path = f"{shared_dir(spark)}/tokens-{uuid.uuid4().hex}"
    write(docs, path, tokenizer, end_id)
    return read(spark, path)
