"""Conflict-constrained best-fit packing of documents into bins of a fixed capacity.

Documents are dealt by a hash into groups of bounded size, and each group is packed by itself, largest piece first. A
piece goes to the open bin with the smallest sufficient residual that holds no piece of the same duplicate cluster and
fewer than source_limit pieces of its source. Bins are kept by residual: a bitmap of occupied residuals gives the
successor, and for every residual, cluster and source plane there is a bitmap over bins, so that the compatible bins
of a residual are two bit operations away and the successor search goes on until one is found.

A text longer than the capacity is cut: whole bins first, its remainder is packed like any other piece. Nothing is
dropped.

Defined cases: null text has size 1 (its end mark); null source is a source; null or repeated ids are rows of their
own (two rows with one text are one cluster and never share a bin); an empty table gives an empty result; extra columns
are ignored.
"""

from __future__ import annotations

import math
from collections import defaultdict

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import count_words, lower_ascii, materialize

CAPACITY, SOURCE_LIMIT, GROUP_ROWS = 2048, 8, 16_000


class Packer:
    """The open bins of one group."""

    def __init__(self, capacity: int, source_limit: int) -> None:
        self.capacity, self.limit = capacity, source_limit
        self.bins = 0
        self.fill: list[int] = []
        self.occupied = 0  # bit r: some bin has residual r
        self.at: dict[int, int] = defaultdict(int)  # residual -> bins
        self.cluster: dict[int, int] = defaultdict(int)  # cluster -> bins that hold it
        self.source: dict[str | None, list[int]] = defaultdict(lambda: [0] * source_limit)  # plane k: bins with k + 1 pieces of it

    def place(self, size: int, cluster: int, source: str | None) -> tuple[int, int]:
        """(bin, offset) of a piece."""
        barred = self.cluster[cluster] | self.source[source][-1]
        left, r = self.occupied >> size, size
        while left:
            r += (left & -left).bit_length() - 1
            fit = self.at[r] & ~barred
            if fit:
                bit = fit & -fit
                self._leave(r, bit)
                return self._enter(bit.bit_length() - 1, bit, size, cluster, source)
            left = self.occupied >> (r + 1)
            r += 1
        self.bins += 1
        self.fill.append(0)
        return self._enter(self.bins - 1, 1 << (self.bins - 1), size, cluster, source)

    def _leave(self, residual: int, bit: int) -> None:
        self.at[residual] &= ~bit
        if not self.at[residual]:
            self.occupied &= ~(1 << residual)

    def _enter(self, number: int, bit: int, size: int, cluster: int, source: str | None) -> tuple[int, int]:
        offset = self.fill[number]
        self.fill[number] = offset + size
        residual = self.capacity - offset - size
        if residual:
            self.at[residual] |= bit
            self.occupied |= 1 << residual
        self.cluster[cluster] |= bit
        planes = self.source[source]
        for k in range(self.limit):
            if not planes[k] & bit:
                planes[k] |= bit
                break
        return number, offset


def pack_rows(rows: pd.DataFrame, capacity: int, source_limit: int) -> pd.DataFrame:
    """Pack one group's pieces (doc_id, piece, size, cluster, source), in a fixed order."""
    rows = rows.sort_values(["size", "cluster", "doc_id", "piece"], ascending=[False, True, True, True], kind="stable", na_position="last")
    packer = Packer(capacity, source_limit)
    placed = [packer.place(n, c, s) for n, c, s in zip(rows["size"].tolist(), rows["cluster"].tolist(), rows["source"].tolist(), strict=True)]
    rows = rows.assign(bin=[p[0] for p in placed], offset=[p[1] for p in placed])
    rows["bin_fill"] = rows["bin"].map(pd.Series(packer.fill, dtype="int64")) if len(rows) else 0
    return rows


def pack(docs: DataFrame, capacity: int = CAPACITY, source_limit: int = SOURCE_LIMIT, group_rows: int = GROUP_ROWS) -> DataFrame:
    """One row per piece: doc_id, piece, start, size, source, cluster, bin_id, offset, bin_fill.

    start is the piece's first token in its document, offset its place in the bin. A document's size is its words plus
    one end mark. bin_id is group * 2**32 + the bin's number in the group.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    base = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"),
        (count_words(text) + 1).alias("n"), F.xxhash64(lower_ascii(text)).alias("cluster"),
    )
    # rows alike are one row with a number, so that they are dealt apart
    base = materialize(base.groupBy("doc_id", "source", "n", "cluster").agg(F.count(F.lit(1)).alias("times")), "pack-sizes")
    # pieces by the capacity: documents' own counts say how many groups keep each within its rows
    pieces = base.agg(F.sum(F.ceil(F.col("n") / capacity) * F.col("times"))).first()[0] or 0
    groups = max(1, math.ceil(pieces / group_rows))
    base = base.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("times"))))
    parts = base.select("*", F.explode(F.sequence(F.lit(0), F.expr(f"(n - 1) div {capacity}"))).alias("piece"))
    parts = parts.select(
        "doc_id", F.col("piece").cast("long").alias("piece"), (F.col("piece") * capacity).cast("long").alias("start"),
        F.least(F.lit(capacity), F.col("n") - F.col("piece") * capacity).cast("long").alias("size"), "source", "cluster",
        F.pmod(F.xxhash64("doc_id", "cluster", "piece", "copy", F.lit(3)), F.lit(groups)).cast("long").alias("group"),
    )

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        group = int(rows["group"].iloc[0])
        out = pack_rows(rows.astype({"doc_id": "Int64"}), capacity, source_limit)
        out["bin_id"] = (group << 32) + out["bin"].astype("int64")
        return out[["doc_id", "piece", "start", "size", "source", "cluster", "bin_id", "offset", "bin_fill"]]

    return parts.groupBy("group").applyInPandas(run, "doc_id long, piece long, start long, size long, source string, cluster long, bin_id long, offset long, bin_fill long")
