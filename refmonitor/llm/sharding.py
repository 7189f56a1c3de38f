"""Proportional stratified interleaving into shards, from DataFrame functions only.

Rows of each stratum are shuffled by a seeded hash and ranked exactly; row r of n gets the fractional rank
(r - 1/2) / n; the whole table is ordered by fractional rank and cut into equal runs, so every shard holds every
stratum in proportion. No window ever sees a whole stratum: the hash is cut into equal-width slices, slices are
counted, and an exact rank is the count of all earlier slices plus a running count inside one slice. The windows over
slice counts, and those over all slices of the table, have a row for every ROWS_PER_SLICE rows.

Defined cases: null stratum is a stratum of its own; null text has no bytes and no crc; equal ids and repeated rows are
rows like any other (ties fall to id, crc, size), and very long texts weigh one row; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import materialize

ROWS_PER_SLICE = 20_000


def _slice_count(rows: int) -> int:
    return max(1, math.ceil(rows / ROWS_PER_SLICE))


def _ranked(df: DataFrame, strata: list[str], slot: Column, order: list[Column], times: Column, rank: str, total: str) -> DataFrame:
    """Exact 0-based rank in each stratum by (slot, order) of the first of each row's copies, and the stratum's copies. slot must agree with order."""
    cut = df.withColumn("_slice", slot)
    keys = [*strata, "_slice"]
    counts = cut.groupBy(*keys).agg(F.sum(times).alias("_n"))
    whole = W.partitionBy(*strata) if strata else W.partitionBy()
    counts = counts.select(
        *[F.col(k).alias(f"_{k}") for k in keys],
        (F.sum("_n").over(whole.orderBy("_slice")) - F.col("_n")).alias("_before"),
        F.sum("_n").over(whole).alias(total),
    )
    same = F.lit(True)
    for k in keys:
        same = same & F.col(k).eqNullSafe(F.col(f"_{k}"))
    joined = cut.join(counts, same, "inner")
    at = F.sum(times).over(W.partitionBy(*keys).orderBy(*order).rowsBetween(W.unboundedPreceding, 0)) - times
    return joined.withColumn(rank, (F.col("_before") + at).cast("long")).drop("_slice", "_before", *[f"_{k}" for k in keys])


def interleave(docs: DataFrame, shards: int = 40, seed: int = 17, stratum: str = "source") -> DataFrame:
    """One row per document: doc_id, size, text_crc32, stratum, position, shard, slot.

    size is the text's UTF-8 bytes plus 16. Shard row counts differ by one at most.
    """
    text = F.col("text")
    base = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.col(stratum).cast("string").alias("stratum"),
        (F.coalesce(F.octet_length(text), F.lit(0)) + 16).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
    )
    # rows alike share a hash: they are one row with a number of copies, whose ranks follow one another
    base = base.groupBy("doc_id", "stratum", "size", "text_crc32").agg(F.count(F.lit(1)).alias("_times"))
    base = materialize(base.withColumn("_u", F.xxhash64(F.lit(seed), "doc_id", "text_crc32")), "interleave")
    rows = base.agg(F.sum("_times")).first()[0] or 0
    slices = _slice_count(rows)
    ties = [F.col("doc_id"), F.col("text_crc32")]
    # the unsigned top 31 bits order like the unsigned hash, so slices of equal width follow the order by (_top, _u)
    base = base.withColumn("_top", F.shiftrightunsigned("_u", 33))
    width = math.ceil((1 << 31) / slices)
    ranked = _ranked(base, ["stratum"], F.floor(F.col("_top") / width).cast("int"), [F.col("_top"), F.col("_u"), *ties, F.col("size")], F.col("_times"), "_rank", "_in_stratum")
    ranked = ranked.withColumn("_rank", F.explode(F.sequence(F.col("_rank"), F.col("_rank") + F.col("_times") - 1)))
    ranked = ranked.withColumn("_at", (F.col("_rank") + 0.5) / F.col("_in_stratum"))
    placed = _ranked(ranked, [], F.floor(F.col("_at") * slices).cast("int"), [F.col("_at"), F.col("stratum").asc_nulls_last(), F.col("_u"), *ties], F.lit(1).cast("long"), "position", "_rows")
    shard = F.expr(f"int((position * {shards}) div _rows)")
    return placed.select(
        "doc_id", "size", "text_crc32", "stratum", "position", shard.alias("shard"),
        F.expr(f"position - ((int((position * {shards}) div _rows) * _rows + {shards} - 1) div {shards})").cast("long").alias("slot"),
    )
