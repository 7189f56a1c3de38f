"""The corpus pipeline: quality rules, near-duplicate removal, substring removal, mixing, packing.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns of documents.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from refmonitor.llm import minhash, mixing, packing, quality, spans
from refmonitor.llm.common import BLANKS, shared_dir


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose posterior quality is at least one half and that pass the base test.

    Null, empty and blank texts go; null ids, repeated rows and extra columns are carried; an empty table stays empty.
    """
    return quality.keep_good(docs)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group, the one with the smallest id: five words, similarity 0.8.

    Texts without words and rows with a null id stay; rows that share the kept id all stay; extra columns are carried,
    whatever their names; an empty table stays empty.
    """
    return minhash.keep_first(docs, k=5, percent=80)


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the sentences that repeat an earlier span; n_chars follows, and documents emptied by it go.

    Null and short texts and rows with a null id stay as they are; rows alike in doc_id and text are cut alike; extra
    columns are carried, whatever their names; an empty table stays empty.
    """
    cut = spans.cut_rows(docs)
    lost = F.col("removed_units") > 0
    changed = cut.where(~(lost & (F.btrim(F.col("text"), F.lit(BLANKS)) == "")))
    chars = docs.schema["n_chars"].dataType
    columns = {
        "text": F.col("text").cast(docs.schema["text"].dataType),
        "n_chars": F.when(lost, F.length("text").cast(chars)).otherwise(F.col("row.n_chars")),
    }
    return changed.select(*[columns.get(c, F.col(f"row.`{c}`")).alias(c) for c in docs.columns])


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as often as its source's target asks for.

    Null sources are a source; texts without words are there as often as the whole part of their source's rate; rows
    alike share their copies; extra columns are carried; an empty table stays empty.
    """
    return mixing.resample(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row per packed piece: document, piece, place in the document, bin and offset.

    Null and empty texts are their end mark; long texts are cut into pieces of a bin; repeated rows and null ids are
    packed like any other; extra columns are ignored; an empty table gives no row.
    """
    return packing.pack(docs)


STAGES = [
    ("quality rules", quality_stage),
    ("near duplicates", near_duplicate_stage),
    ("substring duplicates", substring_stage),
    ("source mixing", mixing_stage),
    ("best-fit packing", packing_stage),
]

#: Expectation-maximisation, band rounds, random rounding and bin search are not SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    base = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES[:-1]):
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{k}")
        docs = spark.read.parquet(f"{base}/{k}")
    return STAGES[-1][1](spark, docs, sf_dir)
