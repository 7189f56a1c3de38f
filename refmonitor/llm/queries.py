"""Queries over the corpus tables, one for each operator, under the fixed result contracts."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import minhash, mixing, mixlm, packing, pieces, quality, sharding, spans, tokenfile, vectors
from .common import load, materialize


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    scored = materialize(quality.with_signals(docs).select("doc_id", "signals"), "quality-signals")
    judged = quality.judge(scored, quality.fit(scored))
    return judged.select("doc_id", *[f"signals.{c}" for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")], "base_failed", "kept", "posterior")


def op8_piece_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from refmonitor import _tokenizer_assets

    return pieces.count_pieces(load(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op2_token_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    from refmonitor import _tokenizer_assets

    return tokenfile.round_trip(load(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), end_id=2)


def op3_embedding_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.near_vectors(load(spark, sf_dir, "embeddings"), cosine=0.93)


def op4_sentence_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = spans.dedup(load(spark, sf_dir, "documents").select("doc_id", "text"))
    return cut.select("doc_id", "n_units", "removed_units", "removed_words", "text")


def op5_pivotal_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(load(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", "target", F.col("taken").cast("long").alias("taken"), "copies")


def op6_minhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(load(spark, sf_dir, "documents"), k=4, percent=80)


def op7_context_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixlm.score(load(spark, sf_dir, "documents"), fold=5, held=1)


def op9_bestfit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(load(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def op10_stratified_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = sharding.interleave(load(spark, sf_dir, "documents"), shards=40)
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_quality_rules": op1_quality_rules,
        "op2_token_file": op2_token_file,
        "op8_piece_counts": op8_piece_counts,
        "op3_embedding_links": op3_embedding_links,
        "op4_sentence_spans": op4_sentence_spans,
        "op5_pivotal_mixing": op5_pivotal_mixing,
        "op6_minhash_dedup": op6_minhash_dedup,
        "op7_context_mixing": op7_context_mixing,
        "op9_bestfit_packing": op9_bestfit_packing,
        "op10_stratified_shards": op10_stratified_shards,
        "pipeline": pipeline,
    }


_REACH = """reach(n, c) as (select id, id from nodes union select e.b, r.c from reach r join edges e on r.n = e.a),
comp as (select n, min(c) as c from reach group by n)"""

#: Brute force over all pairs of a label.
_OP3 = f"""with recursive v as (select vec_id as id, label, cast(embedding as double[]) as e from embeddings where label is not null
and embedding is not null and len(embedding) > 0 and list_dot_product(cast(embedding as double[]), cast(embedding as double[])) > 0),
edges as (select x.id as a, y.id as b from v x join v y on x.label = y.label and x.id <> y.id and len(x.e) = len(y.e)
where list_dot_product(x.e, y.e) / sqrt(list_dot_product(x.e, x.e)) / sqrt(list_dot_product(y.e, y.e)) >= 0.93),
nodes as (select vec_id as id from embeddings), {_REACH}
select vec_id, (select count(*) from edges where a = vec_id) as n_links, c as component_id, vec_id = c as kept from embeddings join comp on n = vec_id"""

#: Word lists, distinct shingles of four words, shared shingles of pairs that share one, links, reachability.
_OP6 = f"""with recursive w as (select doc_id as id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ',
'abcdefghijklmnopqrstuvwxyz'), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') as w from documents),
sets as (select id, unnest(case when len(w) = 0 then [] when len(w) < 4 then [array_to_string(w, ' ')]
else list_distinct(list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i:i + 3], ' '))) end) as s from w),
size as (select id, count(*) as n from sets group by id),
shared as (select x.id as a, y.id as b, count(*) as n from sets x join sets y on x.s = y.s and x.id <> y.id group by x.id, y.id),
edges as (select a, b from shared join size p on p.id = a join size q on q.id = b where 100 * shared.n >= 80 * (p.n + q.n - shared.n)),
nodes as (select doc_id as id from documents), {_REACH}
select doc_id, coalesce(size.n, 0) as n_shingles, c as component_id, doc_id = c as kept from documents join comp on comp.n = doc_id left join size on size.id = doc_id"""


def oracle_sql() -> dict[str, str]:
    """The rest is not SQL: learned models, file formats, random rounding, 32-bit checksums. See the tests."""
    return {"op3_embedding_links": _OP3, "op6_minhash_dedup": _OP6}
