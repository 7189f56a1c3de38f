"""Mixing sources to target weights by pivotal dependent rounding, from DataFrame functions only.

A document of a source with target t and size S gets t / S copies: the whole part for certain, the fraction by
dependent rounding. Two fractional documents exchange expected *words*: one gains d / size, the other loses
d' / size, in a random direction whose odds keep both expectations, until one of them is 0 or 1. So the sum of
words stays at the target exactly while anything is left to exchange. Rounding runs in leaves of bounded length;
each leaf leaves one unresolved document at most, and these meet in a reduction tree of bounded fan-in.

Every group draws from a hash of its own source and number, so what one leaf does tells nothing of another.

Defined cases: null text has size 0 and takes no words; null source is a source (last by code point); rows alike in
doc_id, source and size are rounded as one document and share its copies evenly; null ids are ids; very long texts
count as any other; an empty table gives an empty result; extra columns are ignored. The running sums over sources are
the one window that a single task does; it has a row for each source.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import count_words, materialize

FAN_IN = 128
CAP = 3
#: One rounding step. a: the carried document (k, p, s; p null at the start) and the keys rounded up. x: the next one.
_GAIN = "least((1 - a.p) * a.s, x.p * x.s)"
_LOSS = "least(a.p * a.s, (1 - x.p) * x.s)"
_LUCK = "(shiftrightunsigned(xxhash64({seed}, a.k, a.s, x.k, x.s), 11) + 0.5D) / 9007199254740992D"
_MOVED = f"(case when {_LUCK} * ({_GAIN} + {_LOSS}) < {_LOSS} then {_GAIN} else -({_LOSS}) end)"
_STEP = (
    "aggregate(array(struct({moved} as d)), a, (z, m) -> aggregate(array(struct(a.p + m.d / a.s as p, x.p - m.d / x.s as q)), a, (y, r) -> "
    "named_struct("
    "'k', case when r.q > 1e-9 and r.q < 1 - 1e-9 then x.k when r.p > 1e-9 and r.p < 1 - 1e-9 then a.k end,"
    "'p', case when r.q > 1e-9 and r.q < 1 - 1e-9 then r.q when r.p > 1e-9 and r.p < 1 - 1e-9 then r.p end,"
    "'s', case when r.q > 1e-9 and r.q < 1 - 1e-9 then x.s when r.p > 1e-9 and r.p < 1 - 1e-9 then a.s end,"
    "'up', concat(a.up, filter(array(case when r.p >= 1 - 1e-9 then a.k end, case when r.q >= 1 - 1e-9 then x.k end), k -> k is not null)))))"
)
_START = "named_struct('k', cast(null as bigint), 'p', cast(null as double), 's', cast(null as double), 'up', cast(array() as array<bigint>))"
_FIRST = "named_struct('k', x.k, 'p', x.p, 's', x.s, 'up', a.up)"


def _round(items: str, seed: str) -> str:
    """SQL that folds an array of (s, k, p), largest first, into the carried document and the keys rounded up.

    seed is SQL too: it names the group, so that groups of equal documents draw apart.
    """
    step = _STEP.format(moved=_MOVED.format(seed=seed))
    return f"aggregate({items}, {_START}, (a, x) -> case when a.p is null then {_FIRST} else {step} end)"


def source_targets(sizes: DataFrame, cap: float = CAP) -> DataFrame:
    """(source, source_size, rows) -> with weight and target. Weights 1, 2, 3 repeat in code-point order, null last.

    The excess over cap times a source's size is shared again by weight until no source is above: the sources whose
    cap is reached are a prefix in the order of cap per weight, found by running sums. The table has a row per source.
    """
    one = W.partitionBy()
    named = sizes.withColumn("weight", ((F.row_number().over(one.orderBy(F.col("source").asc_nulls_last())) - 1) % 3 + 1).cast("double"))
    named = named.withColumn("_cap", F.col("source_size") * float(cap)).withColumn("_ratio", F.col("_cap") / F.col("weight"))
    run = one.orderBy("_ratio", F.col("source").asc_nulls_last()).rowsBetween(W.unboundedPreceding, -1)
    total, weights = F.sum(F.col("source_size").cast("double")).over(one), F.sum("weight").over(one)
    level = (total - F.coalesce(F.sum("_cap").over(run), F.lit(0.0))) / (weights - F.coalesce(F.sum("weight").over(run), F.lit(0.0)))
    flagged = named.withColumn("_full", F.col("_ratio") <= level).withColumn("_total", total).withColumn("_weights", weights)
    spent = F.sum(F.when(F.col("_full"), F.col("_cap")).otherwise(0.0)).over(one)
    used = F.sum(F.when(F.col("_full"), F.col("weight")).otherwise(0.0)).over(one)
    share = F.try_divide(F.col("_total") - spent, F.col("_weights") - used) * F.col("weight")
    return flagged.withColumn("target", F.when(F.col("_full"), F.col("_cap")).otherwise(share)).select("source", "source_size", "rows", "weight", "target")


def mix(docs: DataFrame, seed: int = 29, cap: int = CAP) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, rate, copies, taken."""
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), count_words(F.col("text")).alias("size"))
    # rows alike in all three are one document that is there `times` times, so that no leaf grows with repeated rows
    base = materialize(base.groupBy("doc_id", "source", "size").agg(F.count(F.lit(1)).alias("times")), "mix-sizes")
    sizes = base.groupBy("source").agg(F.sum(F.col("size") * F.col("times")).alias("source_size"), F.count(F.lit(1)).alias("rows"))
    plan = materialize(source_targets(sizes, cap).withColumn("rate", F.coalesce(F.try_divide(F.col("target"), F.col("source_size")), F.lit(0.0))), "mix-plan")
    most = plan.agg(F.max("rows")).first()[0] or 0

    left, right = base.alias("b"), plan.alias("t")
    wanted = F.col("t.rate") * F.col("b.times")
    rows = left.join(right, F.col("b.source").eqNullSafe(F.col("t.source"))).select(
        "b.doc_id", "b.source", "b.size", "b.times", "t.source_size", "t.target", "t.rate",
        F.floor(wanted).cast("long").alias("whole"), (wanted - F.floor(wanted)).alias("part"),
        F.pmod(F.xxhash64(F.lit(seed), "b.doc_id", "b.size"), F.ceil(F.col("t.rows") / FAN_IN)).cast("long").alias("leaf"),
    )
    open_row = (F.col("size") > 0) & (F.col("part") > 1e-9) & (F.col("part") < 1 - 1e-9)
    settled = rows.where(~open_row).select("doc_id", "source", "size", "times", "source_size", "target", "rate", (F.col("whole") + (F.col("part") >= 1 - 1e-9).cast("int")).alias("copies"))

    constant = ["source_size", "target", "rate"]
    leaves = rows.where(open_row).groupBy("source", "leaf").agg(
        F.sort_array(F.collect_list(F.struct("size", "doc_id", "times", "whole", "part")), asc=False).alias("docs"), *[F.first(c).alias(c) for c in constant]
    )
    items = "transform(docs, (d, i) -> named_struct('k', cast(i as bigint), 'p', d.part, 's', cast(d.size as double)))"
    leaves = materialize(leaves.withColumn("draws", F.xxhash64(F.lit(seed), F.col("source").isNull(), "source", "leaf")).withColumn("fold", F.expr(_round(items, "draws"))), "mix-leaves")

    carried = leaves.where("fold.p is not null").select("source", "leaf", F.col("leaf").alias("node"), F.col("fold.p").alias("p"), F.col("fold.s").alias("s"))
    won, width, level = [], math.ceil(most / FAN_IN), 0
    while True:
        level += 1
        width = math.ceil(width / FAN_IN)
        carried = carried.withColumn("node", F.expr(f"node div {FAN_IN}"))
        # a leaf's hash already mixes its rows; the tree below only needs leaf numbers as keys
        folded = carried.groupBy("source", "node").agg(F.sort_array(F.collect_list(F.struct("s", F.col("leaf").alias("k"), "p")), asc=False).alias("items"))
        folded = folded.withColumn("draws", F.xxhash64(F.lit(seed + level), F.col("source").isNull(), "source", "node")).withColumn("fold", F.expr(_round("items", "draws")))
        if width > 1:
            folded = materialize(folded.select("source", "node", "fold"), "mix-tree")
        won.append(folded.select("source", F.explode("fold.up").alias("leaf")))
        carried = folded.where("fold.p is not null").select("source", F.col("fold.k").alias("leaf"), "node", F.col("fold.p").alias("p"), F.col("fold.s").alias("s"))
        if width <= 1:
            break
    luck = F.expr(f"(shiftrightunsigned(xxhash64({seed}, source, leaf), 11) + 0.5D) / 9007199254740992D")
    winners = carried.where(luck < F.col("p")).select("source", "leaf")
    for w in won:
        winners = winners.unionAll(w)
    winners = winners.select(F.col("source").alias("_source"), F.col("leaf").alias("_leaf"), F.lit(True).alias("_won"))
    decided = leaves.join(winners, F.col("source").eqNullSafe(F.col("_source")) & (F.col("leaf") == F.col("_leaf")), "left")
    opened = decided.select("source", "source_size", "target", "rate", "fold", "_won", F.posexplode("docs").alias("at", "doc"))
    up = F.expr("array_contains(fold.up, cast(at as bigint)) or (coalesce(_won, false) and fold.p is not null and fold.k = at)")
    opened = opened.select(F.col("doc.doc_id").alias("doc_id"), "source", F.col("doc.size").alias("size"), F.col("doc.times").alias("times"), "source_size", "target", "rate", (F.col("doc.whole") + up.cast("int")).alias("copies"))
    # the copies of rows alike are dealt evenly, so none of them gets more than its rate rounded up
    dealt = settled.unionByName(opened).withColumn("_at", F.explode(F.sequence(F.lit(1), F.col("times"))))
    dealt = dealt.withColumn("copies", F.expr("cast(copies div times + if(_at <= copies % times, 1, 0) as int)"))
    return dealt.drop("_at", "times").withColumn("taken", F.col("size") * F.col("copies"))


def resample(docs: DataFrame, seed: int = 29, cap: int = CAP) -> DataFrame:
    """The documents, each as many times as the mix takes it, under their own columns.

    Copies are joined on (doc_id, source, size), so rows that agree in all three share one total number of copies,
    which is dealt among them.
    """
    key = F.struct(F.col("doc_id").cast("long").alias("d"), F.col("source").cast("string").alias("s"), count_words(F.col("text")).alias("n"))
    copies = mix(docs, seed, cap).groupBy(F.struct(F.col("doc_id").alias("d"), F.col("source").alias("s"), F.col("size").alias("n")).alias("_mixed"))
    copies = copies.agg(F.sum("copies").alias("_copies"), F.count(F.lit(1)).alias("_rows"))
    boxed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), key.alias("_key"))
    joined = boxed.join(copies, F.col("_key").eqNullSafe(F.col("_mixed")))
    # equal rows share their copies: the first of them take one more while the total does not divide
    single = joined.where("_rows = 1").select("row", "_copies")
    many = joined.where("_rows > 1").withColumn("_at", F.row_number().over(W.partitionBy("_key").orderBy(F.xxhash64("row"))))
    many = many.select("row", F.expr("_copies div _rows + if(_at <= _copies % _rows, 1, 0)").alias("_copies"))
    return single.unionByName(many).where("_copies > 0").withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies").cast("int")))).select("row.*")
