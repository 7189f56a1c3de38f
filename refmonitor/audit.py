"""Whole-state checks: the basis of every session, and the oracle of the tests."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .catalog import Catalog, Inclusion
from .frames import all_null, anti, distinct_values, semi


def violations(state: dict[str, DataFrame], c: Inclusion) -> DataFrame:
    """The source rows without a target."""
    source = state[c.source]
    return anti(source.where(~all_null(c.source_attrs)) if c.is_reference else source, c.source_attrs, state[c.target], c.target_attrs)


def audit(state: dict[str, DataFrame], catalog: Catalog) -> DataFrame:
    """(constraint, violations): one anti-join for each constraint; rules of other classes count their rows."""
    broken = [(c.name, violations(state, c)) for c in catalog.constraints] + [(r.name, r.violations(state)) for r in catalog.rules]
    parts = [df.agg(F.count(F.lit(1)).alias("violations")).select(F.lit(name).alias("constraint"), "violations") for name, df in broken]
    return reduce(DataFrame.unionByName, parts)


def is_consistent(state: dict[str, DataFrame], catalog: Catalog) -> bool:
    return audit(state, catalog).where("violations > 0").isEmpty()


def key_duplicates(df: DataFrame, key: tuple[str, ...]) -> DataFrame:
    """Key values that occur more than once, with their number of rows."""
    return df.groupBy(*key).agg(F.count(F.lit(1)).alias("n")).where("n > 1")


def key_audit(state: dict[str, DataFrame], catalog: Catalog) -> DataFrame:
    """(relation, duplicates, sample): key values that occur more than once, and one of them as JSON."""
    parts = []
    for scheme in catalog.relations:
        twice = key_duplicates(state[scheme.name], scheme.primary_key)
        found = twice.agg(F.count(F.lit(1)).alias("duplicates"), F.min(F.to_json(F.struct(*scheme.primary_key))).alias("sample"))
        parts.append(found.select(F.lit(scheme.name).alias("relation"), "duplicates", "sample"))
    return reduce(DataFrame.unionByName, parts)


def lemma_report(session, c: Inclusion) -> DataFrame:
    """One row: how the dangling source values relate to the ledger's sets.

    dangling_not_in_union must be 0 always; lost_not_dangling too; dangling_not_lost is 0 if gains are blocked, and
    dangling_not_gained is 0 if losses are.
    """
    y = c.source_attrs
    held = distinct_values(session.state[c.source].where(~all_null(y)), y)
    dangling = anti(held, y, session.state[c.target], c.target_attrs)
    lost = session.ledger.lookup("LOST", c.target, c.target_attrs)
    gained = session.ledger.lookup("GAINED", c.source, y)
    none = held.limit(0)
    lost = none if lost is None else lost.toDF(*y)
    gained = none if gained is None else gained

    def n(df: DataFrame, name: str) -> DataFrame:
        return df.agg(F.count(F.lit(1)).alias(name))

    cells = [
        n(dangling, "dangling"),
        n(anti(anti(dangling, y, lost, null_safe=True), y, gained, null_safe=True), "dangling_not_in_union"),
        n(anti(semi(held, y, lost), y, dangling, null_safe=True), "lost_not_dangling"),
        n(anti(dangling, y, lost, null_safe=True), "dangling_not_lost"),
        n(anti(dangling, y, gained, null_safe=True), "dangling_not_gained"),
    ]
    return reduce(DataFrame.crossJoin, cells)


def inclusion_profile(source: DataFrame, source_attrs: tuple[str, ...], target: DataFrame, target_attrs: tuple[str, ...]) -> DataFrame:
    """One row: distinct source values, and how many of them the target has."""
    held = distinct_values(source.where(~all_null(source_attrs)), source_attrs)
    there = distinct_values(target, target_attrs).withColumn("__there", F.lit(1))
    on = reduce(lambda a, b: a & b, [held[y] == there[x] for y, x in zip(source_attrs, target_attrs, strict=True)])
    return held.join(there, on, "left").agg(F.count(F.lit(1)).alias("n_values"), F.count("__there").alias("n_covered"))
