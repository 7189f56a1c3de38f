"""The ledger: small sets of values that disappeared from a target or appeared in a source during a session."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .catalog import KNOWN, LOST, Catalog, EntryKey, required_entries
from .dml import Change, presence_diff
from .frames import all_null, anti, distinct_values, empty_values, semi


@dataclass(frozen=True)
class LedgerEntry:
    kind: str
    rel: str
    attrs: tuple[str, ...]
    values: DataFrame

    def replace(self, values: DataFrame) -> LedgerEntry:
        return LedgerEntry(self.kind, self.rel, self.attrs, values)

    def apply(self, change: Change, precision: str = "exact", uniform: bool = False, support: str = "aggregate", holders: list[tuple[DataFrame, tuple[str, ...]]] | None = None) -> LedgerEntry:
        """The entry after a narrowed operation on its relation.

        holders, if given, restricts newly lost values to those that one of these sources holds.
        """
        if change.rel != self.rel or not change.touches(self.attrs):
            return self
        some = ~all_null(self.attrs)
        if change.kind == "insert" and self.kind == LOST:
            return self.replace(anti(self.values, self.attrs, change.rows, self.attrs, null_safe=True))
        if change.kind == "insert" and self.kind == KNOWN:
            return self.replace(self.values.union(distinct_values(change.rows.where(some), self.attrs)).distinct())
        vanish, appear = presence_diff(change, self.attrs, uniform, support)
        if self.kind == LOST:
            if holders is not None:
                vanish = semi(vanish, self.attrs, held_values(holders, self.attrs))
            lost = self.values.union(vanish).distinct()
            return self.replace(lost if change.kind == "delete" else anti(lost, self.attrs, change.images(), self.attrs, null_safe=True))
        if self.kind == KNOWN:
            kept = anti(self.values, self.attrs, vanish, self.attrs, null_safe=True)
            return self.replace(kept if change.kind == "delete" else kept.union(distinct_values(change.images().where(some), self.attrs)).distinct())
        if change.kind == "update" and precision == "as_published":
            gone = anti(distinct_values(change.hits().where(some), self.attrs), self.attrs, change.others(), self.attrs, null_safe=True)
            came = anti(distinct_values(change.images().where(some), self.attrs), self.attrs, change.others(), self.attrs, null_safe=True)
            return self.replace(anti(self.values, self.attrs, gone, self.attrs, null_safe=True).union(came).distinct())
        kept = self.values if change.kind == "insert" else anti(self.values, self.attrs, vanish, self.attrs, null_safe=True)
        return self.replace(kept if change.kind == "delete" else kept.union(appear).distinct())


def held_values(holders: list[tuple[DataFrame, tuple[str, ...]]], names: tuple[str, ...]) -> DataFrame:
    """The values that any of some sources holds, under the target's names."""
    first, *rest = [df.select(*[F.col(y).alias(x) for y, x in zip(attrs, names, strict=True)]) for df, attrs in holders]
    for df in rest:
        first = first.union(df)
    return first


class Ledger:
    """Entries keyed by (kind, relation, attributes); constraints that share a side share the entry."""

    def __init__(self, entries: dict[EntryKey, LedgerEntry]) -> None:
        self.entries = entries

    @classmethod
    def for_catalog(cls, catalog: Catalog, state: dict[str, DataFrame], known: bool = True, accelerate: bool = True) -> Ledger:
        keys: set[EntryKey] = set()
        for c in catalog.constraints:
            keys |= {k for k, why in required_entries(c, known).items() if accelerate or why == "required"}
        return cls({k: LedgerEntry(*k, empty_values(state[k[1]].sparkSession, state[k[1]], k[2])) for k in sorted(keys)})

    def lookup(self, kind: str, rel: str, attrs: tuple[str, ...]) -> DataFrame | None:
        entry = self.entries.get((kind, rel, attrs))
        return None if entry is None else entry.values

    def with_entry(self, entry: LedgerEntry) -> Ledger:
        return Ledger({**self.entries, (entry.kind, entry.rel, entry.attrs): entry})

    def prune(self, rel: str, attrs: tuple[str, ...], holders: list[tuple[DataFrame, tuple[str, ...]]]) -> Ledger:
        """Drop the lost values that no source row holds any more."""
        entry = self.entries[(LOST, rel, attrs)]
        return self.with_entry(entry.replace(semi(entry.values, attrs, held_values(holders, attrs))))


def replay_lost(states: list[DataFrame], attrs: tuple[str, ...]) -> DataFrame:
    """By definition: values that some earlier state had and the current one has not."""
    ever = distinct_values(states[0], attrs)
    for s in states[1:-1]:
        ever = ever.union(distinct_values(s, attrs))
    return anti(ever.distinct().where(~all_null(attrs)), attrs, states[-1], attrs, null_safe=True)


def replay_gained(states: list[DataFrame], attrs: tuple[str, ...]) -> DataFrame:
    """By definition: values that the current state has and some earlier one had not."""
    always = distinct_values(states[0], attrs)
    for s in states[1:-1]:
        always = semi(always, attrs, s, attrs, null_safe=True)
    return anti(distinct_values(states[-1], attrs).where(~all_null(attrs)), attrs, always, attrs, null_safe=True)


def fold_session(changes: DataFrame, attrs: tuple[str, ...]) -> DataFrame:
    """Both sets of a whole session in one shuffle: changes has (seq, attrs..., delta), and seq 0 for the start state.

    delta is +1 or -1 per row change. A value's running count tells whether it was ever present, ever absent, and is
    present at the end. Returns attrs and the booleans lost and gained.
    """
    steps = changes.groupBy(*attrs, "seq").agg(F.sum("delta").alias("delta"))
    running = steps.withColumn("n", F.sum("delta").over(W.partitionBy(*attrs).orderBy("seq").rowsBetween(W.unboundedPreceding, 0)))
    ends = running.groupBy(*attrs).agg(F.max("n").alias("most"), F.min("n").alias("least"), F.min("seq").alias("first"), F.max_by("n", "seq").alias("last"))
    return ends.select(*attrs, ((F.col("most") > 0) & (F.col("last") == 0)).alias("lost"), ((F.col("last") > 0) & ((F.col("least") <= 0) | (F.col("first") > 0))).alias("gained"))
