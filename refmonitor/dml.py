"""What an operation does to a relation, and how the presence of values changes with it."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .catalog import RelationScheme
from .fd import closure
from .frames import ValueSet, all_null, anti, distinct_values, semi, size_estimate
from .operations import HIT, Delete, Member, Qualification, Update


@dataclass(frozen=True)
class Change:
    """A narrowed operation bound to the state before it.

    A delete or update flags the rows it hits; an insert carries its rows. Everything that follows (the new state, the
    ledger, the tests) reads this one plan, so nothing is decided twice. Rows are spared by values: all values spared
    on the same attributes are one set, joined once, however many rounds and constraints they come from.
    """

    rel: str
    kind: str  # insert, delete, update
    before: DataFrame
    base: DataFrame | None = None  # flagged rows before anything is spared
    set: dict[str, Column] | None = None
    rows: DataFrame | None = None
    condition: Column | None = None  # the bare qualification: it reaches the scan while nothing is spared
    member: Member | None = None
    reads: frozenset[str] | None = None  # the attributes that decide which rows are hit; None if not known
    spared: tuple[tuple[tuple[str, ...], bool, DataFrame], ...] = ()  # (attributes, by new values, values)

    @property
    def flagged(self) -> DataFrame:
        out = self.base
        for k, (attrs, new, values) in enumerate(self.spared):
            out = self._marked(out, k, attrs, new, values)
        return out

    def _marked(self, base: DataFrame, k: int, attrs: tuple[str, ...], new: bool, values: DataFrame) -> DataFrame:
        """Take back the hits on rows whose values are in a set."""
        named = values.select(*[F.col(a).alias(f"__b{i}") for i, a in enumerate(attrs)]).distinct().withColumn("__blocked", F.lit(True))
        on = F.lit(True)
        for i, a in enumerate(attrs):
            on = on & (self.set.get(a, F.col(a)) if new else F.col(a)).eqNullSafe(F.col(f"__b{i}"))
        joined = base.join(named, on, "left").withColumn(HIT, F.col(HIT) & F.col("__blocked").isNull())
        return joined.select(*self.before.columns, HIT)

    def touches(self, attrs: tuple[str, ...]) -> bool:
        return self.kind != "update" or bool(set(self.set) & set(attrs))

    def hits(self) -> DataFrame:
        if not self.spared:
            if self.condition is not None:
                return self.before.where(self.condition)
            if self.member is not None:
                return semi(self.before, self.member.attrs, self.member.values)
        return self.flagged.where(F.col(HIT)).drop(HIT)

    def others(self) -> DataFrame:
        if self.member is not None and not self.spared:
            return anti(self.before, self.member.attrs, self.member.values)
        return self.flagged.where(~F.col(HIT)).drop(HIT)

    def images(self) -> DataFrame:
        """The rows as they will be: new rows, or hit rows after the change list."""
        return self.rows if self.kind == "insert" else self.hits().withColumns(self.set)

    def after(self) -> DataFrame:
        if self.kind == "insert":
            return self.before.unionByName(self.rows)
        if self.kind == "delete":
            return self.others()
        return self.flagged.withColumns({a: F.when(F.col(HIT), e).otherwise(F.col(a)) for a, e in self.set.items()}).drop(HIT)

    def sparing(self, attrs: tuple[str, ...], values: DataFrame, new: bool = False) -> Change:
        """The same change without the hit rows whose values (new values, with new) are in a set."""
        values, rest = values.select(*attrs), []
        for entry in self.spared:
            if entry[:2] == (attrs, new):
                values = entry[2].unionByName(values)
            else:
                rest.append(entry)
        reads = None if self.reads is None or new else self.reads | set(attrs)
        return replace(self, spared=(*rest, (attrs, new, values)), reads=reads)

    def decided_by(self, attrs: tuple[str, ...], scheme: RelationScheme, fds: bool = True) -> bool:
        """Whether all rows with one value of some attributes are hit, or none is."""
        if set(scheme.primary_key) <= set(attrs):
            return True
        return fds and self.reads is not None and self.reads <= closure(attrs, scheme.dependencies())


def bind(op: Delete | Update, before: DataFrame) -> Change:
    """Evaluate a qualification once, as a flag."""
    plain = isinstance(op.where, Qualification)
    flagged = before.withColumn(HIT, op.where.hit()) if plain else _flag_members(op.where, before)
    kind, changes = ("update", op.set) if isinstance(op, Update) else ("delete", None)
    reads = op.where.references(before) if plain else frozenset(op.where.attrs)
    return Change(op.rel, kind, before, flagged, changes, condition=op.where.column() if plain else None, member=None if plain else op.where, reads=reads)


def _flag_members(member: Member, before: DataFrame) -> DataFrame:
    listed = member.values.select(*[F.col(a).alias(f"__m{i}") for i, a in enumerate(member.attrs)]).distinct().withColumn("__in", F.lit(True))
    on = F.lit(True)
    for i, a in enumerate(member.attrs):
        on = on & (F.col(a) == F.col(f"__m{i}"))
    return before.join(listed, on, "left").withColumn(HIT, F.col("__in").isNotNull()).select(*before.columns, HIT)


#: Relations of at least so many bytes, by the optimizer's estimate, are restricted to touched values before they are grouped.
TOUCHED_FROM = 256 << 20


def _restricted(change: Change, attrs: tuple[str, ...], touched: DataFrame) -> DataFrame:
    """The flagged rows that hold a touched value: of a small relation all of them, which costs no job of its own."""
    thin = change.flagged
    if size_estimate(change.before.select(*attrs)) < TOUCHED_FROM:
        return thin
    return semi(thin, attrs, ValueSet(touched.distinct(), attrs).df, null_safe=True)


def presence_diff(change: Change, attrs: tuple[str, ...], uniform: bool = False, support: str = "aggregate") -> tuple[DataFrame, DataFrame]:
    """(vanished, appeared): the values whose presence in the relation flips.

    One aggregation counts each touched value before and after; of a large relation only the rows that hold a touched
    value are grouped. With uniform, no value has both hit and other rows, so
    a delete needs no look at the rest. support='antijoin' is the literal form, kept for comparison.
    """
    some = ~all_null(attrs)
    nothing = change.before.select(*attrs).limit(0)
    if not change.touches(attrs):
        return nothing, nothing
    if change.kind == "insert":
        new = distinct_values(change.rows.where(some), attrs)
        return nothing, anti(new, attrs, change.before, attrs, null_safe=True)
    if change.kind == "delete":
        if uniform:
            return distinct_values(change.hits().where(some), attrs), nothing
        if support == "antijoin":
            return anti(distinct_values(change.hits().where(some), attrs), attrs, change.others(), attrs, null_safe=True), nothing
        near = _restricted(change, attrs, change.hits().where(some).select(*attrs))
        gone = near.where(some).groupBy(*attrs).agg(F.bool_and(HIT).alias("__gone"))
        return gone.where("__gone").drop("__gone"), nothing
    if support == "antijoin":
        after = distinct_values(change.after(), attrs)
        old, new = distinct_values(change.hits().where(some), attrs), distinct_values(change.images().where(some), attrs)
        return anti(old, attrs, after, attrs, null_safe=True), anti(new, attrs, change.before, attrs, null_safe=True)
    new = [change.set.get(a, F.col(a)).alias(a) for a in attrs]
    was = F.struct(*[F.col(a).alias(a) for a in attrs], F.lit(1).alias("__b"), (~F.col(HIT)).cast("int").alias("__a"))
    becomes = F.struct(*new, F.lit(0).alias("__b"), F.lit(1).alias("__a"))
    touched = change.hits().select(*attrs).unionByName(change.images().select(*attrs))
    # every hit row holds a touched value, so the restriction keeps them and their images
    moves = _restricted(change, attrs, touched).select(F.explode(F.when(F.col(HIT), F.array(was, becomes)).otherwise(F.array(was))).alias("__m")).select("__m.*")
    counts = moves.where(some).groupBy(*attrs).agg(F.sum("__b").alias("__b"), F.sum("__a").alias("__a"))
    return counts.where("__b > 0 and __a = 0").select(*attrs), counts.where("__b = 0 and __a > 0").select(*attrs)


def delete_returning(df: DataFrame, where: Qualification, columns: tuple[str, ...]) -> tuple[DataFrame, DataFrame]:
    """(remaining rows, values removed) from one flagged plan."""
    flagged = df.withColumn(HIT, where.hit())
    return flagged.where(~F.col(HIT)).drop(HIT), flagged.where(F.col(HIT)).select(*columns).distinct()
