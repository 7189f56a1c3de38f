"""Declarations: relations, inclusions, references, their policies, and the checks made at design time."""

from __future__ import annotations

import warnings
from dataclasses import dataclass, field, replace
from enum import Enum

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .fd import closure


class DesignError(ValueError):
    """A declaration that the monitor refuses."""


class OnLoss(Enum):
    BLOCK = "block"
    CASCADE = "cascade"
    NULLIFY = "nullify"


class OnGain(Enum):
    BLOCK = "block"
    SUPPLY = "supply"


@dataclass(frozen=True)
class RelationScheme:
    """A relation: its columns, its key, the columns that admit no null, and further functional dependencies."""

    name: str
    schema: T.StructType
    primary_key: tuple[str, ...]
    not_null: tuple[str, ...] = ()
    fds: tuple[tuple[tuple[str, ...], tuple[str, ...]], ...] = ()

    def __post_init__(self) -> None:
        missing = {*self.primary_key, *self.not_null} - set(self.schema.names)
        if missing or not self.primary_key:
            raise DesignError(f"{self.name}: key or not-null columns {sorted(missing)} are not in the schema, or no key is declared")

    @property
    def required(self) -> frozenset[str]:
        return frozenset((*self.primary_key, *self.not_null))

    def dependencies(self) -> list[tuple[tuple[str, ...], tuple[str, ...]]]:
        return [(self.primary_key, tuple(self.schema.names)), *self.fds]

    @classmethod
    def of(cls, name: str, df: DataFrame, *key: str, not_null: tuple[str, ...] = ()) -> RelationScheme:
        return cls(name, df.schema, key, not_null)


@dataclass(frozen=True)
class Inclusion:
    """Every value of source[source_attrs] occurs in target[target_attrs]."""

    source: str
    source_attrs: tuple[str, ...]
    target: str
    target_attrs: tuple[str, ...]
    on_loss: OnLoss | None = None
    on_gain: OnGain | None = None
    timing: str = "deferred"
    name: str = ""

    def __post_init__(self) -> None:
        for side in ("source_attrs", "target_attrs"):
            value = getattr(self, side)
            object.__setattr__(self, side, (value,) if isinstance(value, str) else tuple(value))
        if not self.name:
            object.__setattr__(self, "name", f"{self.source}[{','.join(self.source_attrs)}]->{self.target}[{','.join(self.target_attrs)}]")

    @property
    def is_reference(self) -> bool:
        return False

    @property
    def is_self(self) -> bool:
        return self.source == self.target

    def with_policies(self, on_loss: OnLoss, on_gain: OnGain, **more) -> Inclusion:
        return replace(self, on_loss=on_loss, on_gain=on_gain, **more)


@dataclass(frozen=True)
class Reference(Inclusion):
    """An inclusion in a key, which source rows with entirely null attributes need not obey."""

    overlap: str = "reject"

    @property
    def is_reference(self) -> bool:
        return True


def validate_policies(c: Inclusion) -> None:
    """Both options must be given: two by two for an inclusion, three by two for a reference."""
    if not isinstance(c.on_loss, OnLoss) or not isinstance(c.on_gain, OnGain):
        raise DesignError(f"{c.name}: on_loss and on_gain must both be declared")
    if c.on_loss is OnLoss.NULLIFY and not c.is_reference:
        raise DesignError(f"{c.name}: only a reference can nullify")
    if c.timing not in ("deferred", "immediate"):
        raise DesignError(f"{c.name}: timing is deferred or immediate")


LOST, GAINED, KNOWN = "LOST", "GAINED", "KNOWN"
EntryKey = tuple[str, str, tuple[str, ...]]


def required_entries(c: Inclusion, known: bool = False) -> dict[EntryKey, str]:
    """The ledger entries a constraint needs, and whether they are needed to propagate or only save tests."""
    lost, gained = (LOST, c.target, c.target_attrs), (GAINED, c.source, c.source_attrs)
    out: dict[EntryKey, str] = {}
    if c.on_loss in (OnLoss.CASCADE, OnLoss.NULLIFY):
        out[lost] = "required"
    else:
        out[lost] = "accelerator"
    if c.on_gain is OnGain.SUPPLY:
        out[gained] = "required"
    elif c.on_loss is OnLoss.BLOCK:
        out[gained] = "accelerator"
    if known and c.on_gain is OnGain.BLOCK:
        out[(KNOWN, c.target, c.target_attrs)] = "accelerator"
    return out


@dataclass(frozen=True)
class Catalog:
    relations: tuple[RelationScheme, ...]
    constraints: tuple[Inclusion, ...]
    rules: tuple = ()  # constraints of other classes, see rules.py
    by_name: dict[str, RelationScheme] = field(init=False, compare=False, repr=False)

    def __post_init__(self) -> None:
        object.__setattr__(self, "relations", tuple(self.relations))
        object.__setattr__(self, "constraints", tuple(self.constraints))
        object.__setattr__(self, "by_name", {r.name: r for r in self.relations})
        object.__setattr__(self, "rules", tuple(self.rules))
        for c in self.constraints:
            self._check(c)
        for rule in self.rules:
            rule.check(self)
        ConstraintGraph(self).check_overlaps()

    def __getitem__(self, name: str) -> RelationScheme:
        return self.by_name[name]

    def _check(self, c: Inclusion) -> None:
        validate_policies(c)
        if c.source not in self.by_name or c.target not in self.by_name:
            raise DesignError(f"{c.name}: unknown relation")
        if len(c.source_attrs) != len(c.target_attrs) or not c.source_attrs or len(set(c.source_attrs)) < len(c.source_attrs) or len(set(c.target_attrs)) < len(c.target_attrs):
            raise DesignError(f"{c.name}: attribute lists must be distinct and of equal length")
        source, target = self[c.source], self[c.target]
        for y, x in zip(c.source_attrs, c.target_attrs, strict=True):
            check_types(c.name, source.schema[y].dataType, target.schema[x].dataType)
        if c.is_reference and set(c.target_attrs) != set(target.primary_key):
            raise DesignError(f"{c.name}: the target of a reference must be a key")
        if not c.is_reference and not set(c.source_attrs) <= source.required:
            raise DesignError(f"{c.name}: the source attributes of an inclusion must be declared not null")
        if c.on_loss is OnLoss.NULLIFY:
            check_nullifiable(c, self)

    def on_target(self, rel: str) -> list[Inclusion]:
        return [c for c in self.constraints if c.target == rel]

    def on_source(self, rel: str) -> list[Inclusion]:
        return [c for c in self.constraints if c.source == rel]


_INTEGRAL = (T.ByteType, T.ShortType, T.IntegerType, T.LongType)


def check_types(name: str, y: T.DataType, x: T.DataType) -> None:
    """Equal types, or integral ones that widen; nothing that cannot be ordered and hashed."""
    for t in (y, x):
        if isinstance(t, (T.MapType, T.ArrayType, T.StructType, T.VariantType, T.DayTimeIntervalType, T.YearMonthIntervalType)):
            raise DesignError(f"{name}: {t.simpleString()} cannot be compared in a constraint")
        if isinstance(t, (T.FloatType, T.DoubleType)):
            warnings.warn(f"{name}: floating-point attributes are compared bit by bit up to NaN and zero signs", stacklevel=3)
    if y != x and not (isinstance(y, _INTEGRAL) and isinstance(x, _INTEGRAL)):
        raise DesignError(f"{name}: {y.simpleString()} and {x.simpleString()} differ")


def check_nullifiable(c: Inclusion, catalog: Catalog) -> None:
    """The source attributes must be free of key columns, nullable, and of no inclusion's source."""
    source = catalog[c.source]
    if set(c.source_attrs) & source.required or not all(source.schema[a].nullable for a in c.source_attrs):
        raise DesignError(f"{c.name}: {c.source_attrs} cannot be set to null")
    for other in catalog.on_source(c.source):
        if not other.is_reference and set(other.source_attrs) & set(c.source_attrs):
            raise DesignError(f"{c.name}: nullifying would break {other.name}")


class ConstraintGraph:
    """Edges from source to target relations."""

    def __init__(self, catalog: Catalog) -> None:
        self.catalog = catalog
        self.edges = [(c.source, c.target) for c in catalog.constraints]

    def cyclic(self) -> bool:
        return self.levels() is None

    def levels(self) -> dict[str, int] | None:
        """Longest path from a relation that refers to nothing; None if there is a cycle."""
        level = {r.name: 0 for r in self.catalog.relations}
        for _ in range(len(level) + 1):
            moved = False
            for source, target in self.edges:
                if level[source] < level[target] + 1:
                    level[source], moved = level[target] + 1, True
            if not moved:
                return level
        return None

    def overlaps(self) -> list[tuple[Inclusion, Inclusion]]:
        """Pairs of constraints whose source lists share columns without being equal."""
        cs = self.catalog.constraints
        return [(a, b) for i, a in enumerate(cs) for b in cs[i + 1 :] if a.source == b.source and set(a.source_attrs) & set(b.source_attrs) and set(a.source_attrs) != set(b.source_attrs)]

    def check_overlaps(self) -> None:
        for a, b in self.overlaps():
            for c, other in ((a, b), (b, a)):
                if c.on_loss is OnLoss.NULLIFY and c.is_reference and c.overlap != "closure":
                    raise DesignError(f"{c.name} nullifies columns of {other.name}; declare overlap='closure' to null both")

    def null_columns(self, c: Inclusion) -> tuple[str, ...]:
        """The columns that nullifying c sets: its own, and those of references that overlap them, transitively."""
        columns = set(c.source_attrs)
        if getattr(c, "overlap", "reject") == "closure":
            grown = True
            while grown:
                grown = False
                for other in self.catalog.on_source(c.source):
                    if other.is_reference and set(other.source_attrs) & columns and not set(other.source_attrs) <= columns:
                        columns |= set(other.source_attrs)
                        grown = True
        scheme = self.catalog[c.source]
        if columns & scheme.required:
            raise DesignError(f"{c.name}: nulling {sorted(columns)} would touch columns that admit no null")
        return tuple(a for a in scheme.schema.names if a in columns)


def needs_support_test(references: frozenset[str] | None, attrs: tuple[str, ...], rel: RelationScheme) -> bool:
    """Whether deleting a hit row may leave another row with its value: not if the value decides the qualification.

    references None means that the qualification reads other relations, so nothing is known.
    """
    if set(rel.primary_key) <= set(attrs):
        return False
    return references is None or not references <= closure(attrs, rel.dependencies())


def group_uniform(df: DataFrame, attrs: tuple[str, ...], hit) -> DataFrame:
    """The same on data: one row, true if no value has both hit and other rows."""
    groups = df.groupBy(*attrs).agg(F.bool_and(hit).alias("every"), F.bool_or(hit).alias("some"))
    return groups.agg(F.coalesce(F.bool_and(F.col("every") == F.col("some")), F.lit(True)).alias("uniform"))
