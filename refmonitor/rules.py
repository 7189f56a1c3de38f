"""Other classes of constraints under the same monitor: what a class has to say, and two that say it.

A rule blocks. It narrows a user operation by sparing or dropping rows, and judges a corrective operation as a whole.
Rules may read the ledger and the state of the session, which the monitor keeps as for inclusions.
"""

from __future__ import annotations

from abc import ABC, abstractmethod
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .catalog import DesignError
from .dml import Change
from .frames import all_null, anti, distinct_values, semi
from .operations import HIT


class Rule(ABC):
    """A constraint of another class."""

    name: str

    @abstractmethod
    def check(self, catalog) -> None:
        """Raise DesignError if the rule does not fit the relations."""

    @abstractmethod
    def violations(self, state: dict[str, DataFrame]) -> DataFrame:
        """The rows that break it."""

    @abstractmethod
    def offenders(self, ctx, change: Change) -> DataFrame | None:
        """The new rows or images that would break it; None if the change cannot."""

    @abstractmethod
    def narrow(self, ctx, change: Change) -> Change:
        """The change without these."""


@dataclass(frozen=True)
class RowRule(Rule):
    """Every row of a relation meets a condition on its own columns; an unknown condition is met."""

    relation: str
    condition: str
    name: str = ""

    def __post_init__(self) -> None:
        if not self.name:
            object.__setattr__(self, "name", f"{self.relation}: {self.condition}")

    def check(self, catalog) -> None:
        if self.relation not in catalog.by_name:
            raise DesignError(f"{self.name}: unknown relation")

    def _broken(self, df: DataFrame) -> DataFrame:
        return df.where(~F.coalesce(F.expr(self.condition), F.lit(True)))

    def violations(self, state: dict[str, DataFrame]) -> DataFrame:
        return self._broken(state[self.relation])

    def offenders(self, ctx, change: Change) -> DataFrame | None:
        return None if change.rel != self.relation or change.kind == "delete" else self._broken(change.images())

    def narrow(self, ctx, change: Change) -> Change:
        if change.rel != self.relation or change.kind == "delete":
            return change
        met = F.coalesce(F.expr(self.condition), F.lit(True))
        if change.kind == "insert":
            return replace(change, rows=change.rows.where(met))
        # the condition on a row's image, as a column of the row
        images = change.base.withColumn("__row", F.struct(*change.before.columns)).withColumns(change.set)
        judged = images.withColumn(HIT, F.col(HIT) & met).select("__row.*", HIT)
        return replace(change, base=judged, condition=None, reads=None)


@dataclass(frozen=True)
class Exclusion(Rule):
    """No value of left[left_attrs] occurs in right[right_attrs]; rows with nothing but nulls there are free."""

    left: str
    left_attrs: tuple[str, ...]
    right: str
    right_attrs: tuple[str, ...]
    name: str = ""

    def __post_init__(self) -> None:
        if not self.name:
            object.__setattr__(self, "name", f"{self.left}[{','.join(self.left_attrs)}] apart from {self.right}[{','.join(self.right_attrs)}]")

    def check(self, catalog) -> None:
        for rel, attrs in ((self.left, self.left_attrs), (self.right, self.right_attrs)):
            if rel not in catalog.by_name or not set(attrs) <= set(catalog[rel].schema.names):
                raise DesignError(f"{self.name}: unknown relation or columns")
        if self.left == self.right or len(self.left_attrs) != len(self.right_attrs):
            raise DesignError(f"{self.name}: two relations and equally many columns are needed")

    def _sides(self, rel: str) -> tuple[tuple[str, ...], str, tuple[str, ...]] | None:
        sides = {self.left: (self.left_attrs, self.right, self.right_attrs), self.right: (self.right_attrs, self.left, self.left_attrs)}
        return sides.get(rel)

    def violations(self, state: dict[str, DataFrame]) -> DataFrame:
        return semi(state[self.left], self.left_attrs, state[self.right], self.right_attrs)

    def offenders(self, ctx, change: Change) -> DataFrame | None:
        sides = self._sides(change.rel)
        if sides is None or change.kind == "delete" or not change.touches(sides[0]):
            return None
        own, other, theirs = sides
        return semi(change.images().where(~all_null(own)), own, ctx.state[other], theirs)

    def narrow(self, ctx, change: Change) -> Change:
        bad = self.offenders(ctx, change)
        if bad is None:
            return change
        own, other, theirs = self._sides(change.rel)
        if change.kind == "insert":
            return replace(change, rows=anti(change.rows, own, ctx.state[other], theirs))
        return change.sparing(own, distinct_values(bad, own), new=True)
