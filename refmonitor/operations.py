"""Operations a session can submit, and their qualifications."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .catalog import RelationScheme
from .frames import local_rows

HIT = "__hit"


class OperationError(ValueError):
    """An operation that the analysis refuses."""


class Qualification:
    """A condition given as SQL text or as a Column. A row for which it is unknown is not hit."""

    def __init__(self, expr: str | Column | bool = True) -> None:
        self.expr = expr

    def column(self) -> Column:
        return F.expr(self.expr) if isinstance(self.expr, str) else self.expr if isinstance(self.expr, Column) else F.lit(bool(self.expr))

    def hit(self) -> Column:
        return F.coalesce(self.column(), F.lit(False))

    def _condition(self, df: DataFrame):
        """The analysed condition, as Catalyst has it."""
        plan = df.filter(self.column())._jdf.queryExecution().analyzed()
        return plan.condition() if plan.getClass().getSimpleName() == "Filter" else None

    def references(self, df: DataFrame) -> frozenset[str] | None:
        """Names of the columns it reads; None if it also reads other relations."""
        cond = self._condition(df)
        if cond is None:
            return None
        jvm = df.sparkSession._jvm
        if jvm.org.apache.spark.sql.catalyst.expressions.SubqueryExpression.hasSubquery(cond):
            return None
        found, names = cond.references().iterator(), set()
        while found.hasNext():
            names.add(found.next().name())
        return frozenset(names)

    def deterministic(self, df: DataFrame) -> bool:
        cond = self._condition(df)
        return cond is None or cond.deterministic()

    def as_value_list(self, df: DataFrame, attr: str) -> list[str] | None:
        """SQL texts of the constants c1, c2, ... if it says attr = c1 or attr = c2 or ...; else None.

        The attribute must stand bare: under a cast, several of its values may equal one constant. A constant is any
        foldable expression, kept as Catalyst's own text of it, so dates, decimals and casts keep their meaning.
        """
        cond = self._condition(df)

        def kind(e) -> str:
            return e.getClass().getSimpleName()

        def ours(e) -> bool:
            return kind(e) == "AttributeReference" and e.name() == attr

        def constant(e) -> str:
            if not e.foldable() or not e.deterministic():
                raise LookupError
            return e.sql()

        def walk(e) -> list[str]:
            if kind(e) == "Or":
                return walk(e.left()) + walk(e.right())
            if kind(e) == "EqualTo":
                for a, b in ((e.left(), e.right()), (e.right(), e.left())):
                    if ours(a):
                        return [constant(b)]
            if kind(e) == "In" and ours(e.value()):
                values, each = [], e.list().iterator()
                while each.hasNext():
                    values.append(constant(each.next()))
                return values
            raise LookupError

        try:
            return None if cond is None else walk(cond)
        except LookupError:
            return None

    def value_rows(self, df: DataFrame, attr: str) -> DataFrame | None:
        """The listed constants as distinct rows of one column named and typed like the attribute; None if it is no list."""
        listed = self.as_value_list(df, attr)
        if listed is None:
            return None
        values = F.array(*[F.expr(v).cast(df.schema[attr].dataType) for v in listed])
        return df.sparkSession.range(1).select(F.explode(values).alias(attr)).where(F.col(attr).isNotNull()).distinct()


@dataclass(frozen=True)
class Member:
    """The qualification of a corrective operation: the row's attributes are in a value set."""

    attrs: tuple[str, ...]
    values: DataFrame  # columns named like attrs


def _qualified(where: str | Column | Qualification | Member) -> Qualification | Member:
    return where if isinstance(where, (Qualification, Member)) else Qualification(where)


@dataclass(frozen=True)
class InsertRows:
    """Insert rows: a DataFrame, or tuples in the order of the relation's columns."""

    rel: str
    rows: DataFrame | list[tuple]
    positional: bool = False  # match the columns of a DataFrame by place

    def frame(self, spark: SparkSession, scheme: RelationScheme) -> DataFrame:
        if isinstance(self.rows, DataFrame):
            rows = self.rows.toDF(*scheme.schema.names) if self.positional else self.rows
            return rows.select(*[F.col(f.name).cast(f.dataType).alias(f.name) for f in scheme.schema])
        return local_rows(spark, [tuple(r) for r in self.rows], scheme.schema)


@dataclass(frozen=True)
class Delete:
    rel: str
    where: str | Column | Qualification | Member

    def __post_init__(self) -> None:
        object.__setattr__(self, "where", _qualified(self.where))


@dataclass(frozen=True)
class Update:
    """Right sides read the state before the update."""

    rel: str
    set: dict[str, Column | str]
    where: str | Column | Qualification | Member = True

    def __post_init__(self) -> None:
        object.__setattr__(self, "where", _qualified(self.where))
        object.__setattr__(self, "set", {a: F.expr(e) if isinstance(e, str) else e for a, e in self.set.items()})


@dataclass(frozen=True)
class SelectInto:
    """Store a query's result in the session under a name."""

    name: str
    query: DataFrame


@dataclass(frozen=True)
class DeleteReturning:
    """Delete, and store the values that the deleted rows had in some columns."""

    rel: str
    where: str | Column | Qualification
    columns: tuple[str, ...]
    into: str = field(default="returned")

    def as_delete(self) -> Delete:
        return Delete(self.rel, self.where)


Operation = InsertRows | Delete | Update | SelectInto | DeleteReturning


def project_change(op: Update, attrs: tuple[str, ...]) -> list[Column]:
    """The new values of some attributes of an updated row, under the attributes' names."""
    return [op.set.get(a, F.col(a)).alias(a) for a in attrs]


def reject_key_update(op: Update, scheme: RelationScheme) -> None:
    if touched := set(op.set) & set(scheme.primary_key):
        raise OperationError(f"{op.rel}: an update may not change key columns {sorted(touched)}")
    if unknown := set(op.set) - set(scheme.schema.names):
        raise OperationError(f"{op.rel}: unknown columns {sorted(unknown)}")


def analyze(op: Operation, df: DataFrame, scheme: RelationScheme) -> None:
    """Checks that precede any work: key columns, and determinism, since a plan may run more than once."""
    if isinstance(op, Update):
        reject_key_update(op, scheme)
        probe = df.select(*project_change(op, tuple(op.set)))._jdf.queryExecution().analyzed()
        if not probe.deterministic():
            raise OperationError(f"{op.rel}: the change list is not deterministic")
    if isinstance(op, (Update, Delete)) and isinstance(op.where, Qualification) and not op.where.deterministic(df):
        raise OperationError(f"{op.rel}: the qualification is not deterministic")
