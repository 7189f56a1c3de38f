"""Corrective operations, synthesized from the ledger."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .catalog import GAINED, LOST, ConstraintGraph, Inclusion
from .frames import all_null, anti, semi
from .operations import Delete, InsertRows, Member, Update


def cascade_delete(c: Inclusion, lost: DataFrame) -> Delete:
    """Delete the source rows that hold a lost value."""
    return Delete(c.source, Member(c.source_attrs, lost.select(*[F.col(x).alias(y) for x, y in zip(c.target_attrs, c.source_attrs, strict=True)])))


def cascade_nullify(c: Inclusion, lost: DataFrame, graph: ConstraintGraph) -> Update:
    """Set the source attributes of those rows to null, with the references that overlap them if so declared."""
    schema = graph.catalog[c.source].schema
    columns = {a: F.lit(None).cast(schema[a].dataType) for a in graph.null_columns(c)}
    return Update(c.source, columns, cascade_delete(c, lost).where)


def missing_targets(ctx, c: Inclusion) -> DataFrame:
    """Gained values that no target row has, under the target's column names.

    With the lost-set at hand, gained and lost values are known to be missing and only the others are looked up.
    """
    names = list(zip(c.source_attrs, c.target_attrs, strict=True))
    gained = ctx.ledger.lookup(GAINED, c.source, c.source_attrs).where(~all_null(c.source_attrs)).select(*[F.col(y).alias(x) for y, x in names])
    target, lost = ctx.state[c.target], ctx.ledger.lookup(LOST, c.target, c.target_attrs)
    if lost is None or not ctx.options.use_lost:
        return anti(gained, c.target_attrs, target)
    return semi(gained, c.target_attrs, lost).union(anti(anti(gained, c.target_attrs, lost), c.target_attrs, target))


def missing_as_printed(ctx, c: Inclusion) -> DataFrame:
    """The printed shortcut, which keeps the looked-up values that were found: for comparison only."""
    names = list(zip(c.source_attrs, c.target_attrs, strict=True))
    gained = ctx.ledger.lookup(GAINED, c.source, c.source_attrs).select(*[F.col(y).alias(x) for y, x in names])
    lost = ctx.ledger.lookup(LOST, c.target, c.target_attrs)
    return semi(gained, c.target_attrs, lost).union(semi(anti(gained, c.target_attrs, lost), c.target_attrs, ctx.state[c.target]))


def supply_targets(ctx, c: Inclusion, missing: DataFrame) -> InsertRows:
    provider = ctx.options.providers.get(c.name) or ctx.options.providers.get(c.target)
    if provider is None:
        raise LookupError(f"no provider for {c.name}")
    return InsertRows(c.target, provider.rows(missing, ctx.catalog[c.target], ctx.state[c.target]))


def lost_values(ctx, c: Inclusion) -> DataFrame:
    return ctx.ledger.lookup(LOST, c.target, c.target_attrs)
