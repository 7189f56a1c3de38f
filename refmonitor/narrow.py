"""Narrowing: a user operation skips exactly the rows that would break a blocking constraint."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .catalog import GAINED, KNOWN, LOST, Inclusion, OnGain, OnLoss
from .dml import Change, presence_diff
from .frames import ValueSet, all_null, anti, distinct_values, semi
from .operations import Qualification

MAX_FIXPOINT_ROUNDS = 1_000


def affects(change: Change, c: Inclusion) -> set[str]:
    """LOSS if the change can remove target values, GAIN if it can add source values."""
    out = set()
    if change.rel == c.target and change.kind in ("delete", "update") and change.touches(c.target_attrs):
        if not (c.is_reference and change.kind == "update"):  # keys are never updated
            out.add("LOSS")
    if change.rel == c.source and change.kind in ("insert", "update") and change.touches(c.source_attrs):
        out.add("GAIN")
    return out


def is_uniform(ctx, change: Change, attrs: tuple[str, ...]) -> bool:
    """Whether the sole-support test may be left out for this delete: a value decides whether its rows are hit.

    Sparing counts: rows spared by other attributes leave their value behind, so these attributes must be decided too.
    """
    return change.kind == "delete" and ctx.options.use_uniformity and change.decided_by(attrs, ctx.catalog[change.rel])


def exempt(c: Inclusion) -> Column:
    """Source rows that a constraint does not speak about."""
    return all_null(c.source_attrs) if c.is_reference else F.lit(False)


def _counted(ctx, c: Inclusion, rows: DataFrame, attrs: tuple[str, ...], bad: DataFrame) -> None:
    """C7: rows that a constraint takes out of the operation, where counting is asked for."""
    if ctx.options.count_rows:
        name = f"{ctx.operations}:{c.name}"
        ctx.metrics.narrowed[name] = ctx.metrics.narrowed.get(name, 0) + semi(rows, attrs, bad, null_safe=True).count()


def narrow_insert(ctx, rows: DataFrame, gain: list[Inclusion]) -> DataFrame:
    """The rows whose source values occur in the target, for all constraints together.

    Constraints on other relations are decided first, by the ledger where it can; then rows that only other new rows
    support are dropped until all that are left are supported.
    """
    for c in gain:
        if not c.is_self:
            kept = _supported(ctx, rows, c)
            if ctx.options.count_rows:
                ctx.metrics.narrowed[f"{ctx.operations}:{c.name}"] = rows.count() - kept.count()
            rows = kept
    own = [c for c in gain if c.is_self]
    for _ in range(MAX_FIXPOINT_ROUNDS if own else 0):
        settled = True
        for c in own:
            # every row that is there or stays is a target, also one that the constraint does not speak about
            support = distinct_values(ctx.state[c.target].unionByName(rows), c.target_attrs)
            tried = distinct_values(rows.where(~exempt(c)), c.source_attrs)
            bad = ValueSet(anti(tried, c.source_attrs, support, c.target_attrs), c.source_attrs)
            if not bad.empty:
                _counted(ctx, c, rows, c.source_attrs, bad.df)
                rows, settled = anti(rows, c.source_attrs, bad.df, null_safe=True), False
        ctx.metrics.rounds += 1
        if settled:
            return rows
    if own:
        raise RuntimeError("narrowing did not settle")
    return rows


def _supported(ctx, rows: DataFrame, c: Inclusion) -> DataFrame:
    state, ledger, m = ctx.state, ctx.ledger, ctx.metrics
    free, rest = rows.where(exempt(c)), rows.where(~exempt(c))
    lost = ledger.lookup(LOST, c.target, c.target_attrs) if ctx.options.accelerate else None
    known = ledger.lookup(KNOWN, c.target, c.target_attrs) if ctx.options.accelerate else None
    if lost is not None and ctx.touched:
        rest = anti(rest, c.source_attrs, lost, c.target_attrs)  # known to be absent
    if known is not None and ctx.touched:
        doubtful = anti(rest, c.source_attrs, known, c.target_attrs)
        if doubtful.isEmpty():
            m.tests_avoided += 1
            return free.unionByName(rest)
    m.tests_run += 1
    m.joins += 1
    m.base_accesses += 1
    return free.unionByName(semi(rest, c.source_attrs, state[c.target], c.target_attrs))


def unsupported(ctx, change: Change, c: Inclusion) -> DataFrame:
    """Target values that would vanish while a source row holds them (after the change, for a self-constraint)."""
    uniform = is_uniform(ctx, change, c.target_attrs)
    vanish, _ = presence_diff(change, c.target_attrs, uniform, ctx.options.support)
    source = change.after() if c.is_self else ctx.state[c.source]
    ctx.metrics.joins += 1
    ctx.metrics.base_accesses += 1 if uniform else 2
    ctx.metrics.tests_run += 1
    return semi(vanish, c.target_attrs, source, c.source_attrs)


def fast_reject(ctx, change: Change, c: Inclusion, where) -> tuple[DataFrame | None, bool]:
    """(values of a value-list delete that a gained-set proves to be referred to, whether these are all of them)."""
    gained = ctx.ledger.lookup(GAINED, c.source, c.source_attrs) if ctx.options.accelerate else None
    if gained is None or not ctx.touched or change.kind != "delete" or len(c.target_attrs) != 1 or not isinstance(where, Qualification):
        return None, False
    x = c.target_attrs[0]
    listed = where.value_rows(change.before, x)
    if listed is None:
        return None, False
    certain = ValueSet(semi(listed, (x,), gained, c.source_attrs), (x,))
    return certain.df, anti(listed, (x,), certain.df).isEmpty()


def narrow_delete(ctx, change: Change, loss: list[Inclusion], where) -> Change:
    """Spare the last target rows of values that a source refers to, for all constraints together.

    All are judged by the operation as submitted. A spared row goes on referring to others of its relation, so
    self-constraints are judged again until no more rows are spared.
    """
    first = change
    for c in loss:
        certain, all_of_them = fast_reject(ctx, first, c, where) if not c.is_self else (None, False)
        if all_of_them:
            ctx.metrics.tests_avoided += 1
            bad = certain
        else:
            bad = unsupported(ctx, first, c)
        if c.is_self or ctx.options.count_rows:
            bad = ValueSet(bad, c.target_attrs).df
        _counted(ctx, c, first.hits(), c.target_attrs, bad)
        change = change.sparing(c.target_attrs, bad)
    own = [c for c in loss if c.is_self]
    for _ in range(MAX_FIXPOINT_ROUNDS if own else 0):
        settled, judged = True, change
        for c in own:
            bad = ValueSet(unsupported(ctx, judged, c), c.target_attrs)
            if not bad.empty:
                _counted(ctx, c, judged.hits(), c.target_attrs, bad.df)
                change, settled = change.sparing(c.target_attrs, bad.df), False
        ctx.metrics.rounds += 1
        if settled:
            return change
    if own:
        raise RuntimeError("narrowing did not settle")
    return change


def dangling_images(ctx, change: Change, c: Inclusion) -> DataFrame:
    """New source values of updated rows that occur in no target row."""
    images = change.images().where(~exempt(c)) if c.is_reference else change.images()
    target = change.after() if c.is_self else ctx.state[c.target]
    ctx.metrics.joins += 1
    ctx.metrics.base_accesses += 1
    ctx.metrics.tests_run += 1
    return anti(distinct_values(images, c.source_attrs), c.source_attrs, target, c.target_attrs)


def narrow_update(ctx, change: Change, gain: list[Inclusion], loss: list[Inclusion], mode: str) -> Change:
    """Spare the rows an update may not change, for all blocking constraints together.

    A spared row is a source and a support less or more for others, so 'sound' repeats until nothing is spared any
    more; the spared set only grows. 'single_pass' is the printed rule, kept for comparison.
    """
    for c in gain:
        if not c.is_self:
            bad = dangling_images(ctx, change, c)
            _counted(ctx, c, change.images(), c.source_attrs, bad)
            change = change.sparing(c.source_attrs, bad, new=True)
    gain = [c for c in gain if c.is_self]
    for _ in range(MAX_FIXPOINT_ROUNDS if gain or loss else 0):
        settled, judged = True, change
        for c in loss:
            bad = ValueSet(unsupported(ctx, judged, c), c.target_attrs)
            if not bad.empty:
                _counted(ctx, c, judged.hits(), c.target_attrs, bad.df)
                change, settled = change.sparing(c.target_attrs, bad.df), False
        judged = change
        for c in gain:
            bad = ValueSet(dangling_images(ctx, judged, c), c.source_attrs)
            if not bad.empty:
                _counted(ctx, c, judged.images(), c.source_attrs, bad.df)
                change, settled = change.sparing(c.source_attrs, bad.df, new=True), False
        ctx.metrics.rounds += 1
        if settled or mode == "single_pass":
            return change
    if gain or loss:
        raise RuntimeError("narrowing did not settle")
    return change


def blocking(catalog, change: Change) -> tuple[list[Inclusion], list[Inclusion]]:
    """The constraints (on gain, on loss) that block this change."""
    gain = [c for c in catalog.on_source(change.rel) if c.on_gain is OnGain.BLOCK and "GAIN" in affects(change, c)]
    loss = [c for c in catalog.on_target(change.rel) if c.on_loss is OnLoss.BLOCK and "LOSS" in affects(change, c)]
    return gain, loss


def narrow(ctx, change: Change, where=None) -> Change:
    """The operation without the rows that would break a blocking constraint, or a rule of another class."""
    for rule in ctx.catalog.rules:
        change = rule.narrow(ctx, change)
    gain, loss = blocking(ctx.catalog, change)
    if change.kind == "insert":
        return replace(change, rows=narrow_insert(ctx, change.rows, gain))
    if change.kind == "delete":
        return narrow_delete(ctx, change, loss, where)
    return narrow_update(ctx, change, gain, loss, ctx.options.update_mode)
