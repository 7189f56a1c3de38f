"""Settling: supply missing targets to a fixpoint, then cascade and nullify to a fixpoint."""

from __future__ import annotations

from .accept import accept
from .catalog import ConstraintGraph, Inclusion, OnGain, OnLoss
from .correct import cascade_delete, cascade_nullify, lost_values, missing_targets, supply_targets
from .dml import Change, bind
from .frames import ValueSet, anti, cut
from .narrow import narrow
from .providers import ProviderRefused


class SessionAborted(Exception):
    """The session was rolled back; .report tells which corrective operation was refused."""

    def __init__(self, report: str) -> None:
        super().__init__(report)
        self.report = report


class SessionPending(Exception):
    """A corrective operation was refused and the session is open again for the user."""


def settle(ctx, only: list[Inclusion] | None = None) -> None:
    """Insertions first by default: they remove values from lost-sets, which makes deletions vacuous.

    The second phase only removes rows and values, so it ends and never makes work for the first; the first may not
    end if supplied rows need ever new targets, hence max_rounds.
    """
    cs = list(only if only is not None else ctx.catalog.constraints)
    phases = (_supply, _propagate) if ctx.options.order == "insertions_first" else (_propagate, _supply)
    waiting = _losses(ctx, cs) if ctx.options.count_rows else set()
    for phase in phases:
        phase(ctx, cs)
        if waiting and phase is _supply:
            ctx.metrics.cancelled += len(waiting - _losses(ctx, cs))


def _losses(ctx, cs: list[Inclusion]) -> set[str]:
    """Propagating constraints whose lost-set holds something."""
    return {c.name for c in cs if c.on_loss in (OnLoss.CASCADE, OnLoss.NULLIFY) and not lost_values(ctx, c).isEmpty()}


def _refuse(ctx, why: str) -> None:
    raise SessionAborted(why)


def _supply(ctx, cs: list[Inclusion]) -> None:
    cs = [c for c in cs if c.on_gain is OnGain.SUPPLY]
    for _ in range(ctx.options.max_rounds):
        worked = False
        for c in cs:
            missing = ValueSet(missing_targets(ctx, c), c.target_attrs)
            if missing.empty:
                ctx.metrics.vacuous += 1
                continue
            try:
                op = supply_targets(ctx, c, missing.df)
            except ProviderRefused as e:
                _refuse(ctx, str(e))
            rows = cut(op.rows)
            if not anti(missing.df, c.target_attrs, rows).isEmpty():
                _refuse(ctx, f"{c.name}: the provider left values without a row")
            change = Change(op.rel, "insert", ctx.state[op.rel], rows=rows)
            _run(ctx, change, c)
            worked = True
        if not worked:
            return
    _refuse(ctx, f"supplying did not end in {ctx.options.max_rounds} rounds")


def _propagate(ctx, cs: list[Inclusion]) -> None:
    graph = ConstraintGraph(ctx.catalog)
    cs = [c for c in cs if c.on_loss in (OnLoss.CASCADE, OnLoss.NULLIFY)]
    done: dict[str, object] = {}
    level = 0
    while True:
        worked, level = False, level + 1
        for c in cs:
            lost = lost_values(ctx, c)
            # only what was lost since this constraint last fired
            fresh = ValueSet(lost if c.name not in done else anti(lost, c.target_attrs, done[c.name], null_safe=True), c.target_attrs)
            if fresh.empty:
                ctx.metrics.vacuous += 1
                continue
            done[c.name] = fresh.df if c.name not in done else ValueSet(done[c.name].union(fresh.df), c.target_attrs).df
            op = cascade_delete(c, fresh.df) if c.on_loss is OnLoss.CASCADE else cascade_nullify(c, fresh.df, graph)
            change = bind(op, ctx.state[c.source])
            hits = change.hits().count()
            if not hits:
                ctx.metrics.vacuous += 1
                continue
            _run(ctx, change, c)
            ctx.metrics.propagated.append((level, c.source, hits))
            worked = True
        if not worked:
            return


def _run(ctx, change: Change, c: Inclusion) -> None:
    ctx.metrics.fired += 1
    if ctx.options.narrow_triggers:
        change = narrow(ctx, change)  # unsound: kept for comparison
    else:
        verdict = accept(ctx, change)
        if not verdict.accepted:
            _refuse(ctx, f"{c.name}: blocked by {verdict.constraint} at {verdict.offender}")
    ctx.apply(change)
