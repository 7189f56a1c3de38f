"""Acceptance: a corrective operation runs whole or not at all, so it is only tested."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from .catalog import Inclusion
from .dml import Change
from .frames import anti, distinct_values, size_estimate
from .narrow import blocking, dangling_images, exempt, unsupported


@dataclass(frozen=True)
class Verdict:
    accepted: bool
    constraint: str = ""
    offender: tuple = ()


def offenders(ctx, change: Change, c: Inclusion, side: str) -> DataFrame:
    """Values for which the change would break a blocking constraint."""
    if side == "LOSS":
        return unsupported(ctx, change, c)
    if change.kind == "update":
        return dangling_images(ctx, change, c)
    rows = change.rows.where(~exempt(c)) if c.is_reference else change.rows
    target = change.after() if c.is_self else ctx.state[c.target]
    ctx.metrics.joins += 1
    ctx.metrics.base_accesses += 1
    ctx.metrics.tests_run += 1
    return anti(distinct_values(rows, c.source_attrs), c.source_attrs, target, c.target_attrs)


def order_tests(ctx, tests: list[tuple[Inclusion, str]]) -> list[tuple[Inclusion, str]]:
    """Cheapest first: by the optimizer's size estimate of the relation that has to be looked at."""

    def cost(test: tuple[Inclusion, str]) -> int:
        return size_estimate(ctx.state[test[0].source if test[1] == "LOSS" else test[0].target])

    return sorted(tests, key=cost) if len(tests) > 1 else tests


def accept(ctx, change: Change) -> Verdict:
    """Test all blocking constraints, stop at the first offending value."""
    for rule in ctx.catalog.rules:
        broken = rule.offenders(ctx, change)
        if broken is not None and (found := broken.limit(1).collect()):
            return Verdict(False, rule.name, tuple(found[0]))
    gain, loss = blocking(ctx.catalog, change)
    for c, side in order_tests(ctx, [(c, "GAIN") for c in gain] + [(c, "LOSS") for c in loss]):
        found = offenders(ctx, change, c, side).limit(1).collect()
        if found:
            return Verdict(False, c.name, tuple(found[0]))
    return Verdict(True)
