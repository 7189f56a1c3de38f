"""Functional dependencies."""

from __future__ import annotations

from collections.abc import Iterable


def closure(attrs: Iterable[str], fds: Iterable[tuple[Iterable[str], Iterable[str]]]) -> frozenset[str]:
    """All attributes that attrs determine."""
    known = set(attrs)
    waiting = [(set(left), set(right)) for left, right in fds]
    while True:
        firing = [right for left, right in waiting if left <= known and not right <= known]
        if not firing:
            return frozenset(known)
        for right in firing:
            known |= right
