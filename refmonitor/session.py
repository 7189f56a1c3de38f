"""The monitor: sessions of operations over an immutable database state."""

from __future__ import annotations

import threading
import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from .accept import accept
from .catalog import LOST, Catalog, Inclusion, OnGain, OnLoss
from .dml import Change, bind, delete_returning
from .frames import ValueSet, anti, cut
from .ledger import Ledger
from .metrics import SessionMetrics
from .narrow import is_uniform, narrow
from .operations import Delete, DeleteReturning, InsertRows, Operation, OperationError, SelectInto, Update, analyze
from .providers import ValueProvider
from .settle import SessionAborted, SessionPending, settle


@dataclass(frozen=True)
class Options:
    """Defaults are the sound and fast forms; the other values are the variants to compare with."""

    accelerate: bool = True  # decide by the ledger before looking at relations
    use_lost: bool = True  # supply without looking up lost values
    use_uniformity: bool = True  # leave out the sole-support test where the value decides the qualification
    known: bool = True  # keep the set of values known to be present
    precision: str = "exact"  # or as_published
    support: str = "aggregate"  # or antijoin
    collect: str = "all"  # or referenced
    returning: bool = True
    update_mode: str = "sound"  # or single_pass
    order: str = "insertions_first"  # or deletions_first
    timing: str | None = None  # overrides the constraints': immediate or deferred
    policy: str = "narrow"  # or reject_op
    narrow_triggers: bool = False
    on_refusal: str = "rollback"  # or return
    max_rounds: int = 64
    cut_every: int = 8  # operations on a relation or value set after which its plan is cut
    prune: bool = False  # forget lost values that no source holds any more
    check_keys: bool = False
    count_rows: bool = False  # count narrowed rows and cancelled corrective operations, at the price of jobs
    providers: dict[str, ValueProvider] = field(default_factory=dict)
    modify: dict[tuple[str, str], Callable] = field(default_factory=dict)
    user_policies: dict[tuple[str, str], tuple[OnLoss, OnGain]] = field(default_factory=dict)


class SessionConflict(Exception):
    """Another session committed first."""


class DatabaseState(dict):
    """Relation name -> DataFrame; never changed in place."""

    def with_relation(self, name: str, df: DataFrame) -> DatabaseState:
        return DatabaseState({**self, name: df})


def policy_for(c: Inclusion, user_class: str | None, options: Options) -> Inclusion:
    """A constraint under the options that hold for a class of users."""
    chosen = options.user_policies.get((c.name, user_class or ""))
    return c if chosen is None else c.with_policies(*chosen)


class Monitor:
    def __init__(self, catalog: Catalog, state: dict[str, DataFrame], options: Options | None = None) -> None:
        self.catalog, self.state, self.options = catalog, DatabaseState(state), options or Options()
        self.version, self._lock = 0, threading.Lock()
        for scheme in catalog.relations:
            have = {f.name: f.dataType for f in state[scheme.name].schema}
            if wrong := [f.name for f in scheme.schema if have.get(f.name) != f.dataType]:
                raise OperationError(f"{scheme.name}: columns {wrong} do not match the declaration")

    def session(self, user_class: str | None = None) -> Session:
        chosen = tuple(policy_for(c, user_class, self.options) for c in self.catalog.constraints)
        catalog = self.catalog if chosen == self.catalog.constraints else Catalog(self.catalog.relations, chosen, self.catalog.rules)
        return Session(self, catalog)

    def publish(self, state: DatabaseState, opened_at: int) -> None:
        """Take over a session's state unless another one came first."""
        with self._lock:
            if self.version != opened_at:
                raise SessionConflict(f"opened at version {opened_at}, the monitor is at {self.version}")
            self.state = DatabaseState({**self.state, **state})
            self.version += 1


class Session:
    """Submit operations in any order, then commit or roll back."""

    def __init__(self, monitor: Monitor, catalog: Catalog) -> None:
        self.monitor, self.catalog, self.options = monitor, catalog, monitor.options
        self.opened_at = monitor.version
        self.state = DatabaseState({n: df.select(*catalog[n].schema.names) for n, df in monitor.state.items() if n in catalog.by_name})
        self.spark: SparkSession = next(iter(self.state.values())).sparkSession
        self.ledger = Ledger.for_catalog(catalog, self.state, self.options.known, self.options.accelerate or self.options.use_lost)
        self.metrics = SessionMetrics()
        self.named: dict[str, DataFrame] = {}
        self.history: list[DatabaseState] = [self.state]
        self.operations = 0
        self._depth: dict[tuple, int] = {}  # joins piled up in a plan since it was cut
        self._trimmed: dict[str, tuple] = {}  # relation -> (its state, the plan below the cascades, removed values by attributes)
        self.touched = False  # whether the ledger can hold anything yet

    def submit(self, op: Operation) -> Session:
        """Modify, narrow, collect and execute an operation, in this order."""
        if isinstance(op, SelectInto):
            self.named[op.name] = op.query
            return self
        kind = "insert" if isinstance(op, InsertRows) else "update" if isinstance(op, Update) else "delete"
        returned = op if isinstance(op, DeleteReturning) else None
        op = op.as_delete() if returned else op
        if rewrite := self.options.modify.get((op.rel, kind)):
            op = rewrite(op, self.state)
        scheme, before = self.catalog[op.rel], self.state[op.rel]
        analyze(op, before, scheme)
        where = getattr(op, "where", None)
        if isinstance(op, InsertRows):
            change = Change(op.rel, "insert", before, rows=op.frame(self.spark, scheme))
            if self.options.check_keys:
                self._check_keys(change, scheme.primary_key)
        else:
            change = bind(op, before)
        if self.options.policy == "reject_op":
            if not accept(self, change).accepted:
                self.operations += 1
                return self
        else:
            change = narrow(self, change, where)
        if returned:
            self.named[returned.into] = change.hits().select(*returned.columns).distinct()
        self.apply(change)
        self.operations += 1
        now = [c for c in self.catalog.constraints if (self.options.timing or c.timing) == "immediate"]
        if now:
            self._settle(now)
        return self

    def apply(self, change: Change) -> None:
        """Feed the ledger with a narrowed change, then put the new state in place."""
        two = change.kind == "delete" and not self.options.returning
        self.metrics.base_accesses += 2 if two else 1
        for entry in list(self.ledger.entries.values()):
            if entry.rel == change.rel:
                uniform = is_uniform(self, change, entry.attrs)
                holders = None
                if self.options.collect == "referenced" and entry.kind == LOST:
                    holders = self._holders(entry.rel, entry.attrs)
                    self.metrics.joins += len(holders)
                told = entry.apply(change, self.options.precision, uniform, self.options.support, holders)
                if two:  # a statement of its own selects the values before the delete runs
                    told = told.replace(cut(told.values))
                self.ledger = self.ledger.with_entry(told)
                self._deeper(("entry", entry.kind, entry.rel, entry.attrs))
        self.state = self.state.with_relation(change.rel, self._after(change))
        if self.options.prune:
            self._prune(change)
        self._cut_plans()
        self.history.append(self.state)
        self.touched = True

    def _holders(self, rel: str, attrs: tuple[str, ...]) -> list[tuple[DataFrame, tuple[str, ...]]]:
        """The sources whose values a target's lost values may be."""
        return [(self.state[c.source], c.source_attrs) for c in self.catalog.on_target(rel) if c.target_attrs == attrs]

    def _prune(self, change: Change) -> None:
        """Forget lost values that a change of their sources has left without a holder."""
        for c in self.catalog.on_source(change.rel):
            key = (LOST, c.target, c.target_attrs)
            if key in self.ledger.entries and change.kind != "insert" and change.touches(c.source_attrs):
                self.ledger = self.ledger.prune(c.target, c.target_attrs, self._holders(c.target, c.target_attrs))
                self._deeper(("entry", *key))

    def _after(self, change: Change) -> DataFrame:
        """The new state. Cascades on the same attributes remove one growing set of values from one plan."""
        member = change.member if change.kind == "delete" and not change.spared else None
        kept = self._trimmed.get(change.rel)
        if member is None:
            self._trimmed.pop(change.rel, None)
            self._deeper(("state", change.rel))
            return change.after()
        if kept is None or kept[0] is not change.before:
            base, sets = change.before, {}
            self._deeper(("state", change.rel))
        else:
            base, sets = kept[1], dict(kept[2])
        if member.attrs in sets:
            gone = ValueSet(sets[member.attrs].unionByName(member.values.select(*member.attrs)), member.attrs).df
        else:
            gone = member.values
        sets[member.attrs] = gone
        after = base
        for attrs, values in sets.items():
            after = anti(after, attrs, values)
        self._trimmed[change.rel] = (after, base, sets)
        return after

    def _deeper(self, what: tuple) -> None:
        self._depth[what] = self._depth.get(what, 0) + 1

    def _cut_plans(self) -> None:
        """Cut what has grown too deep: a value set, or else the relation whose plan it is."""
        for what, depth in list(self._depth.items()):
            if depth >= self.options.cut_every:
                self._depth[what] = 0
                self.metrics.cuts += 1
                if what[0] == "entry":
                    entry = self.ledger.entries[what[1:]]
                    self.ledger = self.ledger.with_entry(entry.replace(cut(entry.values)))
                else:
                    self._trimmed.pop(what[1], None)
                    self.state = self.state.with_relation(what[1], cut(self.state[what[1]]))

    def _check_keys(self, change: Change, key: tuple[str, ...]) -> None:
        both = change.before.select(*key).unionByName(change.rows.select(*key)).join(change.rows.select(*key).distinct(), list(key), "left_semi")
        if not both.groupBy(*key).count().where("count > 1").isEmpty():
            raise OperationError(f"{change.rel}: a key occurs twice")

    def _settle(self, only: list[Inclusion] | None = None) -> None:
        kept = (self.state, self.ledger, list(self.history), dict(self._depth), dict(self._trimmed))
        try:
            settle(self, only)
        except SessionAborted as e:
            self.metrics.rollback_at = self.operations
            if self.options.on_refusal == "return":
                self.state, self.ledger, self.history, self._depth, self._trimmed = kept
                raise SessionPending(e.report) from e
            self.rollback()
            raise

    def commit(self) -> DatabaseState:
        """Settle, and make the state the monitor's. Rolls back and raises SessionAborted if that is refused.

        Raises SessionConflict if another session of the monitor has committed since this one was opened.
        """
        self._settle()
        self.metrics.seconds = time.time() - self.metrics.began
        self.monitor.publish(self.state, self.opened_at)
        return self.state

    def rollback(self) -> DatabaseState:
        """States are immutable: going back is forgetting."""
        self.state = self.history[0]
        self.history = [self.state]
        self._depth, self._trimmed = {}, {}
        self.ledger = Ledger.for_catalog(self.catalog, self.state, self.options.known, self.options.accelerate or self.options.use_lost)
        return self.state


def run_session(monitor: Monitor, ops: list[Operation], user_class: str | None = None) -> tuple[DatabaseState, Session]:
    """Submit all, commit; the unchanged state if the session is rolled back."""
    session = monitor.session(user_class)
    try:
        for op in ops:
            session.submit(op)
        return session.commit(), session
    except SessionAborted:
        return session.state, session


__all__ = ["DatabaseState", "Delete", "Monitor", "Options", "Session", "delete_returning", "policy_for", "run_session"]
