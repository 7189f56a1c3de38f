"""Sessions under several constraints at once: the cases that need a joint fixpoint, and random ones against a plain model."""

import datetime as dt
import random

import pytest
from pyspark.sql import types as T

from refmonitor import dml
from refmonitor.audit import is_consistent, key_audit
from refmonitor.catalog import Catalog, DesignError, Inclusion, OnGain, OnLoss, Reference, RelationScheme
from refmonitor.ledger import replay_gained, replay_lost
from refmonitor.operations import Delete, InsertRows, Qualification, Update
from refmonitor.providers import ValueProvider
from refmonitor.rules import Exclusion, RowRule
from refmonitor.session import Monitor, Options, SessionConflict, run_session
from refmonitor.settle import SessionAborted

B, C, N = OnLoss.BLOCK, OnLoss.CASCADE, OnLoss.NULLIFY
GB, GS = OnGain.BLOCK, OnGain.SUPPLY


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


def monitor(spark, tables, constraints, rules=(), **options):
    """tables: name -> (schema text, rows, not-null columns); the first column is the key."""
    state = {n: spark.createDataFrame(list(r), schema) for n, (schema, r, _) in tables.items()}
    schemes = [RelationScheme(n, state[n].schema, (state[n].columns[0],), tuple(tables[n][2])) for n in tables]
    return Monitor(Catalog(schemes, constraints, rules), state, Options(**options))


def test_cascade_keeps_rows_of_a_value_that_a_spared_row_still_has(spark):
    tables = {"R": ("a int, b int", [(1, 5), (2, 5)], "b"), "S": ("a int, b int", [(10, 5)], "b"), "T": ("a int, b int", [(20, 1)], "")}
    cs = [Inclusion("S", "b", "R", "b", C, GB), Reference("T", "b", "R", "a", B, GB)]
    state, session = run_session(monitor(spark, tables, cs), [Delete("R", "b = 5")])
    assert rows(state["R"]) == [(1, 5)] and rows(state["S"]) == [(10, 5)] and is_consistent(state, session.catalog)


def test_delete_under_a_self_constraint_and_another(spark):
    tables = {"R": ("a int, b int", [(1, None), (2, 1), (3, None)], ""), "Q": ("a int, b int", [(9, 2)], "")}
    cs = [Reference("R", "b", "R", "a", B, GB), Reference("Q", "b", "R", "a", B, GB)]
    for order in (cs, cs[::-1]):
        state, session = run_session(monitor(spark, tables, order), [Delete("R", "true")])
        assert rows(state["R"]) == rows(session.history[0]["R"].where("a < 3")) and is_consistent(state, session.catalog)


def test_insert_under_a_self_constraint_and_another(spark):
    tables = {"R": ("a int, b int, q int", [(1, None, None)], ""), "Q": ("a int", [(7,)], "")}
    cs = [Reference("R", "b", "R", "a", B, GB), Reference("R", "q", "Q", "a", B, GB)]
    for order in (cs, cs[::-1]):
        state, session = run_session(monitor(spark, tables, order), [InsertRows("R", [(2, 1, 99), (3, 2, 7), (4, 1, 7)])])
        assert {r[0] for r in state["R"].collect()} == {1, 4} and is_consistent(state, session.catalog)


def test_exempt_rows_support_others(spark):
    tables = {"R": ("a int, b int", [], "")}
    state, _ = run_session(monitor(spark, tables, [Reference("R", "b", "R", "a", B, GB)]), [InsertRows("R", [(2, None), (3, 2), (4, 8)])])
    assert {r[0] for r in state["R"].collect()} == {2, 3}


def test_all_sources_count_where_only_referenced_values_are_collected(spark):
    tables = {"R": ("a int, b int", [(1, 0), (2, 0), (3, 0)], ""), "S": ("a int, b int", [(10, 1)], ""), "T": ("a int, b int", [(20, 2), (21, 3)], "")}
    cs = [Reference("S", "b", "R", "a", C, GB), Reference("T", "b", "R", "a", C, GB)]
    state, session = run_session(monitor(spark, tables, cs, collect="referenced"), [Delete("R", "a < 3")])
    assert rows(state["S"]) == [] and rows(state["T"]) == [(21, 3)] and is_consistent(state, session.catalog)


@pytest.mark.parametrize("kind,old,new,text", [
    ("date", dt.date(2020, 1, 1), dt.date(2021, 2, 3), "DATE '2021-02-03'"),
    ("timestamp_ntz", dt.datetime(2020, 1, 1, 5), dt.datetime(2021, 2, 3, 4, 5, 6), "TIMESTAMP_NTZ '2021-02-03 04:05:06'"),
    ("string", "a'b", "it's", "'it\\'s'"),
    ("decimal(8,2)", None, None, "cast('3.50' as decimal(8,2))"),
    ("bigint", 4, 3, "3"),
])
def test_value_lists_of_any_type(spark, kind, old, new, text):
    """A delete by value list that a gained value forbids, for every type of literal."""
    if kind.startswith("decimal"):
        import decimal

        old, new = decimal.Decimal("1.00"), decimal.Decimal("3.50")
    schema = f"a int, x {kind}"
    tables = {"R": (schema, [(1, old), (2, new), (3, new)], "x"), "S": (schema, [(10, old)], "x")}
    m = monitor(spark, tables, [Inclusion("S", "x", "R", "x", B, GS)], providers={"R": ValueProvider.refuse()})
    session = m.session()
    session.submit(InsertRows("S", [(11, new)])).submit(Delete("R", f"x = {text}"))
    assert session.metrics.tests_avoided == 1 and len(rows(session.state["R"])) == 3
    assert is_consistent(session.commit(), m.catalog)


def test_a_cast_attribute_is_no_value_list(spark):
    df = spark.createDataFrame([(1, 3.5)], "a int, b double")
    assert Qualification("cast(b as int) = 3").as_value_list(df, "b") is None
    assert Qualification("a = 1 or a = 2 or a = null").value_rows(df, "a").count() == 2
    tables = {"R": ("a int, b double", [(1, 3.0), (2, 3.5)], "b"), "S": ("a int, b double", [(10, 3.5)], "b")}
    with pytest.warns(UserWarning):
        m = monitor(spark, tables, [Inclusion("S", "b", "R", "b", B, GS)], providers={"R": ValueProvider.refuse()})
    session = m.session()
    session.submit(InsertRows("S", [(11, 3.0)])).submit(Delete("R", "cast(b as int) = 3"))
    assert is_consistent(session.commit(), m.catalog)


def test_two_open_sessions_do_not_overwrite_each_other(spark):
    m = monitor(spark, {"R": ("a int, b int", [(1, 0)], "")}, [])
    one, two = m.session(), m.session()
    one.submit(InsertRows("R", [(2, 0)])).commit()
    two.submit(InsertRows("R", [(3, 0)]))
    with pytest.raises(SessionConflict):
        two.commit()
    assert rows(m.state["R"]) == [(1, 0), (2, 0)]


def test_cascades_keep_plans_flat(spark):
    """A chain of twelve levels in one relation: one join below the state, however many levels fired."""
    tables = {"P": ("a int, b int", [(1, None)] + [(i, i - 1) for i in range(2, 14)] + [(99, None)], "")}
    session = monitor(spark, tables, [Reference("P", "b", "P", "a", C, GB)]).session()
    session.submit(Delete("P", "a = 1"))
    state = session.commit()
    assert rows(state["P"]) == [(99, None)] and len(session.metrics.propagated) == 12
    plan = state["P"]._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join") == 1


def test_restriction_to_touched_values_changes_nothing(spark, monkeypatch):
    tables = {"R": ("a int, b int", [(1, 1), (2, 1), (3, 2), (4, 3), (5, None)], ""), "S": ("a int, b int", [], "")}
    ops = [Delete("R", "a in (1, 3)"), Update("R", {"b": "b + 3"}, "a = 4")]
    found = []
    for start in (256 << 20, 0):
        monkeypatch.setattr(dml, "TOUCHED_FROM", start)
        m = monitor(spark, tables, [])
        got = [dml.presence_diff(dml.bind(op, m.state["R"]), ("b",)) for op in ops]
        found.append([[rows(x) for x in pair] for pair in got])
    assert found[0] == found[1] == [[[(2,)], []], [[(3,)], [(6,)]]]


def test_rules_of_other_classes(spark):
    tables = {"R": ("a int, b int", [(1, 1), (2, 2)], ""), "S": ("a int, b int", [(10, 1)], ""), "X": ("a int, b int", [(30, 4)], "")}
    rules = [RowRule("S", "b < 9"), Exclusion("S", ("b",), "X", ("b",))]
    m = monitor(spark, tables, [Reference("S", "b", "R", "a", C, GS)], rules, providers={"R": ValueProvider.constants(b=0)})
    session = m.session()
    session.submit(InsertRows("S", [(11, 2), (12, 9), (13, 4), (14, None)])).submit(Update("S", {"b": "b + 3"}, "a in (10, 11)"))
    state = session.commit()
    assert rows(state["S"]) == [(10, 1), (11, 5), (14, None)] and is_consistent(state, m.catalog)
    strict = monitor(spark, tables, [Reference("S", "b", "R", "a", C, GS)], [RowRule("R", "b > 0")], providers={"R": ValueProvider.constants(b=0)}).session()
    with pytest.raises(SessionAborted):
        strict.submit(InsertRows("S", [(15, 7)])).commit()
    with pytest.raises(DesignError):
        monitor(spark, tables, [], [Exclusion("S", ("b",), "Z", ("b",))])


def test_pruning_forgets_values_without_a_holder(spark):
    tables = {"R": ("a int, b int", [(1, 0), (2, 0)], ""), "S": ("a int, b int", [(10, 1), (11, 2)], "")}
    session = monitor(spark, tables, [Reference("S", "b", "R", "a", C, GB)], prune=True).session()
    session.submit(Delete("R", "true")).submit(Update("S", {"b": "cast(null as int)"}, "b = 1"))
    assert rows(session.ledger.lookup("LOST", "R", ("a",))) == [(2,)]
    assert rows(session.commit()["S"]) == [(10, None)]


def test_key_audit(spark):
    df = spark.createDataFrame([(1, 1), (1, 2), (2, 1)], "a int, b int")
    found = key_audit({"R": df}, Catalog([RelationScheme("R", df.schema, ("a",))], [])).first()
    assert tuple(found) == ("R", 1, '{"a":1}')


# a plain model of a session


class Model:
    """Rows as tuples (a, b, c, d); relations as sets; every rule by its definition."""

    def __init__(self, state, constraints, schema):
        self.state = {n: set(r) for n, r in state.items()}
        self.cs, self.at = constraints, {c: i for i, c in enumerate(schema)}
        self.history = [{n: set(r) for n, r in self.state.items()}]

    def get(self, row, attrs):
        return tuple(row[self.at[a]] for a in attrs)

    def values(self, rel_rows, attrs):
        return {self.get(r, attrs) for r in rel_rows}

    def free(self, c, row):
        return c.is_reference and all(v is None for v in self.get(row, c.source_attrs))

    def dangling(self, c, source, target):
        there = {v for v in self.values(target, c.target_attrs) if None not in v}
        return {self.get(r, c.source_attrs) for r in source if not self.free(c, r)} - there

    def put(self, rel, new):
        self.state = {**self.state, rel: set(new)}
        self.history.append(self.state)

    def blocking(self, rel, kind, moved):
        gain = [c for c in self.cs if c.source == rel and c.on_gain is GB and (kind == "insert" or kind == "update" and moved & set(c.source_attrs))]
        loss = [c for c in self.cs if c.target == rel and c.on_loss is B and (kind == "delete" or kind == "update" and not c.is_reference and moved & set(c.target_attrs))]
        return gain, loss

    def after(self, rel, kind, pairs):
        """pairs: (old row or None, new row or None) of the operation."""
        gone = {o for o, _ in pairs if o is not None}
        return (self.state[rel] - gone) | {n for _, n in pairs if n is not None}

    def bad_loss(self, c, rel, kind, pairs):
        after = self.after(rel, kind, pairs)
        lost = self.values(self.state[rel], c.target_attrs) - self.values(after, c.target_attrs)
        source = after if c.source == rel else self.state[c.source]
        return {v for v in lost if None not in v} & self.values(source, c.source_attrs)

    def bad_gain(self, c, rel, kind, pairs):
        target = self.after(rel, kind, pairs) if c.target == rel else self.state[c.target]
        return self.dangling(c, [n for _, n in pairs if n is not None], target)

    def narrow(self, rel, kind, moved, pairs):
        gain, loss = self.blocking(rel, kind, moved)
        pairs = list(pairs)
        for c in gain:
            if c.target != rel:
                bad = self.bad_gain(c, rel, kind, pairs)
                pairs = [p for p in pairs if self.get(p[1], c.source_attrs) not in bad]
        while True:
            before = len(pairs)
            bad = [(c, self.bad_loss(c, rel, kind, pairs)) for c in loss]
            for c, values in bad:
                pairs = [p for p in pairs if self.get(p[0], c.target_attrs) not in values]
            bad = [(c, self.bad_gain(c, rel, kind, pairs)) for c in gain if c.target == rel]
            for c, values in bad:
                pairs = [p for p in pairs if self.get(p[1], c.source_attrs) not in values]
            if len(pairs) == before:
                return pairs

    def refused(self, rel, kind, moved, pairs):
        gain, loss = self.blocking(rel, kind, moved)
        return any(self.bad_gain(c, rel, kind, pairs) for c in gain) or any(self.bad_loss(c, rel, kind, pairs) for c in loss)

    def submit(self, rel, kind, moved, pairs):
        self.put(rel, self.after(rel, kind, self.narrow(rel, kind, moved, pairs)))

    def lost(self, c):
        ever = set().union(*[self.values(h[c.target], c.target_attrs) for h in self.history[:-1]])
        return {v for v in ever - self.values(self.state[c.target], c.target_attrs) if any(x is not None for x in v)}

    def gained(self, c):
        always = set.intersection(*[self.values(h[c.source], c.source_attrs) for h in self.history[:-1]])
        return {v for v in self.values(self.state[c.source], c.source_attrs) - always if any(x is not None for x in v)}

    def settle(self, make):
        """False if the session is refused."""
        worked = True
        while worked:
            worked = False
            for c in self.cs:
                if c.on_gain is GS:
                    missing = self.gained(c) - self.values(self.state[c.target], c.target_attrs)
                    if missing:
                        pairs = [(None, make(v)) for v in missing]
                        if self.refused(c.target, "insert", set(), pairs):
                            return False
                        self.put(c.target, self.after(c.target, "insert", pairs))
                        worked = True
        worked = True
        while worked:
            worked = False
            for c in self.cs:
                if c.on_loss in (C, N):
                    lost = self.lost(c)
                    hit = [r for r in self.state[c.source] if self.get(r, c.source_attrs) in lost and None not in self.get(r, c.source_attrs)]
                    if hit:
                        kind = "delete" if c.on_loss is C else "update"
                        blank = {self.at[a] for a in c.source_attrs}
                        pairs = [(r, None if kind == "delete" else tuple(None if i in blank else x for i, x in enumerate(r))) for r in hit]
                        if self.refused(c.source, kind, set(c.source_attrs), pairs):
                            return False
                        self.put(c.source, self.after(c.source, kind, pairs))
                        worked = True
        return True


ATTRS = ("a", "b", "c", "d")
SCHEMA = T.StructType([T.StructField(n, T.IntegerType(), n == "b") for n in ATTRS])


def random_constraints(rng):
    pool = [
        (Reference, "S", "b", "R", "a"), (Reference, "R", "b", "R", "a"), (Reference, "T", "b", "S", "a"), (Reference, "T", "b", "R", "a"), (Reference, "S", "b", "S", "a"),
        (Inclusion, "S", "c", "R", "c"), (Inclusion, "T", "c", "S", "c"), (Inclusion, "T", ("c", "d"), "R", ("c", "d")), (Inclusion, "R", "c", "R", "d"), (Inclusion, "R", "d", "T", "c"),
    ]
    out = []
    for kind, s, y, t, x in rng.sample(pool, rng.randint(2, 4)):
        loss = rng.choice([B, B, C, N] if kind is Reference else [B, B, C])
        gain = rng.choice([GB, GB, GS]) if kind is Reference and t == "R" else GB
        out.append(kind(s, y, t, x, loss, gain))
    return out


def random_state(rng, cs):
    state = {n: {(k * 20 + i, rng.choice([None, *range(20 * j, 20 * j + 4)]), rng.randint(0, 3), rng.randint(0, 3)) for i in range(rng.randint(3, 5))} for k, (n, j) in enumerate((("R", 0), ("S", 0), ("T", 1)))}
    model = Model(state, cs, ATTRS)
    while True:
        bad = [(c.source, c, v) for c in cs for v in model.dangling(c, state[c.source], state[c.target])]
        if not bad:
            return state
        for rel, c, v in bad:
            state[rel] = {r for r in state[rel] if model.get(r, c.source_attrs) != v}


def random_operation(rng, k, state):
    """(operation for the monitor, relation, kind, moved columns, a function that gives the model's pairs)."""
    rel, kind = rng.choice("RST"), rng.choice(("insert", "delete", "update"))
    if kind == "insert":
        new = [(100 * (k + 1) + i, rng.choice([None, 0, 1, 2, 20, 21, 100 * (k + 1)]), rng.randint(0, 4), rng.randint(0, 4)) for i in range(rng.randint(1, 3))]
        return InsertRows(rel, new), rel, kind, set(), lambda rows: [(None, r) for r in new]
    column, v, m = rng.choice("cd"), rng.randint(0, 3), rng.randint(1, 3)
    where = {"c": f"c = {v}", "d": f"d <= {v}"}[column] + f" or a % 3 = {m}"
    i = ATTRS.index(column)
    hit = (lambda r: r[2] == v or r[0] % 3 == m) if column == "c" else (lambda r: r[3] <= v or r[0] % 3 == m)
    if kind == "delete":
        return Delete(rel, where), rel, kind, set(), lambda rows: [(r, None) for r in rows if hit(r)]
    moved = rng.choice("bcd")
    j = ATTRS.index(moved)
    step = rng.randint(1, 2)
    change = lambda r: tuple((None if x is None else (x + step) % 5 if moved != "b" else x + step) if n == j else x for n, x in enumerate(r))
    text = f"({moved} + {step}) % 5" if moved != "b" else f"b + {step}"
    return Update(rel, {moved: text}, where), rel, kind, {moved}, lambda rows: [(r, change(r)) for r in rows if hit(r)]


@pytest.mark.parametrize("seed", range(14))
def test_random_sessions_equal_the_model(spark, seed):
    rng = random.Random(1000 + seed)
    cs = random_constraints(rng)
    start = random_state(rng, cs)
    frames = {n: spark.createDataFrame(sorted(r, key=repr), SCHEMA) for n, r in start.items()}
    catalog = Catalog([RelationScheme(n, SCHEMA, ("a",), ("c", "d")) for n in frames], cs)
    model = Model(start, cs, ATTRS)
    m = Monitor(catalog, frames, Options(providers={"R": ValueProvider.expressions({"b": "cast(null as int)", "c": "a % 4", "d": "a % 4"})}, cut_every=rng.choice((2, 8)), max_rounds=8))
    session = m.session()
    for k in range(rng.randint(2, 4)):
        op, rel, kind, moved, pairs = random_operation(rng, k, model.state)
        session.submit(op)
        model.submit(rel, kind, moved, pairs(model.state[rel]))
        assert rows(session.state[rel]) == sorted(model.state[rel], key=repr), (cs, op)
    for (kind, rel, attrs), entry in session.ledger.entries.items():
        states = [h[rel] for h in session.history]
        if kind != "KNOWN" and len(states) > 1:
            assert rows(entry.values) == rows((replay_lost if kind == "LOST" else replay_gained)(states, attrs)), (cs, kind, rel)
    make = lambda v: (v[0], None, v[0] % 4, v[0] % 4)
    settled = model.settle(make)
    if not settled:
        with pytest.raises(SessionAborted):
            session.commit()
        assert {n: rows(d) for n, d in session.state.items()} == {n: sorted(r, key=repr) for n, r in start.items()}
        return
    state = session.commit()
    assert {n: rows(d) for n, d in state.items()} == {n: sorted(r, key=repr) for n, r in model.state.items()}, cs
    assert is_consistent(state, catalog)
