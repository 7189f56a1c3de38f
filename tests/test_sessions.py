"""The paper's micro-relations: worked sessions, invariants, refusals, nulls, design errors."""

import random

import pytest
from pyspark.sql import functions as F

from refmonitor import baselines
from refmonitor.accept import order_tests
from refmonitor.audit import audit, is_consistent, lemma_report
from refmonitor.catalog import Catalog, ConstraintGraph, DesignError, Inclusion, OnGain, OnLoss, Reference, RelationScheme, needs_support_test, required_entries
from refmonitor.fd import closure
from refmonitor.ledger import replay_gained, replay_lost
from refmonitor.metrics import Executed, exactness, ledger_sizes
from refmonitor.operations import Delete, DeleteReturning, InsertRows, OperationError, Qualification, SelectInto, Update
from refmonitor.providers import ValueProvider
from refmonitor.session import Monitor, Options, run_session
from refmonitor.settle import SessionAborted, SessionPending
from refmonitor.sqlfront import parse_statement, run_script

B, C, N = OnLoss.BLOCK, OnLoss.CASCADE, OnLoss.NULLIFY
GB, GS = OnGain.BLOCK, OnGain.SUPPLY


def frame(spark, rows):
    return spark.createDataFrame(rows, "a int, b int")


def world(spark, on_loss, on_gain, r=((1, 1), (2, 2), (3, 3)), s=((10, 1), (11, 2), (12, 2)), reference=True, **options):
    R, S = frame(spark, list(r)), frame(spark, list(s))
    kind, x = (Reference, "a") if reference else (Inclusion, "b")
    c = kind("S", "b", "R", x, on_loss, on_gain, name="c")
    catalog = Catalog([RelationScheme("R", R.schema, ("a",)), RelationScheme("S", S.schema, ("a",), () if reference else ("b",))], [c])
    return Monitor(catalog, {"R": R, "S": S}, Options(**options))


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_blocked_delete_spares_referenced_rows(spark):
    state, _ = run_session(world(spark, B, GB), [Delete("R", "a >= 2")])
    assert rows(state["R"]) == [(1, 1), (2, 2)]


def test_blocked_insert_passes_nulls(spark):
    state, session = run_session(world(spark, B, GB), [InsertRows("S", [(20, 3), (21, 9), (22, None)])])
    assert {r[0] for r in state["S"].collect()} == {10, 11, 12, 20, 22}
    assert session.metrics.tests_run == 1


def test_known_values_avoid_the_lookup(spark):
    session = world(spark, B, GB).session()
    session.submit(InsertRows("R", [(7, 7)])).submit(InsertRows("S", [(20, 7)]))
    assert session.metrics.tests_avoided == 1 and session.metrics.tests_run == 0
    assert (20, 7) in rows(session.commit()["S"])


def test_user_decision_before_the_trigger(spark):
    ops = [Delete("R", "a = 1"), Update("S", {"b": "cast(null as int)"}, "b = 1"), Delete("R", "a = 2")]
    state, _ = run_session(world(spark, C, GB), ops)
    assert {r[0] for r in state["S"].collect()} == {10}
    state, _ = run_session(world(spark, C, GB, timing="immediate"), ops)
    assert state["S"].count() == 0


def test_insertions_fire_first(spark):
    provider = {"c": ValueProvider.constants(b=0)}
    ops = [Delete("R", "a = 3"), InsertRows("S", [(20, 3)])]
    state, session = run_session(world(spark, C, GS, providers=provider), ops)
    assert (3, 0) in rows(state["R"]) and (20, 3) in rows(state["S"]) and not session.metrics.propagated
    state, _ = run_session(world(spark, C, GS, providers=provider, order="deletions_first"), ops)
    assert (20, 3) not in rows(state["S"]) and 3 not in {r[0] for r in rows(state["R"])}


def chain(spark, on_loss_t):
    R, S, T = frame(spark, [(1, 0), (2, 0)]), frame(spark, [(10, 1), (11, 2)]), frame(spark, [(100, 10)])
    cs = [Reference("S", "b", "R", "a", C, GB, name="sr"), Reference("T", "b", "S", "a", on_loss_t, GB, name="ts")]
    return Catalog([RelationScheme(n, d.schema, ("a",)) for n, d in (("R", R), ("S", S), ("T", T))], cs), {"R": R, "S": S, "T": T}


def test_blocked_trigger_rolls_back(spark):
    catalog, state = chain(spark, B)
    monitor = Monitor(catalog, state)
    session = monitor.session()
    session.submit(Delete("R", "a = 1"))
    with pytest.raises(SessionAborted):
        session.commit()
    assert {n: rows(d) for n, d in session.state.items()} == {n: rows(d) for n, d in state.items()}
    out, _ = run_session(monitor, [Delete("R", "a = 2")])
    assert rows(out["S"]) == [(10, 1)]
    pending = Monitor(catalog, state, Options(on_refusal="return")).session()
    pending.submit(Delete("R", "a = 1"))
    with pytest.raises(SessionPending):
        pending.commit()
    pending.submit(Delete("T", "a = 100"))
    assert rows(pending.commit()["S"]) == [(11, 2)]


def test_cascade_through_a_chain_and_a_cycle(spark):
    catalog, state = chain(spark, C)
    out, _ = run_session(Monitor(catalog, state), [Delete("R", "a = 1")])
    assert rows(out["S"]) == [(11, 2)] and rows(out["T"]) == []
    assert ConstraintGraph(catalog).levels() == {"R": 0, "S": 1, "T": 2}
    P = frame(spark, [(1, 2), (2, 3), (3, 1), (4, 4)])
    ring = Catalog([RelationScheme("P", P.schema, ("a",))], [Reference("P", "b", "P", "a", C, GB)])
    assert ConstraintGraph(ring).cyclic()
    out, _ = run_session(Monitor(ring, {"P": P}), [Delete("P", "a = 1")])
    assert rows(out["P"]) == [(4, 4)]


def test_endless_supply_stops(spark):
    P = frame(spark, [(1, 1)])
    c = Reference("P", "b", "P", "a", B, GS, name="next")
    m = Monitor(Catalog([RelationScheme("P", P.schema, ("a",))], [c]), {"P": P}, Options(max_rounds=3, providers={"next": ValueProvider.expressions({"b": "a + 1"})}))
    session = m.session()
    session.submit(InsertRows("P", [(2, 3)]))
    with pytest.raises(SessionAborted, match="did not end"):
        session.commit()


def test_refusing_provider_rolls_back(spark):
    session = world(spark, B, GS, providers={"c": ValueProvider.refuse()}).session()
    session.submit(InsertRows("S", [(20, 9)]))
    with pytest.raises(SessionAborted):
        session.commit()


def test_update_chain_needs_the_fixpoint(spark):
    kw = {"r": ((1, 1), (2, 2)), "s": ((10, 1), (11, 2)), "reference": False}
    op = Update("R", {"b": "b + 1"})
    state, session = run_session(world(spark, B, GB, **kw), [op])
    assert is_consistent(state, session.catalog) and rows(state["R"]) == [(1, 1), (2, 2)]
    state, session = run_session(world(spark, B, GB, update_mode="single_pass", **kw), [op])
    assert not is_consistent(state, session.catalog)


def test_self_constraint_is_judged_after_the_update(spark):
    P = frame(spark, [(1, 2), (2, 2), (3, 2)]).withColumn("x", F.col("a"))
    c = Inclusion("P", "b", "P", "x", B, GB)
    catalog = Catalog([RelationScheme("P", P.schema, ("a",), ("b",))], [c])
    op = Update("P", {"x": "case when a = 1 then 4 else x end", "b": "case when a = 3 then 1 else b end"}, "a in (1, 3)")
    state, _ = run_session(Monitor(catalog, {"P": P}), [op])
    assert is_consistent(state, catalog)


def test_unknown_condition_is_no_hit(spark):
    R = spark.createDataFrame([(1, None), (2, 5)], "a int, b int")
    c = Reference("S", "b", "R", "a", B, GB)
    catalog = Catalog([RelationScheme("R", R.schema, ("a",)), RelationScheme("S", R.schema, ("a",))], [c])
    state, _ = run_session(Monitor(catalog, {"R": R, "S": frame(spark, [])}), [Delete("R", "b > 1")])
    assert rows(state["R"]) == [(1, None)]


def random_history(spark, rng, session):
    for k in range(rng.randint(2, 5)):
        kind, rel = rng.choice(("insert", "delete", "update")), rng.choice("RS")
        if kind == "insert":
            session.submit(InsertRows(rel, [(1000 * (k + 1) + i, rng.randint(1, 6)) for i in range(rng.randint(1, 2))]))
        elif kind == "delete":
            session.submit(Delete(rel, f"b = {rng.randint(1, 6)} or a % 4 = {rng.randint(0, 3)}"))
        else:
            session.submit(Update(rel, {"b": f"(b + {rng.randint(0, 3)}) % 6 + 1"}, f"a % 3 = {rng.randint(0, 2)}"))


@pytest.mark.parametrize("seed", range(6))
def test_ledger_equals_replay(spark, seed):
    """Invariants of both sets, for every step of random sessions with nothing blocked."""
    rng = random.Random(seed)
    r = [(i, rng.randint(1, 6)) for i in range(1, 6)]
    s = [(i, rng.choice([b for _, b in r])) for i in range(10, 15)]
    session = world(spark, C, GS, r=r, s=s, reference=False).session()
    random_history(spark, rng, session)
    for key, rel, replay in ((("LOST", "R", ("b",)), "R", replay_lost), (("GAINED", "S", ("b",)), "S", replay_gained)):
        assert rows(session.ledger.lookup(*key)) == rows(replay([h[rel] for h in session.history], ("b",)))
    report = lemma_report(session, session.catalog.constraints[0]).first()
    assert report["dangling_not_in_union"] == 0 and report["lost_not_dangling"] == 0


@pytest.mark.parametrize("seed", range(4))
@pytest.mark.parametrize("policies", [(B, GB), (C, GB), (B, GS), (C, GS)])
def test_commits_are_consistent(spark, seed, policies):
    rng = random.Random(100 + seed)
    r = [(i, rng.randint(1, 6)) for i in range(1, 6)]
    s = [(i, rng.choice([b for _, b in r])) for i in range(10, 15)]
    monitor = world(spark, *policies, r=r, s=s, reference=False, providers={"c": ValueProvider.keyed("a", {})})
    session = monitor.session()
    random_history(spark, rng, session)
    try:
        state = session.commit()
    except SessionAborted:
        state = session.state
    assert is_consistent(state, session.catalog)


@pytest.mark.parametrize("variant", ["no_ledger", "referenced_collection", "self_antijoin", "always_test", "two_statements"])
def test_variants_end_in_the_same_state(spark, variant):
    ops = [Delete("R", "b = 1 or a = 3"), InsertRows("R", [(9, 4)]), InsertRows("S", [(20, 4), (21, 1)]), Update("S", {"b": "b + 1"}, "a = 11")]
    kw = {"reference": False, "r": ((1, 1), (2, 2), (3, 2), (4, 3)), "s": ((10, 1), (11, 2))}
    want, _ = run_session(world(spark, C, GB, **kw), ops)
    got, _ = run_session(world(spark, C, GB, **kw, **baselines.VARIANTS[variant]), ops)
    assert {n: rows(d) for n, d in want.items()} == {n: rows(d) for n, d in got.items()}


def test_full_check_and_rejected_operation(spark):
    m = world(spark, B, GB)
    assert rows(baselines.run_with_full_check(m, [Delete("R", "a = 2")])["R"]) == [(1, 1), (2, 2), (3, 3)]
    assert rows(baselines.run_with_full_check(m, [Delete("R", "a = 3")])["R"]) == [(1, 1), (2, 2)]
    state, _ = run_session(world(spark, B, GB, policy="reject_op"), [Delete("R", "a >= 2")])
    assert state["R"].count() == 3


def test_nullify_and_overlap(spark):
    state, _ = run_session(world(spark, N, GB), [Delete("R", "a = 2")])
    assert sorted(state["S"].collect(), key=str) == sorted([(10, 1), (11, None), (12, None)], key=str)
    two = spark.createDataFrame([(1, 1, 1)], "k int, x int, y int")
    base = [RelationScheme("R", frame(spark, []).schema, ("a",)), RelationScheme("P", spark.createDataFrame([], "u int, v int").schema, ("u", "v")), RelationScheme("S", two.schema, ("k",))]
    whole = Reference("S", ("x", "y"), "P", ("u", "v"), B, GB, name="whole")
    with pytest.raises(DesignError):
        Catalog(base, [Reference("S", "x", "R", "a", N, GB, name="part"), whole])
    closed = Catalog(base, [Reference("S", "x", "R", "a", N, GB, name="part", overlap="closure"), whole])
    assert ConstraintGraph(closed).null_columns(closed.constraints[0]) == ("x", "y")


def test_design_errors(spark):
    R = RelationScheme("R", frame(spark, []).schema, ("a",))
    S = RelationScheme("S", frame(spark, []).schema, ("a",), ("b",))
    text = RelationScheme("X", spark.createDataFrame([], "a string, m map<string,int>").schema, ("a",))
    bad = [
        Reference("S", "b", "R", "a", None, GB), Reference("S", "b", "R", "b", B, GB), Inclusion("S", "b", "R", "b", N, GB),
        Reference("S", "b", "R", "a", N, GB), Reference("S", "b", "X", "a", B, GB), Inclusion("S", "b", "R", ("a", "b"), B, GB), Reference("S", "b", "Y", "a", B, GB),
    ]
    for c in bad:
        with pytest.raises(DesignError):
            Catalog([R, S, text], [c])
    with pytest.raises(DesignError):
        RelationScheme("Z", R.schema, ("nothing",))
    assert len([1 for loss in (B, C) for gain in OnGain]) == 4 and len([1 for loss in OnLoss for gain in OnGain]) == 6
    assert required_entries(Inclusion("S", "b", "R", "b", C, GB)) == {("LOST", "R", ("b",)): "required"}
    assert set(required_entries(Inclusion("S", "b", "R", "b", B, GS)).values()) == {"required", "accelerator"}


def test_operation_errors(spark):
    session = world(spark, B, GB, check_keys=True).session()
    for op in (Update("R", {"a": "a + 1"}), Delete("R", F.rand() < 0.5), Update("R", {"b": F.rand().cast("int")}), InsertRows("R", [(1, 5)])):
        with pytest.raises(OperationError):
            session.submit(op)


def test_dependencies_decide_the_support_test(spark):
    assert closure(("a",), [(("a",), ("b",)), (("b",), ("c",))]) == {"a", "b", "c"}
    scheme = RelationScheme("R", spark.createDataFrame([], "k int, x int, y int, z int").schema, ("k",), fds=((("x",), ("y",)),))
    assert not needs_support_test(frozenset({"x"}), ("x",), scheme) and not needs_support_test(frozenset({"y"}), ("x",), scheme)
    assert needs_support_test(frozenset({"z"}), ("x",), scheme) and needs_support_test(None, ("x",), scheme) and not needs_support_test(None, ("k",), scheme)


def test_qualifications(spark):
    df = frame(spark, [(1, 1), (2, None)])
    assert Qualification("a = 1 or a in (2, 3)").as_value_list(df, "a") == ["1", "2", "3"]
    assert Qualification("a = 1 and b = 2").as_value_list(df, "a") is None
    assert Qualification("a > b").references(df) == {"a", "b"}
    df.createOrReplaceTempView("some_rows")
    assert Qualification("exists (select 1 from some_rows s where s.a = b)").references(df) is None


def test_statements(spark):
    session = world(spark, B, GB).session()
    for text in ("DELETE FROM R WHERE a = 3", "INSERT INTO S VALUES (20, 1), (21, 8)", "UPDATE S SET b = b + 1 WHERE a = 10"):
        session.submit(parse_statement(spark, text))
    state = session.commit()
    assert rows(state["R"]) == [(1, 1), (2, 2)] and rows(state["S"]) == [(10, 2), (11, 2), (12, 2), (20, 1)]
    with pytest.raises(OperationError):
        parse_statement(spark, "MERGE INTO R USING S ON R.a = S.b WHEN MATCHED THEN DELETE")


def test_returning_naming_modifying_and_user_classes(spark):
    options = {"modify": {("R", "delete"): lambda op, state: Delete("R", "a = 3")}, "user_policies": {("c", "guest"): (B, GB)}}
    monitor = world(spark, C, GB, **options)
    session = monitor.session()
    session.submit(SelectInto("big", session.state["R"].where("a > 1"))).submit(DeleteReturning("R", "a = 1", ("a",), "gone"))
    assert rows(session.named["gone"]) == [(3,)] and session.named["big"].count() == 2
    guest = world(spark, C, GB, user_policies=options["user_policies"]).session("guest")
    guest.submit(Delete("R", "a = 1"))
    assert guest.state["R"].count() == 3


def test_cut_plans_keep_the_state(spark):
    session = world(spark, C, GB, cut_every=2).session()
    for k in range(6):
        session.submit(InsertRows("R", [(50 + k, k)]))
    session.submit(Delete("R", "a = 1"))
    state = session.commit()
    assert state["R"].count() == 8 and rows(state["S"]) == [(11, 2), (12, 2)]
    assert rows(audit(state, session.catalog)) == [("c", 0)]


def test_counted_rows(spark):
    provider = {"c": ValueProvider.constants(b=0)}
    _, session = run_session(world(spark, B, GB, count_rows=True), [Delete("R", "a >= 2"), InsertRows("S", [(20, 9), (21, 1)])])
    assert session.metrics.narrowed == {"0:c": 1, "1:c": 1}
    _, session = run_session(world(spark, C, GS, count_rows=True, providers=provider), [Delete("R", "a = 3"), InsertRows("S", [(20, 3)])])
    assert session.metrics.cancelled == 1 and session.metrics.frame(spark).first()["cancelled"] == 1


def test_executed_costs_and_ledger_measures(spark):
    """C1, C2, C4, C10, C12: counted from what ran, and from the entries."""
    session = world(spark, C, GB, r=((1, 1), (2, 2), (3, 3))).session()
    mark = Executed.mark(spark)
    session.submit(Delete("R", "a >= 2"))
    sizes = {r["kind"]: (r["n_values"], r["unreferenced"]) for r in ledger_sizes(session).collect()}
    assert sizes["LOST"] == (2, 1)
    session.commit()
    cost = Executed.since(spark, mark)
    assert cost.queries > 0 and cost.scans > 0 and cost.joins > 0 and cost.seconds > 0 and cost.shuffle_bytes >= 0
    key = ("LOST", "R", ("a",))
    assert tuple(exactness(session.ledger.lookup(*key), replay_lost([h["R"] for h in session.history], ("a",))).first()) == (0, 0)
    assert Executed.since(spark, Executed.mark(spark)).queries == 0


def test_two_statements_run_a_query_of_their_own(spark):
    """B6: the values are selected before the delete, by a statement that runs there and then."""
    ran = {}
    for returning in (True, False):
        session = world(spark, C, GB, returning=returning).session()
        mark = Executed.mark(spark)
        session.submit(Delete("R", "a = 2"))
        ran[returning] = Executed.since(spark, mark).queries
        assert rows(session.commit()["S"]) == [(10, 1)]
    assert ran == {True: 0, False: ran[False]} and ran[False] >= 1


def test_providers(spark):
    missing = frame(spark, [(7, 0), (8, 0)]).select("a")
    target = frame(spark, [(1, 1)])
    scheme = RelationScheme("R", target.schema, ("a",))
    table = spark.createDataFrame([(7, 70), (9, 90)], "a int, b int")
    assert rows(ValueProvider.lookup(table, "a").rows(missing, scheme, target)) == [(7, 70)]
    assert rows(ValueProvider.expressions({"b": "a * 2"}).rows(missing, scheme, target)) == [(7, 14), (8, 16)]
    assert rows(ValueProvider.udf(lambda df: df.withColumn("b", F.lit(5))).rows(missing, scheme, target)) == [(7, 5), (8, 5)]
    session = world(spark, B, GS, providers={"c": ValueProvider.lookup(table, "a")}).session()
    session.submit(InsertRows("S", [(20, 7)]))
    assert (7, 70) in rows(session.commit()["R"])
    refused = world(spark, B, GS, providers={"c": ValueProvider.lookup(table, "a")}).session()
    refused.submit(InsertRows("S", [(20, 8)]))
    with pytest.raises(SessionAborted, match="without a row"):
        refused.commit()


def test_cheap_tests_come_first(spark):
    small, large = spark.range(9).selectExpr("cast(id as int) as a", "cast(id as int) as b"), spark.range(100_000).selectExpr("cast(id as int) as a", "cast(id as int) as b")
    schemes = [RelationScheme(n, small.schema, ("a",)) for n in ("R", "S", "L")]
    cs = [Reference("L", "b", "R", "a", B, GB, name="large"), Reference("S", "b", "R", "a", B, GB, name="small")]
    session = Monitor(Catalog(schemes, cs), {"R": small, "S": small, "L": large}).session()
    assert [c.name for c, _ in order_tests(session, [(c, "LOSS") for c in cs])] == ["small", "large"]


def test_scripts_of_statements(spark):
    session = run_script(world(spark, B, GB).session(), ["INSERT INTO R VALUES (7, 7)", "INSERT INTO S VALUES (30, 7)", "DELETE FROM R WHERE a = 3"])
    assert (30, 7) in rows(session.state["S"]) and rows(session.state["R"]) == [(1, 1), (2, 2), (7, 7)]


def test_compiled_scripts(spark):
    """B9 for every kind of operation and option, run statement by statement."""
    R, S = frame(spark, [(1, 1), (2, 2), (3, 2), (4, 4)]), frame(spark, [(10, 1), (11, 2), (12, None)])
    new = frame(spark, [(20, 3), (21, 9), (22, None)])
    new.createOrReplaceTempView("new_s")

    def after(c, op, text, change=None, fill=None, state=None):
        catalog = Catalog([RelationScheme("R", R.schema, ("a",)), RelationScheme("S", S.schema, ("a",), () if c.is_reference else ("b",))], [c])
        script = baselines.precompile([op], catalog, [text], [change or {}], fill)
        assert all(s.text.split()[0] in ("INSERT", "DELETE", "UPDATE") for s in script)
        out = baselines.run_compiled(script, state or {"R": R, "S": S})
        assert is_consistent(out, catalog)
        return {n: sorted(map(tuple, d.collect()), key=repr) for n, d in out.items()}

    ref = lambda loss, gain: Reference("S", "b", "R", "a", loss, gain, name="c")
    inc = lambda loss, gain: Inclusion("S", "b", "R", "b", loss, gain, name="c")
    full = frame(spark, [(10, 1), (11, 2)])
    assert after(ref(B, GB), Delete("R", "a <> 3"), "a <> 3")["R"] == [(1, 1), (2, 2), (3, 2)]
    assert after(inc(B, GB), Delete("R", "a < 3"), "a < 3", state={"R": R, "S": full})["R"] == [(1, 1), (3, 2), (4, 4)]
    assert after(ref(C, GB), Delete("R", "a = 2"), "a = 2")["S"] == [(10, 1), (12, None)]
    assert after(ref(N, GB), Delete("R", "a = 2"), "a = 2")["S"] == [(10, 1), (11, None), (12, None)]
    assert after(ref(B, GB), InsertRows("S", new), "new_s")["S"] == [(10, 1), (11, 2), (12, None), (20, 3), (22, None)]
    assert (9, 5) in after(ref(B, GS), InsertRows("S", new), "new_s", fill={"R": {"b": "5"}})["R"]
    assert after(ref(B, GB), Update("S", {"b": "b + 3"}), "true", {"b": "b + 3"})["S"] == [(10, 4), (11, 2), (12, None)]
    assert after(inc(B, GB), Update("R", {"b": "b + 1"}), "a < 3", {"b": "b + 1"}, state={"R": R, "S": full})["R"] == [(1, 1), (2, 3), (3, 2), (4, 4)]
