"""Every worked session of the paper on the bundled tables. Each function returns a final relation or a value set."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines
from .audit import audit, lemma_report
from .catalog import Catalog, Inclusion, OnGain, OnLoss, Reference, RelationScheme, group_uniform, needs_support_test
from .correct import missing_as_printed
from .frames import checkpoint_folder, semi
from .ledger import fold_session
from .metrics import Executed
from .operations import Delete, DeleteReturning, InsertRows, Qualification, Update
from .providers import ValueProvider
from .schemas import constraint, relation, setup
from .session import Monitor, Options, run_session
from .sources.store import SnapshotStore

B, C, N, S = OnLoss.BLOCK, OnLoss.CASCADE, OnLoss.NULLIFY, OnGain.SUPPLY
GB = OnGain.BLOCK
D1, D2 = "n_chars < 500", "c_acctbal < 0"
D4 = "c_nationkey in (3, 4) or c_acctbal < 0"
U2 = "c_nationkey between 3 and 5 or (c_acctbal < 0 and c_nationkey between 6 and 22)"
CUSTOMER = {"c_name": "new", "c_nationkey": 0, "c_acctbal": 0.0, "c_mktsegment": "none"}


def _go(spark, sf_dir, constraints, ops, options=None, replaced=None, extra=()):
    catalog, state = setup(spark, sf_dir, constraints, replaced, extra)
    return run_session(Monitor(catalog, state, options), ops)


def _open(spark, sf_dir, constraints, ops, options=None, replaced=None, extra=()):
    """The session before it is settled."""
    catalog, state = setup(spark, sf_dir, constraints, replaced, extra)
    session = Monitor(catalog, state, options).session()
    for op in ops:
        session.submit(op)
    return session


def _counts(**frames: DataFrame) -> DataFrame:
    parts = [df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("relation"), "n") for name, df in frames.items()]
    return reduce(DataFrame.unionByName, parts)


def _scalar(df: DataFrame, expr: str):
    return df.agg(F.expr(expr)).first()[0]


# one reference


def ref_block_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("BD")], [Delete("documents", D1)])
    return state["documents"].select("doc_id", "n_chars")


def ref_cascade_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("BD", C)], [Delete("documents", D1)])
    return state["labels"].select("doc_id", "quality", "toxic")


def delete_returning_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    session = _open(spark, sf_dir, [constraint("BD", C)], [DeleteReturning("documents", D1, ("doc_id",), "gone")])
    return session.named["gone"]


def collect_referenced(spark: SparkSession, sf_dir: str) -> DataFrame:
    session = _open(spark, sf_dir, [constraint("BD", C)], [Delete("documents", D1)], Options(collect="referenced"))
    return session.ledger.lookup("LOST", "documents", ("doc_id",))


def ref_nullify_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("OC", N)], [Delete("customer", D2)])
    return state["orders"].select("o_orderkey", "o_custkey")


def _new_orders(rows: DataFrame) -> DataFrame:
    return rows.select("o_orderkey", "o_custkey", F.lit("O").alias("o_orderstatus"), F.lit(1.0).alias("o_totalprice"), F.lit(None).cast("timestamp_ntz").alias("o_orderdate"), F.lit("new").alias("o_orderpriority"))


def ref_block_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    top = _scalar(relation(spark, sf_dir, "customer"), "max(c_custkey)")
    tried = spark.range(0, 2 * top + 1, 50).select((F.col("id") + 10_000_000).alias("o_orderkey"), F.col("id").alias("o_custkey"))
    none = spark.range(20_000_000, 20_000_002).select(F.col("id").alias("o_orderkey"), F.lit(None).cast("long").alias("o_custkey"))
    state, _ = _go(spark, sf_dir, [constraint("OC")], [InsertRows("orders", _new_orders(tried.unionByName(none)))])
    return state["orders"].where("o_orderkey >= 10000000").select("o_orderkey", "o_custkey")


def ref_supply_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    top = _scalar(relation(spark, sf_dir, "customer"), "max(c_custkey)")
    tried = spark.range(top - 1, top + 6).select((F.col("id") + 10_000_000).alias("o_orderkey"), F.col("id").alias("o_custkey"))
    state, _ = _go(spark, sf_dir, [constraint("OC", B, S)], [InsertRows("orders", _new_orders(tried))], Options(providers={"OC": ValueProvider.constants(**CUSTOMER)}))
    return state["customer"].where(f"c_custkey > {top}").select("c_custkey", "c_name", "c_nationkey")


def _customer_row(key: int, nation: int = 0) -> list[tuple]:
    return [(key, "new", nation, 0.0, "none")]


def _parent_child(spark: SparkSession, sf_dir: str, child_first: bool) -> DataFrame:
    k = _scalar(relation(spark, sf_dir, "customer"), "max(c_custkey)") + 1
    order = InsertRows("orders", _new_orders(spark.range(k, k + 1).select((F.col("id") + 10_000_000).alias("o_orderkey"), F.col("id").alias("o_custkey"))))
    parent = InsertRows("customer", _customer_row(k))
    state, session = _go(spark, sf_dir, [constraint("OC")], [order, parent] if child_first else [parent, order])
    avoided = spark.range(session.metrics.tests_avoided)
    return _counts(customer=state["customer"].where(f"c_custkey = {k}"), orders=state["orders"].where(f"o_custkey = {k}"), avoided_lookups=avoided)


def parent_then_child(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _parent_child(spark, sf_dir, False)


def child_then_parent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _parent_child(spark, sf_dir, True)


def _override() -> list:
    return [Delete("customer", "c_custkey = 1"), Update("orders", {"o_custkey": "cast(null as bigint)"}, "o_custkey = 1"), Delete("customer", "c_custkey = 2")]


def user_nullify_overrides(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("OC", C)], _override())
    return state["orders"].select("o_orderkey", "o_custkey")


def immediate_differs(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("OC", C)], _override(), Options(timing="immediate"))
    return state["orders"].select("o_orderkey", "o_custkey")


# corrective operations that meet other constraints


def corrective_blocked_rolls_back(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, session = _go(spark, sf_dir, [constraint("OC", C), constraint("LO")], [Delete("customer", D2)])
    return _counts(customer=state["customer"], orders=state["orders"], given_up=spark.range(1 if session.metrics.rollback_at >= 0 else 0))


def corrective_allowed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The user removes the lines of the debtors' orders first, so the cascade to these orders is blocked by none."""
    orders, customer = relation(spark, sf_dir, "orders"), relation(spark, sf_dir, "customer")
    debtors = f"{D2} and c_nationkey < 8"
    orders.join(customer.where(debtors), F.col("o_custkey") == F.col("c_custkey"), "left_semi").createOrReplaceTempView("debtors_orders")
    lines = "exists (select 1 from debtors_orders e where e.o_orderkey = l_orderkey)"
    state, _ = _go(spark, sf_dir, [constraint("OC", C), constraint("LO")], [Delete("lineitem", lines), Delete("customer", debtors)])
    return state["orders"].select("o_orderkey", "o_custkey")


def _interference(spark: SparkSession, sf_dir: str, order: str) -> DataFrame:
    labels = relation(spark, sf_dir, "labels")
    d = relation(spark, sf_dir, "documents").join(labels, "doc_id", "left_anti").agg(F.min("doc_id")).first()[0]
    provider = ValueProvider.constants(text="restored", lang="en", source="none", n_chars=8)
    ops = [Delete("documents", f"doc_id = {d}"), InsertRows("labels", [(d, 1, 0)])]
    state, _ = _go(spark, sf_dir, [constraint("BD", C, S)], ops, Options(order=order, providers={"BD": provider}))
    return _counts(documents=state["documents"].where(f"doc_id = {d}"), labels=state["labels"].where(f"doc_id = {d}"))


def interference_insert_first(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _interference(spark, sf_dir, "insertions_first")


def interference_delete_first(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _interference(spark, sf_dir, "deletions_first")


def edge_regain_existing(spark: SparkSession, sf_dir: str) -> DataFrame:
    row = _new_orders(spark.range(1).select(F.lit(30_000_000).cast("long").alias("o_orderkey"), F.lit(1).cast("long").alias("o_custkey")))
    options = Options(providers={"OC": ValueProvider.constants(**CUSTOMER)})
    state, _ = _go(spark, sf_dir, [constraint("OC", C, S)], [Delete("customer", "c_custkey = 1"), InsertRows("orders", row)], options)
    return state["orders"].select("o_orderkey", "o_custkey")


# recursion


def _deep(spark: SparkSession, sf_dir: str, **options):
    return _go(spark, sf_dir, [constraint(n, C) for n in ("NR", "CN", "OC", "LO")], [Delete("region", "r_name = 'ASIA'")], Options(**options))


def deep_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(level, relation, removed) of a cascade through four constraints."""
    _, session = _deep(spark, sf_dir)
    start, end = session.history[0], session.state
    rows = []
    for level, name in enumerate(("region", "nation", "customer", "orders", "lineitem")):
        counts = start[name].agg(F.count(F.lit(1)).alias("a")).crossJoin(end[name].agg(F.count(F.lit(1)).alias("b")))
        rows.append(counts.select(F.lit(level).alias("level"), F.lit(name).alias("relation"), (F.col("a") - F.col("b")).alias("removed")))
    return reduce(DataFrame.unionByName, rows)


def deep_cascade_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _deep(spark, sf_dir)[0]["customer"].select("c_custkey", "c_nationkey")


def deep_cascade_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _deep(spark, sf_dir)[0]["orders"].select("o_orderkey", "o_custkey")


def deep_cascade_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _deep(spark, sf_dir)[0]["lineitem"].groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n_lines"))


def self_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("TT", C)], [Delete("conversation_tree", "turn = 2")])
    return state["conversation_tree"].select("conv_id", "turn", "prev_turn")


# inclusions whose target is no key


def _new_suppliers(spark: SparkSession, low: int = 20, high: int = 30) -> InsertRows:
    return InsertRows("supplier", spark.range(low, high + 1).select((F.col("id") + 900_000).alias("s_suppkey"), F.lit("new").alias("s_name"), F.col("id").cast("int").alias("s_nationkey"), F.lit(0.0).alias("s_acctbal")))


def _keyed() -> Options:
    filled = {"c_name": F.lit("new"), "c_acctbal": F.lit(0.0), "c_mktsegment": F.lit("none")}
    return Options(providers={"SC": ValueProvider.keyed("c_custkey", filled)})


def ind_block_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("SC")], [Delete("customer", D4)])
    return state["customer"].select("c_custkey", "c_nationkey")


def ind_cascade_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("SC", C)], [Delete("customer", D4)])
    return state["supplier"].select("s_suppkey", "s_nationkey")


def ind_block_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("SC")], [_new_suppliers(spark)])
    return state["supplier"].where("s_suppkey >= 900000").select("s_suppkey", "s_nationkey")


def ind_supply_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("SC", B, S)], [_new_suppliers(spark)], _keyed())
    return state["customer"].where("c_name = 'new'").select("c_custkey", "c_nationkey")


def _gained_and_lost(spark: SparkSession) -> list:
    return [Delete("customer", "c_nationkey = 24"), Delete("supplier", "s_nationkey = 24"), _new_suppliers(spark, 24, 25)]


def ind_supply_insert_accelerated(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("SC", C, S)], _gained_and_lost(spark), _keyed())
    return state["customer"].where("c_name = 'new'").select("c_nationkey")


def ind_supply_values_as_printed(spark: SparkSession, sf_dir: str) -> DataFrame:
    session = _open(spark, sf_dir, [constraint("SC", C, S)], _gained_and_lost(spark), _keyed())
    return missing_as_printed(session, session.catalog.constraints[0])


def ind_block_update_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("SC")], [Update("supplier", {"s_nationkey": "s_nationkey + 3"}, "s_acctbal < 5000")])
    return state["supplier"].select("s_suppkey", "s_nationkey")


_SHIFT = {"c_nationkey": "c_nationkey + 1"}


def ind_block_update_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("SC")], [Update("customer", _SHIFT, U2)])
    return state["customer"].select("c_custkey", "c_nationkey")


def ind_block_update_target_single_pass(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("SC")], [Update("customer", _SHIFT, U2)], Options(update_mode="single_pass"))
    return state["customer"].select("c_custkey", "c_nationkey")


def ind_cascade_update(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("SC", C)], [Update("customer", _SHIFT, U2)])
    return state["supplier"].select("s_suppkey", "s_nationkey")


def _both(state) -> DataFrame:
    customers = state["customer"].select(F.lit("customer").alias("relation"), F.col("c_custkey").alias("key"), F.col("c_nationkey").alias("nation"))
    return customers.unionByName(state["supplier"].select(F.lit("supplier").alias("relation"), F.col("s_suppkey").alias("key"), F.col("s_nationkey").alias("nation")))


def ind_block_block(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _both(_go(spark, sf_dir, [constraint("SC")], [Delete("customer", D4), _new_suppliers(spark)])[0])


def ind_cascade_supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _both(_go(spark, sf_dir, [constraint("SC", C, S)], [Delete("customer", D4), _new_suppliers(spark)], _keyed())[0])


# the ledger

_LOST, _GAINED = ("LOST", "customer", ("c_nationkey",)), ("GAINED", "supplier", ("s_nationkey",))


def lost_after_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _open(spark, sf_dir, [constraint("SC", C)], [Delete("customer", D4)]).ledger.lookup(*_LOST)


def lost_after_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _open(spark, sf_dir, [constraint("SC", C)], [Delete("customer", D4), InsertRows("customer", _customer_row(10_000_000, 3))]).ledger.lookup(*_LOST)


def lost_after_update(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _open(spark, sf_dir, [constraint("SC", C)], [Update("customer", _SHIFT, "c_nationkey between 3 and 5")]).ledger.lookup(*_LOST)


def gained_after_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _open(spark, sf_dir, [constraint("SC", B, S)], [_new_suppliers(spark)]).ledger.lookup(*_GAINED)


def gained_after_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _open(spark, sf_dir, [constraint("SC", B, S)], [_new_suppliers(spark), Delete("supplier", "s_nationkey in (25, 26)")]).ledger.lookup(*_GAINED)


def _swap(spark: SparkSession, sf_dir: str, precision: str) -> DataFrame:
    op = Update("supplier", {"s_nationkey": "case when s_nationkey = 3 then 4 else 3 end"}, "s_nationkey in (3, 4)")
    return _open(spark, sf_dir, [constraint("SC", B, S)], [op], Options(precision=precision)).ledger.lookup(*_GAINED)


def gained_after_update(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _swap(spark, sf_dir, "exact")


def gained_after_update_as_published(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _swap(spark, sf_dir, "as_published")


def fast_reject_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Source values of a candidate insert that the lost-set alone rejects."""
    lost = _open(spark, sf_dir, [constraint("SC", C)], [Delete("customer", D4)]).ledger.lookup(*_LOST)
    return spark.range(10).select(F.col("id").cast("int").alias("s_nationkey")).join(lost, F.col("s_nationkey") == F.col("c_nationkey"), "left_semi")


def fast_reject_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Listed target values of a delete that the gained-set alone protects."""
    session = _open(spark, sf_dir, [constraint("SC", B, S)], [_new_suppliers(spark)])
    listed = Qualification("c_nationkey in (25, 26, 3)").value_rows(session.state["customer"], "c_nationkey")
    return semi(listed, ("c_nationkey",), session.ledger.lookup(*_GAINED), ("s_nationkey",))


def ledger_prune(spark: SparkSession, sf_dir: str) -> DataFrame:
    session = _open(spark, sf_dir, [constraint("OC", C)], _override())
    key = ("LOST", "customer", ("c_custkey",))
    return session.ledger.prune(*key[1:], [(session.state["orders"], ("o_custkey",))]).lookup(*key)


def fold_session_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The session of lost_after_insert as row changes, folded in one shuffle."""
    customer = relation(spark, sf_dir, "customer")
    start = customer.select("c_nationkey", F.lit(0).alias("seq"), F.lit(1).alias("delta"))
    gone = customer.where(D4).select("c_nationkey", F.lit(1).alias("seq"), F.lit(-1).alias("delta"))
    new = spark.range(1).select(F.lit(3).alias("c_nationkey"), F.lit(2).alias("seq"), F.lit(1).alias("delta"))
    return fold_session(start.unionByName(gone).unionByName(new), ("c_nationkey",)).where("lost or gained")


def lemma_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    session = _open(spark, sf_dir, [constraint("SC", C, S)], [Delete("customer", D4), _new_suppliers(spark)], _keyed())
    return lemma_report(session, session.catalog.constraints[0])


# composites, overlaps, nulls, audits


def composite_inclusion(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("PAIR")], [Delete("customer", "c_acctbal > 5000 or c_nationkey = 7")])
    return state["customer"].select("c_custkey")


def uniform_shortcut(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per qualification: whether the declared dependencies ask for the sole-support test, and whether the data would."""
    customer = relation(spark, sf_dir, "customer")
    nation = relation(spark, sf_dir, "nation").withColumnRenamed("n_nationkey", "c_nationkey")
    joined = customer.join(nation, "c_nationkey")
    scheme = RelationScheme("customer_nation", joined.schema, ("c_custkey",), fds=((("c_nationkey",), ("n_regionkey", "n_name")),))
    rows = []
    for name, text in (("value", "c_nationkey = 3"), ("determined", "n_regionkey = 2"), ("other", "c_acctbal < 0")):
        q = Qualification(text)
        need = needs_support_test(q.references(joined), ("c_nationkey",), scheme)
        rows.append(group_uniform(joined, ("c_nationkey",), q.hit()).select(F.lit(name).alias("qualification"), F.lit(need).alias("needs_test"), "uniform"))
    return reduce(DataFrame.unionByName, rows)


def overlap_nullify(spark: SparkSession, sf_dir: str) -> DataFrame:
    cs = [constraint("LP", N, overlap="closure"), constraint("LPS")]
    state, _ = _go(spark, sf_dir, cs, [Delete("part", "p_size = 7")])
    return state["line_keyed"].select("line_id", "l_partkey", "l_suppkey")


def partial_null_reference(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = relation(spark, sf_dir, "line_keyed")
    part = F.when(F.col("line_id") % 3 == 0, F.col("l_partkey"))
    supp = F.when(F.col("line_id") % 3 != 1, F.col("l_suppkey"))
    rows = lines.withColumns({"line_id": F.col("line_id") + 100_000_000, "l_partkey": part, "l_suppkey": supp})
    state, _ = _go(spark, sf_dir, [constraint("LPS")], [InsertRows("line_keyed", rows)])
    return state["line_keyed"].where("line_id > 100000000").select("line_id", "l_partkey", "l_suppkey")


AUDITED = ("NR", "CN", "SN", "OC", "LO", "BD", "EC", "ED", "SC", "CS", "OL", "PL", "CO", "PAIR")


def audit_initial(spark: SparkSession, sf_dir: str) -> DataFrame:
    catalog, state = setup(spark, sf_dir, [constraint(n) for n in AUDITED])
    return audit(state, catalog)


def events_customer_block(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("EC")], [Delete("customer", D2)])
    return state["customer"].select("c_custkey", "c_acctbal")


def document_families(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("BD", C), constraint("ED", C)], [Delete("documents", D1)])
    return state["labels"].select(F.lit("labels").alias("relation"), F.col("doc_id").alias("id")).unionByName(state["embeddings"].select(F.lit("embeddings").alias("relation"), F.col("vec_id").alias("id")))


def policy_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One session of six operations for each of the four and six pairs of options: references of orders to customers by key, inclusions of suppliers' nations in customers'."""
    r = relation(spark, sf_dir, "customer").select(F.col("c_custkey").cast("long").alias("a"), F.col("c_nationkey").cast("long").alias("b"))
    orders = relation(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("a"), F.col("o_custkey").cast("long").alias("b"))
    suppliers = relation(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("a"), F.col("s_nationkey").cast("long").alias("b"))
    rows = []
    for kind, target, s in ((Reference, "a", orders), (Inclusion, "b", suppliers)):
        # above all there are, and left alone by the other operations
        free = [x // 10 * 10 for x in r.agg(F.max("a"), F.max(target)).first()] + [_scalar(s, "max(a)") // 10 * 10]
        for loss in (B, C, N) if kind is Reference else (B, C):
            for gain in (GB, S):
                c = kind("S", "b", "R", target, loss, gain, name="c")
                schemes = [RelationScheme("R", r.schema, ("a",)), RelationScheme("S", s.schema, ("a",), () if kind is Reference else ("b",))]
                provider = ValueProvider.constants(b=0) if target == "a" else ValueProvider.keyed("a", {})
                ops = [
                    InsertRows("S", [(free[2] + 10, free[1] + 19)]), Delete("R", f"{target} % 10 = 1"), Update("S", {"b": "b + 1"}, "b % 10 = 3"),
                    Update("R", {"b": "b + 10"}, "b = 5"), Delete("S", "a % 10 = 5"), InsertRows("R", [(free[0] + 17, 7)]),
                ]
                state, _ = run_session(Monitor(Catalog(schemes, [c]), {"R": r, "S": s}, Options(providers={"c": provider})), ops)
                sums = _counts(R=state["R"], S=state["S"]).groupBy().pivot("relation", ["R", "S"]).agg(F.first("n"))
                bad = audit(state, Catalog(schemes, [c])).select(F.col("violations").alias("dangling"))
                label = f"{'reference' if kind is Reference else 'inclusion'} {loss.value} {gain.value}"
                rows.append(sums.crossJoin(bad).select(F.lit(label).alias("options"), F.col("R").alias("rows_r"), F.col("S").alias("rows_s"), "dangling"))
    return reduce(DataFrame.unionByName, rows)


# alternatives


def priority_policy(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = baselines.priority_policy([constraint("BD")], {"documents": 2, "labels": 1})
    return _go(spark, sf_dir, c, [Delete("documents", D1)])[0]["labels"].select("doc_id", "quality", "toxic")


def precompiled_script(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a guarded blocking delete, compiled beforehand, leaves."""
    catalog, state = setup(spark, sf_dir, [constraint("BD")])
    script = baselines.precompile([Delete("documents", D1)], catalog, [D1])
    return baselines.run_compiled(script, state)["documents"].select("doc_id", "n_chars")


def precompiled_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A guarded insert, compiled beforehand: the suppliers whose nation has customers."""
    catalog, state = setup(spark, sf_dir, [constraint("SC")])
    op = _new_suppliers(spark)
    op.rows.createOrReplaceTempView("tried_suppliers")
    after = baselines.run_compiled(baselines.precompile([op], catalog, ["tried_suppliers"]), state)
    return after["supplier"].where("s_suppkey >= 900000").select("s_suppkey", "s_nationkey")


def precompiled_update(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A guarded update of a source, compiled beforehand."""
    catalog, state = setup(spark, sf_dir, [constraint("SC")])
    text, change = "s_acctbal < 5000", {"s_nationkey": "s_nationkey + 3"}
    script = baselines.precompile([Update("supplier", change, text)], catalog, [text], [change])
    return baselines.run_compiled(script, state)["supplier"].select("s_suppkey", "s_nationkey")


def precompiled_nullify(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A delete whose loss is nullified by a whole-constraint test at the end of the script."""
    catalog, state = setup(spark, sf_dir, [constraint("OC", N)])
    script = baselines.precompile([Delete("customer", D2)], catalog, [D2])
    return baselines.run_compiled(script, state)["orders"].select("o_orderkey", "o_custkey")


def precompiled_supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An insert whose missing targets are made at the end of the script."""
    catalog, state = setup(spark, sf_dir, [constraint("OC", B, S)])
    top = _scalar(state["customer"], "max(c_custkey)")
    tried = spark.range(top - 1, top + 6).select((F.col("id") + 10_000_000).alias("o_orderkey"), F.col("id").alias("o_custkey"))
    op = InsertRows("orders", _new_orders(tried))
    op.rows.createOrReplaceTempView("tried_orders")
    fill = {"customer": {"c_name": "'new'", "c_nationkey": "0", "c_acctbal": "0.0D", "c_mktsegment": "'none'"}}
    after = baselines.run_compiled(baselines.precompile([op], catalog, ["tried_orders"], fill=fill), state)
    return after["customer"].where(f"c_custkey > {top}").select("c_custkey", "c_name", "c_nationkey")


# several constraints at once


def self_and_other_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns refer to the turn before, and speakers to turns: a turn spared for a speaker spares the turns before it."""
    turns = relation(spark, sf_dir, "conversation_tree").select("conv_id", "turn", "prev_conv", "prev_turn")
    cited = turns.where("turn = 3").select(F.col("conv_id").alias("q_conv"), F.col("turn").alias("q_turn"), F.col("conv_id").alias("q_id"))
    schemes = [RelationScheme("turns", turns.schema, ("conv_id", "turn")), RelationScheme("citation", cited.schema, ("q_id",))]
    own = Reference("turns", ("prev_conv", "prev_turn"), "turns", ("conv_id", "turn"), B, GB)
    other = Reference("citation", ("q_conv", "q_turn"), "turns", ("conv_id", "turn"), B, GB)
    state, _ = run_session(Monitor(Catalog(schemes, [own, other]), {"turns": turns, "citation": cited}), [Delete("turns", "true")])
    return state["turns"].select("conv_id", "turn")


def self_and_other_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All turns inserted at once, each owned by a customer of its number: without the owner, a turn and all after it are dropped."""
    turns = relation(spark, sf_dir, "conversation_tree").select("conv_id", "turn", "prev_conv", "prev_turn", (F.col("conv_id") + 100 * F.col("turn")).alias("owner"))
    customer = relation(spark, sf_dir, "customer").where("c_acctbal >= 0")
    schemes = [RelationScheme("turns", turns.schema, ("conv_id", "turn")), RelationScheme("customer", customer.schema, ("c_custkey",))]
    own = Reference("turns", ("prev_conv", "prev_turn"), "turns", ("conv_id", "turn"), B, GB)
    other = Reference("turns", "owner", "customer", "c_custkey", B, GB)
    state, _ = run_session(Monitor(Catalog(schemes, [own, other]), {"turns": turns.limit(0), "customer": customer}), [InsertRows("turns", turns)])
    return state["turns"].select("conv_id", "turn")


def cascade_after_sparing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A delete of two nations' customers that orders narrow: suppliers go only if no spared customer is left in their nation."""
    state, _ = _go(spark, sf_dir, [constraint("SC", C), constraint("OC")], [Delete("customer", "c_nationkey in (3, 4)")])
    return state["supplier"].select("s_suppkey", "s_nationkey")


def two_sources_referenced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Collecting referenced values alone, with two sources: both lose their rows."""
    state, _ = _go(spark, sf_dir, [constraint("SN", C), constraint("CN", C)], [Delete("nation", "n_regionkey = 2")], Options(collect="referenced"))
    return _both(state)


def store_null_swap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A durable commit of rows whose value moves between two columns, one of them null before and after."""
    rows = relation(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.lit(None).cast("long").alias("moved"))
    store = SnapshotStore(spark, f"{checkpoint_folder(spark)}/null swap {uuid.uuid4().hex}")
    store.create({"orders": rows}, {"orders": ("o_orderkey",)})
    swap = F.col("o_orderkey") % 2 == 0
    after = store.read()["orders"].select("o_orderkey", F.when(~swap, F.col("o_custkey")).alias("o_custkey"), F.when(swap, F.col("o_custkey")).alias("moved"))
    store.commit({"orders": after}, 1)
    return store.read()["orders"]


def ledger_saves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """New lines, parts that they support, and a delete of these lines by value list: the ledger decides both without a look at lineitem."""
    top = _scalar(relation(spark, sf_dir, "part"), "max(p_partkey)")
    state, _ = _ledger_saves(spark, sf_dir, top)
    return _counts(lines=state["lineitem"].where(f"l_partkey > {top}"), parts=state["part"].where(f"p_partkey > {top}"))


def _ledger_saves_ops(spark: SparkSession, sf_dir: str, top: int) -> list:
    lines, part = relation(spark, sf_dir, "lineitem"), relation(spark, sf_dir, "part")
    own = ("l_orderkey", "l_partkey", "l_linenumber")
    new = spark.range(top + 1, top + 4).select(*[(F.col("id") if f.name in own else F.lit(None)).cast(f.dataType).alias(f.name) for f in lines.schema])
    made = spark.range(top + 1, top + 4).select(*[(F.col("id") if f.name == "p_partkey" else F.lit(None)).cast(f.dataType).alias(f.name) for f in part.schema])
    return [InsertRows("lineitem", new), InsertRows("part", made), Delete("lineitem", f"l_partkey in ({top + 1}, {top + 2})")]


def _ledger_saves(spark: SparkSession, sf_dir: str, top: int, options: Options | None = None):
    return _go(spark, sf_dir, [constraint("PL")], _ledger_saves_ops(spark, sf_dir, top), options)


def full_check_after_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    catalog, state = setup(spark, sf_dir, [constraint("BD")])
    return baselines.full_check({**state, "documents": state["documents"].where(f"not ({D1})")}, catalog)


def reject_operation(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, _ = _go(spark, sf_dir, [constraint("BD")], [Delete("documents", D1)], Options(policy="reject_op"))
    return _counts(documents=state["documents"], labels=state["labels"])


def narrowed_triggers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Narrowing a corrective operation leaves orders without a customer."""
    cs = [constraint("OC", C), constraint("LO")]
    state, session = _go(spark, sf_dir, cs, [Delete("customer", D2)], Options(narrow_triggers=True))
    return audit(state, session.catalog).where("constraint = 'OC'")


def single_operation_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    catalog, state = setup(spark, sf_dir, [constraint("OC", C)])
    out = baselines.single_operation_sessions(Monitor(catalog, state), _override())
    return out["orders"].select("o_orderkey", "o_custkey")


def _case(spark: SparkSession, sf_dir: str, base: str) -> tuple[list[Inclusion], list, str, tuple[str, ...]]:
    """(constraints, operations, relation to look at, its columns) of a benched workload."""
    if base == "ledger_saves":
        return [constraint("PL")], _ledger_saves_ops(spark, sf_dir, _scalar(relation(spark, sf_dir, "part"), "max(p_partkey)")), "lineitem", ("l_partkey",)
    return {
        "ref_block_delete": ([constraint("BD")], [Delete("documents", D1)], "documents", ("doc_id", "n_chars")),
        "deep_cascade_orders": ([constraint(n, C) for n in ("NR", "CN", "OC", "LO")], [Delete("region", "r_name = 'ASIA'")], "orders", ("o_orderkey", "o_custkey")),
        "ind_block_delete": ([constraint("SC")], [Delete("customer", D4)], "customer", ("c_custkey", "c_nationkey")),
        "ind_cascade_delete": ([constraint("SC", C)], [Delete("customer", D4)], "supplier", ("s_suppkey", "s_nationkey")),
        "ind_block_update_target": ([constraint("SC")], [Update("customer", _SHIFT, U2)], "customer", ("c_custkey", "c_nationkey")),
        "lost_after_update": ([constraint("SC", C)], [Update("customer", _SHIFT, "c_nationkey between 3 and 5")], "customer", ("c_nationkey",)),
    }[base]


def _variant(base: str, variant: str):
    """A workload under one of the alternatives; the final state must be the same."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        o = baselines.options_of(variant)
        cs, ops, name, columns = _case(spark, sf_dir, base)
        if base == "lost_after_update":
            return _open(spark, sf_dir, cs, ops, o).ledger.lookup(*_LOST)
        state = _go(spark, sf_dir, cs, ops, o)[0]
        if base == "ledger_saves":
            top = _scalar(relation(spark, sf_dir, "part"), "max(p_partkey)")
            return _counts(lines=state["lineitem"].where(f"l_partkey > {top}"), parts=state["part"].where(f"p_partkey > {top}"))
        return state[name].select(*columns)

    return run


def with_full_check(spark: SparkSession, sf_dir: str, base: str) -> DataFrame:
    """B1 on a benched workload: apply the operations, test the whole state, keep it or not."""
    cs, ops, name, columns = _case(spark, sf_dir, base)
    catalog, state = setup(spark, sf_dir, cs)
    return baselines.run_with_full_check(Monitor(catalog, state), ops)[name].select(*columns)


BENCHED = ("ref_block_delete", "deep_cascade_orders", "ind_block_delete", "ind_cascade_delete", "ind_block_update_target", "lost_after_update", "ledger_saves")
SAME_STATE = ("no_ledger", "referenced_collection", "self_antijoin", "always_test")


def _cost_sessions(spark: SparkSession) -> dict:
    order = _new_orders(spark.range(1).select(F.lit(10_000_000).cast("long").alias("o_orderkey"), F.lit(9_000_000).cast("long").alias("o_custkey")))
    blocked = [InsertRows("customer", _customer_row(9_000_000)), InsertRows("orders", order), Delete("customer", D2)]
    return {"blocking": ([constraint("OC")], blocked), "propagating": ([constraint("SC", C, S)], [Delete("customer", D4), _new_suppliers(spark)])}


def session_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tests run and avoided, and corrective operations, of a blocking and of a propagating session under every alternative that ends in the same state."""
    rows = []
    for variant in ("default", *SAME_STATE, "two_statements"):
        for name, (cs, ops) in _cost_sessions(spark).items():
            _, session = _go(spark, sf_dir, cs, ops, baselines.options_of(variant, _keyed()))
            counted = session.metrics.frame(spark).select("tests_run", "tests_avoided", "fired", "propagated_rows")
            rows.append(counted.select(F.lit(name).alias("session"), F.lit(variant).alias("variant"), *[F.col(c).cast("long").alias(c) for c in counted.columns]))
    return reduce(DataFrame.unionByName, rows)


def executed_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same sessions by what Spark ran for them: queries, scans, joins, exchanges, bytes shuffled and seconds, with every relation's final state counted."""
    rows = []
    for variant in ("default", *SAME_STATE, "two_statements"):
        for name, (cs, ops) in _cost_sessions(spark).items():
            mark = Executed.mark(spark)
            state, _ = _go(spark, sf_dir, cs, ops, baselines.options_of(variant, _keyed()))
            for df in state.values():
                df.count()
            cost = Executed.since(spark, mark)
            rows.append((name, variant, cost.queries, cost.scans, cost.file_scans, cost.joins, cost.exchanges, cost.shuffle_bytes, cost.seconds))
    return spark.createDataFrame(rows, "session string, variant string, queries long, scans long, file_scans long, joins long, exchanges long, shuffle_bytes long, seconds double")


NAMES = (
    "ref_block_delete", "ref_cascade_delete", "delete_returning_values", "collect_referenced", "ref_nullify_delete", "ref_block_insert",
    "ref_supply_insert", "parent_then_child", "child_then_parent", "user_nullify_overrides", "immediate_differs",
    "corrective_blocked_rolls_back", "corrective_allowed", "interference_insert_first", "interference_delete_first", "edge_regain_existing",
    "deep_cascade", "deep_cascade_customer", "deep_cascade_orders", "deep_cascade_lineitem", "self_cascade", "ind_block_delete",
    "ind_cascade_delete", "ind_block_insert", "ind_supply_insert", "ind_supply_insert_accelerated", "ind_supply_values_as_printed",
    "ind_block_update_source", "ind_block_update_target", "ind_block_update_target_single_pass", "ind_cascade_update", "ind_block_block",
    "ind_cascade_supply", "lost_after_delete", "lost_after_insert", "lost_after_update", "gained_after_insert", "gained_after_delete",
    "gained_after_update", "gained_after_update_as_published", "fast_reject_insert", "fast_reject_delete", "ledger_prune",
    "fold_session_values", "lemma_check", "composite_inclusion", "uniform_shortcut", "overlap_nullify", "partial_null_reference",
    "audit_initial", "events_customer_block", "document_families", "policy_matrix", "priority_policy", "precompiled_script",
    "precompiled_insert", "precompiled_update", "precompiled_nullify", "precompiled_supply", "self_and_other_delete", "self_and_other_insert",
    "cascade_after_sparing", "two_sources_referenced", "store_null_swap", "ledger_saves",
    "full_check_after_delete", "reject_operation", "narrowed_triggers", "single_operation_sessions", "session_costs", "executed_costs",
)


def queries() -> dict:
    found = {name: globals()[name] for name in NAMES}
    for base in BENCHED:
        for variant in SAME_STATE:
            found[f"{base}__{variant}"] = _variant(base, variant)
    return found


