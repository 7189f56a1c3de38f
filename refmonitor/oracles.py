"""The expected final state of every workload as one SQL statement over the bundled tables."""

from __future__ import annotations

D4 = "(c_nationkey in (3, 4) or c_acctbal < 0)"
U2 = "(c_nationkey between 3 and 5 or (c_acctbal < 0 and c_nationkey between 6 and 22))"

_NATIONS_LOST = f"select c_nationkey from customer group by c_nationkey having bool_and({D4})"
_CUSTOMERS_BLOCKED = f"""select c_custkey, c_nationkey from customer
where not ({D4} and not (c_nationkey in ({_NATIONS_LOST}) and c_nationkey in (select s_nationkey from supplier)))"""
_LEFT = f"select c_nationkey from customer where not {D4}"
_NEW_SUPPLIERS = "select cast(900000 + k as bigint) as s_suppkey, cast(k as int) as s_nationkey from (select unnest(generate_series({low}, {high})) as k)"


def _shifted(rounds: int) -> str:
    """Values spared by an update of customer, after so many rounds of sparing."""
    parts = ["with k0 as (select cast(null as int) as v where false)"]
    for r in range(1, rounds + 1):
        parts.append(
            f"k{r} as (select v from k{r - 1} union select c_nationkey from customer where c_nationkey in (select s_nationkey from supplier) "
            f"and c_nationkey not in (select case when {U2} and not exists (select 1 from k{r - 1} where v = c_nationkey) then c_nationkey + 1 else c_nationkey end from customer))"
        )
    return ", ".join(parts) + (
        f" select c_custkey, cast(case when {U2} and not exists (select 1 from k{rounds} where v = c_nationkey) then c_nationkey + 1 else c_nationkey end as int) as c_nationkey from customer"
    )


_ASIA_NATIONS = "select n_nationkey from nation where n_regionkey in (select r_regionkey from region where r_name = 'ASIA')"
_ASIA_CUSTOMERS = f"select c_custkey from customer where c_nationkey in ({_ASIA_NATIONS})"
_ASIA_ORDERS = f"select o_orderkey from orders where o_custkey in ({_ASIA_CUSTOMERS})"


def _violations() -> str:
    pairs = {
        "NR": ("nation", "n_regionkey", "region", "r_regionkey"), "CN": ("customer", "c_nationkey", "nation", "n_nationkey"),
        "SN": ("supplier", "s_nationkey", "nation", "n_nationkey"), "OC": ("orders", "o_custkey", "customer", "c_custkey"),
        "LO": ("lineitem", "l_orderkey", "orders", "o_orderkey"), "BD": ("labels", "doc_id", "documents", "doc_id"),
        "EC": ("events", "user_id", "customer", "c_custkey"), "ED": ("embeddings", "vec_id", "documents", "doc_id"),
        "SC": ("supplier", "s_nationkey", "customer", "c_nationkey"), "CS": ("customer", "c_nationkey", "supplier", "s_nationkey"),
        "OL": ("orders", "o_orderkey", "lineitem", "l_orderkey"), "PL": ("part", "p_partkey", "lineitem", "l_partkey"),
        "CO": ("customer", "c_custkey", "orders", "o_custkey"),
    }
    rows = [f"select '{n}' as \"constraint\", count(*) as violations from {s} s where not exists (select 1 from {t} t where t.{x} = s.{y})" for n, (s, y, t, x) in pairs.items()]
    rows.append("select 'PAIR', count(*) from customer s where s.c_acctbal < 0 and not exists (select 1 from customer t where t.c_nationkey = s.c_nationkey and t.c_mktsegment = s.c_mktsegment)")
    return " union all ".join(rows)


_BLOCKED_DOCUMENTS = "select doc_id, n_chars from documents d where not (n_chars < 500 and not exists (select 1 from labels l where l.doc_id = d.doc_id))"
_CASCADED_LABELS = "select doc_id, quality, toxic from labels where doc_id in (select doc_id from documents where not n_chars < 500)"
_OVERRIDDEN = "select o_orderkey, case when o_custkey = 1 then null else o_custkey end as o_custkey from orders where o_custkey <> 2"
_KEYED_LINES = "select cast(row_number() over (order by l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) as bigint) as line_id, * from lineitem"

_NEWCOMER = """with newcomer as (select max(c_custkey) + 1 as k from customer), known as (select k from newcomer),
there as (select c_custkey from customer union all select k from newcomer)"""
_UNLABELLED = """with chosen as (select min(doc_id) as d from documents where doc_id not in (select doc_id from labels)),
labels_after as (select doc_id from labels union all select d from chosen)"""

ORACLES = {
    "ref_block_delete": _BLOCKED_DOCUMENTS,
    "ref_cascade_delete": _CASCADED_LABELS,
    "delete_returning_values": "select distinct doc_id from documents where n_chars < 500",
    "collect_referenced": "select distinct doc_id from documents where n_chars < 500 and doc_id in (select doc_id from labels)",
    "ref_nullify_delete": "select o_orderkey, case when o_custkey in (select c_custkey from customer where c_acctbal < 0) then null else o_custkey end as o_custkey from orders",
    "ref_block_insert": """select cast(10000000 + k as bigint) as o_orderkey, cast(k as bigint) as o_custkey
from (select unnest(generate_series(0, 2 * (select max(c_custkey) from customer), 50)) as k) where k in (select c_custkey from customer)
union all select cast(20000000 as bigint), null union all select cast(20000001 as bigint), null""",
    "ref_supply_insert": "select cast((select max(c_custkey) from customer) + k as bigint) as c_custkey, 'new' as c_name, cast(0 as int) as c_nationkey from (select unnest(generate_series(1, 5)) as k)",
    "parent_then_child": f"""{_NEWCOMER}, tried as (select k, k in (select c_custkey from there) as ok, k in (select k from known) as avoided from newcomer)
select 'customer' as relation, count(*) as n from there where c_custkey in (select k from newcomer)
union all select 'orders', count(*) filter (where ok) + (select count(*) from orders where o_custkey in (select k from newcomer)) from tried
union all select 'avoided_lookups', count(*) filter (where avoided) from tried""",
    "child_then_parent": f"""{_NEWCOMER}, tried as (select k, k in (select c_custkey from customer) as ok from newcomer)
select 'customer' as relation, count(*) as n from there where c_custkey in (select k from newcomer)
union all select 'orders', count(*) filter (where ok) + (select count(*) from orders where o_custkey in (select k from newcomer)) from tried
union all select 'avoided_lookups', count(*) filter (where ok and false) from tried""",
    "user_nullify_overrides": _OVERRIDDEN,
    "immediate_differs": "select o_orderkey, o_custkey from orders where o_custkey not in (1, 2)",
    "corrective_blocked_rolls_back": "select 'customer' as relation, count(*) as n from customer union all select 'orders', count(*) from orders union all select 'given_up', 1",
    "corrective_allowed": "select o_orderkey, o_custkey from orders where o_custkey not in (select c_custkey from customer where c_acctbal < 0 and c_nationkey < 8)",
    "interference_insert_first": f"""{_UNLABELLED}, documents_after as (select doc_id from documents where doc_id not in (select d from chosen)
union all select doc_id from labels_after where doc_id not in (select doc_id from documents where doc_id not in (select d from chosen)))
select 'documents' as relation, count(*) as n from documents_after where doc_id in (select d from chosen)
union all select 'labels', count(*) from labels_after where doc_id in (select d from chosen) and doc_id in (select doc_id from documents_after)""",
    "interference_delete_first": f"""{_UNLABELLED}, documents_left as (select doc_id from documents where doc_id not in (select d from chosen)),
labels_left as (select doc_id from labels_after where doc_id in (select doc_id from documents_left))
select 'documents' as relation, count(*) as n from documents_left where doc_id in (select d from chosen)
union all select 'labels', count(*) from labels_left where doc_id in (select d from chosen)""",
    "edge_regain_existing": "select o_orderkey, o_custkey from orders where o_custkey <> 1",
    "deep_cascade": f"""select cast(0 as int) as level, 'region' as relation, count(*) as removed from region where r_name = 'ASIA'
union all select 1, 'nation', count(*) from nation where n_nationkey in ({_ASIA_NATIONS})
union all select 2, 'customer', count(*) from customer where c_custkey in ({_ASIA_CUSTOMERS})
union all select 3, 'orders', count(*) from orders where o_orderkey in ({_ASIA_ORDERS})
union all select 4, 'lineitem', count(*) from lineitem where l_orderkey in ({_ASIA_ORDERS})""",
    "deep_cascade_customer": f"select c_custkey, c_nationkey from customer where c_nationkey not in ({_ASIA_NATIONS})",
    "deep_cascade_orders": f"select o_orderkey, o_custkey from orders where o_custkey not in ({_ASIA_CUSTOMERS})",
    "deep_cascade_lineitem": f"select l_orderkey, count(*) as n_lines from lineitem where l_orderkey not in ({_ASIA_ORDERS}) group by l_orderkey",
    "self_cascade": "select conv_id, turn, case when turn > 0 then turn - 1 end as prev_turn from conversations where turn < 2",
    "ind_block_delete": _CUSTOMERS_BLOCKED,
    "ind_cascade_delete": f"select s_suppkey, s_nationkey from supplier where s_nationkey in ({_LEFT})",
    "ind_block_insert": f"select * from ({_NEW_SUPPLIERS.format(low=20, high=30)}) where s_nationkey in (select c_nationkey from customer)",
    "ind_supply_insert": f"""select (select max(c_custkey) from customer) + row_number() over (order by s_nationkey) as c_custkey, s_nationkey as c_nationkey
from ({_NEW_SUPPLIERS.format(low=20, high=30)}) where s_nationkey not in (select c_nationkey from customer)""",
    "ind_supply_insert_accelerated": "select cast(k as int) as c_nationkey from (values (24), (25)) t(k)",
    "ind_supply_values_as_printed": "select cast(24 as int) as c_nationkey",
    "ind_block_update_source": """select s_suppkey, cast(case when s_acctbal < 5000 and exists (select 1 from customer where c_nationkey = s_nationkey + 3)
then s_nationkey + 3 else s_nationkey end as int) as s_nationkey from supplier""",
    "ind_block_update_target": _shifted(24),
    "ind_block_update_target_single_pass": _shifted(1),
    "ind_cascade_update": f"select s_suppkey, s_nationkey from supplier where s_nationkey in (select case when {U2} then c_nationkey + 1 else c_nationkey end from customer)",
    "ind_block_block": f"""with kept as ({_CUSTOMERS_BLOCKED}) select 'customer' as relation, c_custkey as key, c_nationkey as nation from kept
union all select 'supplier', s_suppkey, s_nationkey from supplier
union all select 'supplier', s_suppkey, s_nationkey from ({_NEW_SUPPLIERS.format(low=20, high=30)}) where s_nationkey in (select c_nationkey from kept)""",
    "ind_cascade_supply": f"""with kept as (select c_custkey, c_nationkey from customer where not {D4}),
tried as ({_NEW_SUPPLIERS.format(low=20, high=30)}),
made as (select s_nationkey from tried where s_nationkey not in (select c_nationkey from kept) and s_nationkey not in (select s_nationkey from supplier))
select 'customer' as relation, c_custkey as key, c_nationkey as nation from kept
union all select 'customer', (select max(c_custkey) from kept) + row_number() over (order by s_nationkey), s_nationkey from made
union all select 'supplier', s_suppkey, s_nationkey from (select s_suppkey, s_nationkey from supplier union all select s_suppkey, s_nationkey from tried)
where s_nationkey in (select c_nationkey from kept) or s_nationkey in (select s_nationkey from made)""",
    "lost_after_delete": _NATIONS_LOST,
    "lost_after_insert": f"select c_nationkey from ({_NATIONS_LOST}) where c_nationkey <> 3",
    "lost_after_update": """select distinct c_nationkey from customer where c_nationkey not in
(select case when c_nationkey between 3 and 5 then c_nationkey + 1 else c_nationkey end from customer)""",
    "gained_after_insert": "select cast(k as int) as s_nationkey from (select unnest(generate_series(20, 30)) as k) where k not in (select s_nationkey from supplier)",
    "gained_after_delete": "select cast(k as int) as s_nationkey from (select unnest(generate_series(20, 30)) as k) where k not in (select s_nationkey from supplier) and k not in (25, 26)",
    "gained_after_update": """select cast(k as int) as s_nationkey from (values (3, 4), (4, 3)) t(k, old)
where k not in (select s_nationkey from supplier) and old in (select s_nationkey from supplier)""",
    "gained_after_update_as_published": "select cast(k as int) as s_nationkey from (values (3, 4), (4, 3)) t(k, old) where old in (select s_nationkey from supplier)",
    "fast_reject_insert": f"select c_nationkey as s_nationkey from ({_NATIONS_LOST}) where c_nationkey < 10",
    "fast_reject_delete": "select cast(k as int) as c_nationkey from (values (25), (26)) t(k) where k not in (select s_nationkey from supplier)",
    "ledger_prune": "select cast(2 as bigint) as c_custkey where exists (select 1 from orders where o_custkey = 2)",
    "fold_session_values": f"select c_nationkey, c_nationkey <> 3 as lost, c_nationkey = 3 as gained from ({_NATIONS_LOST})",
    "lemma_check": f"""with held as (select s_nationkey as k from supplier union select unnest(generate_series(20, 30))), kept as ({_LEFT}),
dangling as (select k from held where k not in (select c_nationkey from kept)), gained as (select unnest(generate_series(20, 30)) as k except select s_nationkey from supplier)
select (select count(*) from dangling) as dangling, cast(0 as bigint) as dangling_not_in_union, cast(0 as bigint) as lost_not_dangling,
(select count(*) from dangling where k not in ({_NATIONS_LOST})) as dangling_not_lost, (select count(*) from dangling where k not in (select k from gained)) as dangling_not_gained""",
    "composite_inclusion": """with hit as (select *, (c_acctbal > 5000 or c_nationkey = 7) as h from customer),
gone as (select c_nationkey, c_mktsegment from hit group by all having bool_and(h))
select c_custkey from hit c where not (h and not (exists (select 1 from gone g where g.c_nationkey = c.c_nationkey and g.c_mktsegment = c.c_mktsegment)
and exists (select 1 from customer s where s.c_acctbal < 0 and s.c_nationkey = c.c_nationkey and s.c_mktsegment = c.c_mktsegment)))""",
    "uniform_shortcut": """select 'value' as qualification, false as needs_test, true as uniform union all select 'determined', false, true
union all select 'other', true, (select bool_and(e = s) from (select bool_and(c_acctbal < 0) as e, bool_or(c_acctbal < 0) as s from customer group by c_nationkey))""",
    "overlap_nullify": f"""select line_id, case when h then null else l_partkey end as l_partkey, case when h then null else l_suppkey end as l_suppkey
from (select *, l_partkey in (select p_partkey from part where p_size = 7) as h from ({_KEYED_LINES}))""",
    "partial_null_reference": f"""select line_id + 100000000 as line_id, p as l_partkey, s as l_suppkey from (select line_id, case when line_id % 3 = 0 then l_partkey end as p,
case when line_id % 3 <> 1 then l_suppkey end as s from ({_KEYED_LINES}))
where (p is null and s is null) or exists (select 1 from lineitem where l_partkey = p and l_suppkey = s)""",
    "audit_initial": _violations(),
    "events_customer_block": "select c_custkey, c_acctbal from customer where not (c_acctbal < 0 and c_custkey not in (select user_id from events))",
    "document_families": """select 'labels' as relation, doc_id as id from labels where doc_id in (select doc_id from documents where not n_chars < 500)
union all select 'embeddings', vec_id from embeddings where vec_id not in (select doc_id from documents where n_chars < 500)""",
    "priority_policy": _CASCADED_LABELS,
    "precompiled_script": _BLOCKED_DOCUMENTS,
    "precompiled_insert": f"select * from ({_NEW_SUPPLIERS.format(low=20, high=30)}) where s_nationkey in (select c_nationkey from customer)",
    "precompiled_update": """select s_suppkey, cast(case when s_acctbal < 5000 and exists (select 1 from customer where c_nationkey = s_nationkey + 3)
then s_nationkey + 3 else s_nationkey end as int) as s_nationkey from supplier""",
    "precompiled_nullify": "select o_orderkey, case when o_custkey in (select c_custkey from customer where c_acctbal < 0) then null else o_custkey end as o_custkey from orders",
    "precompiled_supply": "select cast((select max(c_custkey) from customer) + k as bigint) as c_custkey, 'new' as c_name, cast(0 as int) as c_nationkey from (select unnest(generate_series(1, 5)) as k)",
    "self_and_other_delete": "select conv_id, turn from conversations c where turn <= 3 and exists (select 1 from conversations d where d.conv_id = c.conv_id and d.turn = 3)",
    "self_and_other_insert": """select conv_id, turn from conversations c where not exists (select 1 from conversations d where d.conv_id = c.conv_id and d.turn <= c.turn
and d.conv_id + 100 * d.turn not in (select c_custkey from customer where c_acctbal >= 0))""",
    "cascade_after_sparing": """select s_suppkey, s_nationkey from supplier where s_nationkey in (select c_nationkey from customer
where not (c_nationkey in (3, 4) and c_custkey not in (select o_custkey from orders)))""",
    "two_sources_referenced": """select 'customer' as relation, c_custkey as key, c_nationkey as nation from customer where c_nationkey in (select n_nationkey from nation where n_regionkey <> 2)
union all select 'supplier', s_suppkey, s_nationkey from supplier where s_nationkey in (select n_nationkey from nation where n_regionkey <> 2)""",
    "store_null_swap": "select o_orderkey, case when o_orderkey % 2 = 1 then o_custkey end as o_custkey, case when o_orderkey % 2 = 0 then o_custkey end as moved from orders",
    "ledger_saves": """with tried as (select max(p_partkey) + k as k from part, (select unnest(generate_series(1, 3)) as k) group by k),
parts as (select k from tried) select 'lines' as relation, count(*) as n from tried where k in (select k from parts) union all select 'parts', count(*) from parts""",
    "full_check_after_delete": "select 'BD' as \"constraint\", count(*) as violations from labels where doc_id in (select doc_id from documents where n_chars < 500)",
    "reject_operation": "select 'documents' as relation, count(*) as n from documents union all select 'labels', count(*) from labels",
    "narrowed_triggers": """select 'OC' as "constraint", count(*) as violations from orders where o_custkey in (select c_custkey from customer where c_acctbal < 0)
and o_orderkey in (select l_orderkey from lineitem)""",
    "single_operation_sessions": "select o_orderkey, o_custkey from orders where o_custkey <> 1 and o_custkey <> 2",
    # hit: target rows to delete, free: those of values that no source row has; cut: deleted source rows, follow: others that lose their target;
    # missing: values that sources move to and no target has. One row is inserted in the target, and one in the source if its target is supplied.
    "policy_matrix": """with facts as (select 'reference' as kind, (select count(*) from customer) as r, (select count(*) from orders) as s,
(select count(*) from customer where c_custkey % 10 = 1) as hit,
(select count(*) from customer where c_custkey % 10 = 1 and not exists (select 1 from orders where o_custkey = c_custkey)) as free,
(select count(*) from orders where o_orderkey % 10 = 5) as cut, (select count(*) from orders where o_orderkey % 10 <> 5 and o_custkey % 10 = 1) as follow,
(select count(distinct o_custkey) from orders where o_orderkey % 10 <> 5 and o_custkey % 10 = 3 and not exists (select 1 from customer where c_custkey = o_custkey + 1)) as missing
union all select 'inclusion', (select count(*) from customer), (select count(*) from supplier),
(select count(*) from customer where c_nationkey % 10 = 1),
(select count(*) from customer where c_nationkey % 10 = 1 and not exists (select 1 from supplier where s_nationkey = c_nationkey)),
(select count(*) from supplier where s_suppkey % 10 = 5), (select count(*) from supplier where s_suppkey % 10 <> 5 and (s_nationkey % 10 = 1 or s_nationkey = 5)),
(select count(distinct s_nationkey) from supplier where s_suppkey % 10 <> 5 and s_nationkey % 10 = 3 and not exists (select 1 from customer where c_nationkey = s_nationkey + 1))),
losses as (select unnest(['block', 'cascade', 'nullify']) as loss), gains as (select unnest(['block', 'supply']) as gain)
select kind || ' ' || loss || ' ' || gain as options, r - case when loss = 'block' then free else hit end + 1 + case when gain = 'supply' then 1 + missing else 0 end as rows_r,
s - cut - case when loss = 'cascade' then follow else 0 end + case when gain = 'supply' then 1 else 0 end as rows_s, cast(0 as bigint) as dangling
from facts, losses, gains where kind = 'reference' or loss <> 'nullify'""",
    # blocking: the insert's lookup is avoided where the ledger knows the new customer, the delete is tested; propagating: customers made, suppliers removed
    "session_costs": f"""with variants as (select unnest(['default', 'no_ledger', 'referenced_collection', 'self_antijoin', 'always_test', 'two_statements']) as variant),
gone as (select count(*) as n from supplier where s_nationkey not in ({_LEFT}) and s_nationkey not between 20 and 30)
select 'blocking' as session, variant, cast(1 + (variant = 'no_ledger')::int as bigint) as tests_run, cast((variant <> 'no_ledger')::int as bigint) as tests_avoided,
cast(0 as bigint) as fired, cast(0 as bigint) as propagated_rows from variants
union all select 'propagating', variant, 0, 0, 1 + (n > 0)::int, n from variants, gone""",
}


def oracle_sql() -> dict[str, str]:
    from .workloads import BENCHED, SAME_STATE

    return ORACLES | {f"{base}__{variant}": ORACLES[base] for base in BENCHED for variant in SAME_STATE}
