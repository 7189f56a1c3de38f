"""The relational operators a user of the monitor needs around it: one query each, with its SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..audit import inclusion_profile as profile
from ..frames import checkpoint_folder
from ..providers import surrogate_keys as number_rows

_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_SQL: dict[str, str] = {}


def _query(sql: str | None = None):
    def keep(fn):
        _QUERIES[fn.__name__] = fn
        if sql is not None:
            _SQL[fn.__name__] = sql
        return fn

    return keep


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _folder(spark: SparkSession, name: str) -> str:
    return f"{checkpoint_folder(spark)}/{name}-{uuid.uuid4().hex}"


# sources and sinks


@_query("select l_orderkey, l_linenumber, l_shipdate from lineitem where l_shipdate >= timestamp '1996-01-01' and l_quantity < 10")
def scan_filter_lineitem(spark, d):
    return _t(spark, d, "lineitem").where("l_shipdate >= timestamp_ntz '1996-01-01 00:00:00' and l_quantity < 10").select("l_orderkey", "l_linenumber", "l_shipdate")


def _round_trip(spark, d, table: str, form: str) -> DataFrame:
    df, path = _t(spark, d, table), _folder(spark, f"{form}-{table}")
    df.write.format(form).option("header", True).save(path)
    return spark.read.format(form).option("header", True).schema(df.schema).load(path)


@_query("select * from region")
def roundtrip_json_region(spark, d):
    return _round_trip(spark, d, "region", "json")


@_query("select * from nation")
def roundtrip_csv_nation(spark, d):
    return _round_trip(spark, d, "nation", "csv")


@_query("select s_suppkey, s_name, s_nationkey, s_acctbal from supplier")
def roundtrip_orc_supplier(spark, d):
    return _round_trip(spark, d, "supplier", "orc")


@_query("select r_name as value from region")
def roundtrip_text_region(spark, d):
    path = _folder(spark, "text")
    _t(spark, d, "region").select("r_name").write.text(path)
    return spark.read.text(path)


@_query("select cast(year(o_orderdate) as int) as y, count(*) as n from orders where year(o_orderdate) >= 1996 group by 1")
def partitioned_orders_year(spark, d):
    path = _folder(spark, "orders-by-year")
    _t(spark, d, "orders").withColumn("y", F.year("o_orderdate")).repartition("y").write.partitionBy("y").parquet(path)
    return spark.read.parquet(path).where("y >= 1996").groupBy("y").agg(F.count(F.lit(1)).alias("n"))


@_query("select r_name, count(*) as n from nation join region on n_regionkey = r_regionkey where n_nationkey >= 5 group by r_name")
def snapshot_store_commit(spark, d):
    """A delete committed to the versioned store and read back from it."""
    from ..sources.store import SnapshotStore

    store = SnapshotStore(spark, _folder(spark, "store"))
    nation = _t(spark, d, "nation").repartitionByRange(4, "n_nationkey")
    base = store.create({"nation": nation, "region": _t(spark, d, "region")}, {"nation": ("n_nationkey",), "region": ("r_regionkey",)})
    state = store.read(base)
    store.commit({"nation": state["nation"].where("n_nationkey >= 5")}, base, ["nation"])
    now = store.read()
    return now["nation"].join(now["region"], F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("n"))


# row operators


@_query("select l_orderkey, l_linenumber, l_partkey, cast(cast(l_extendedprice as decimal(15, 2)) * (100 - cast(l_discount * 100 as decimal(5, 0))) * 100 as bigint) as revenue from lineitem")
def project_revenue(spark, d):
    return _t(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", (F.col("l_extendedprice").cast("decimal(15,2)") * (100 - (F.col("l_discount") * 100).cast("decimal(5,0)")) * 100).cast("bigint").alias("revenue"))


@_query("""select c_custkey from customer where (c_nationkey between 3 and 9 and not c_mktsegment in ('BUILDING', 'MACHINERY')) or c_name like '%99' or (c_acctbal < 0 and c_mktsegment is not null)""")
def filter_predicates(spark, d):
    c = _t(spark, d, "customer")
    picked = F.col("c_nationkey").between(3, 9) & ~F.col("c_mktsegment").isin("BUILDING", "MACHINERY")
    return c.where(picked | F.col("c_name").like("%99") | ((F.col("c_acctbal") < 0) & F.col("c_mktsegment").isNotNull())).select("c_custkey")


@_query("select conv_id, turn from conversations where (case when turn > 0 then turn - 1 end) is not distinct from (case when turn > 1 then turn - 1 end)")
def null_safe_filter(spark, d):
    turn = F.col("turn")
    return _t(spark, d, "conversations").where(F.when(turn > 0, turn - 1).eqNullSafe(F.when(turn > 1, turn - 1))).select("conv_id", "turn")


@_query("select o_orderkey, case when o_totalprice > 200000 then 'large' when o_totalprice > 50000 then 'medium' else 'small' end as size, nullif(o_orderstatus, 'F') as status, coalesce(nullif(o_orderstatus, 'F'), 'none') as filled from orders")
def case_when(spark, d):
    price, status = F.col("o_totalprice"), F.nullif("o_orderstatus", F.lit("F"))
    size = F.when(price > 200000, "large").when(price > 50000, "medium").otherwise("small")
    return _t(spark, d, "orders").select("o_orderkey", size.alias("size"), status.alias("status"), F.coalesce(status, F.lit("none")).alias("filled"))


@_query("select c_custkey, upper(c_name) as up, length(c_name) as n, substr(c_name, 1, 4) as head, replace(c_mktsegment, 'I', 'i') as swapped, c_mktsegment || '-' || cast(c_nationkey as varchar) as joined from customer")
def string_funcs(spark, d):
    return _t(spark, d, "customer").select(
        "c_custkey", F.upper("c_name").alias("up"), F.length("c_name").cast("long").alias("n"), F.substring("c_name", 1, 4).alias("head"),
        F.replace("c_mktsegment", F.lit("I"), F.lit("i")).alias("swapped"), F.concat_ws("-", "c_mktsegment", F.col("c_nationkey").cast("string")).alias("joined"),
    )


@_query("select o_orderkey, cast(year(o_orderdate) as int) as y, cast(quarter(o_orderdate) as int) as q, cast(o_orderdate as date) + 30 as due, datediff('day', date '1992-01-01', cast(o_orderdate as date)) as days from orders")
def date_funcs(spark, d):
    day = F.to_date("o_orderdate")
    return _t(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), F.date_add(day, 30).alias("due"), F.datediff(day, F.lit("1992-01-01").cast("date")).cast("long").alias("days"))


@_query("select p_partkey, cast(p_size % 7 as int) as m, cast(abs(p_size - 25) as int) as a, cast(floor(p_retailprice / 10) as bigint) as f, cast(ceil(p_retailprice / 10) as bigint) as c, cast(sign(p_size - 25) as int) as s from part")
def math_funcs(spark, d):
    return _t(spark, d, "part").select(
        "p_partkey", (F.col("p_size") % 7).cast("int").alias("m"), F.abs(F.col("p_size") - 25).cast("int").alias("a"), F.floor(F.col("p_retailprice") / 10).alias("f"),
        F.ceil(F.col("p_retailprice") / 10).alias("c"), F.signum((F.col("p_size") - 25).cast("double")).cast("int").alias("s"),
    )


@_query("select event_id, cast(json_extract_string(props, '$.k') as varchar) as k from events")
def json_props(spark, d):
    return _t(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@_query("""select k, count(*) as n, count(distinct event_type) as types from (select json_extract_string(json_object('k', json_extract_string(props, '$.k'),
'type', event_type), '$.k') as k, event_type from events) group by k""")
def json_struct(spark, d):
    """Parsed to a struct, written to JSON again with another member, and parsed back."""
    parsed = _t(spark, d, "events").select(F.from_json("props", "k string").alias("p"), "event_type")
    again = parsed.select(F.to_json(F.struct(F.col("p.k").alias("k"), F.col("event_type").alias("type"))).alias("j")).select(F.from_json("j", "k string, type string").alias("q"))
    return again.groupBy(F.col("q.k").alias("k")).agg(F.count(F.lit(1)).alias("n"), F.count_distinct("q.type").alias("types"))


@_query("select vec_id, len(embedding) as n, embedding[1] > 0 as first_positive, (select count(*) from (select unnest(embedding) as x) where x > 0) as n_positive from embeddings")
def array_funcs(spark, d):
    e = F.col("embedding")
    return _t(spark, d, "embeddings").select("vec_id", F.size(e).cast("long").alias("n"), (F.get(e, 0) > 0).alias("first_positive"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("n_positive"))


@_query("""select o_custkey, map_extract(m, '1-URGENT')[1] as urgent, cast(cardinality(m) as bigint) as n from (select o_custkey, map_from_entries(list((p, n))) as m
from (select o_custkey, o_orderpriority as p, count(*) as n from orders group by all) group by o_custkey)""")
def map_funcs(spark, d):
    """Orders of a customer by priority, as a map."""
    counts = _t(spark, d, "orders").groupBy("o_custkey", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))
    m = F.map_from_entries(F.collect_list(F.struct("o_orderpriority", "n")))
    maps = counts.groupBy("o_custkey").agg(m.alias("m"))
    return maps.select("o_custkey", F.try_element_at("m", F.lit("1-URGENT")).alias("urgent"), F.size(F.map_keys("m")).cast("long").alias("n"))


@_query("select doc_id, count(*) as n_words from (select doc_id, unnest(regexp_split_to_array(trim(text), '[ \\n\\t\\r]+')) as w from documents) where w <> '' group by doc_id")
def explode_rows(spark, d):
    words = _t(spark, d, "documents").select("doc_id", F.explode(F.split(F.trim("text"), r"[ \n\t\r]+")).alias("w"))
    return words.where("w <> ''").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_words"))


@_query("""select event_id, cast(json_extract(j, '$.value') as double) as value, json_type(j, '$.props') = 'OBJECT' as nested, json_extract_string(j, '$.props.k') as k
from (select event_id, json_object('value', value, 'props', cast(props as json)) as j from events)""")
def variant_value(spark, d):
    """Numbers, nesting and members read through VARIANT."""
    text = F.concat(F.lit('{"value":'), F.col("value").cast("string"), F.lit(',"props":'), F.col("props"), F.lit("}"))
    v = _t(spark, d, "events").select("event_id", F.parse_json(text).alias("v"))
    nested = F.schema_of_variant(F.try_variant_get("v", "$.props", "variant")).startswith("OBJECT")
    return v.select("event_id", F.try_variant_get("v", "$.value", "double").alias("value"), nested.alias("nested"), F.try_variant_get("v", "$.props.k", "string").alias("k"))


# joins


_INNER = "select o_orderkey, c_custkey, c_mktsegment from orders join customer on o_custkey = c_custkey"


def _inner(spark, d, hint: str) -> DataFrame:
    c = _t(spark, d, "customer").select("c_custkey", "c_mktsegment").hint(hint)
    return _t(spark, d, "orders").join(c, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_custkey", "c_mktsegment")


@_query(_INNER)
def join_inner_hash(spark, d):
    return _inner(spark, d, "shuffle_hash")


@_query(_INNER)
def join_sort_merge(spark, d):
    return _inner(spark, d, "merge")


@_query("select o_orderkey, n_name from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey")
def join_broadcast(spark, d):
    """A dimension of fixed size is broadcast; the other side's strategy is the optimizer's."""
    c = _t(spark, d, "customer").select("c_custkey", "c_nationkey").join(F.broadcast(_t(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    return _t(spark, d, "orders").join(c, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "n_name")


@_query("select c_custkey, count(o_orderkey) as n from customer left join orders on o_custkey = c_custkey group by c_custkey")
def join_left_outer(spark, d):
    return _t(spark, d, "customer").join(_t(spark, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@_query("select s_suppkey, c_custkey from supplier full join customer on s_suppkey = c_custkey")
def join_full_outer(spark, d):
    s, c = _t(spark, d, "supplier"), _t(spark, d, "customer")
    return s.join(c, F.col("s_suppkey") == F.col("c_custkey"), "full").select("s_suppkey", "c_custkey")


@_query("select c_custkey, count(o_orderkey) as n_urgent from (select * from orders where o_orderpriority = '1-URGENT') right join customer on o_custkey = c_custkey group by c_custkey")
def join_right_outer(spark, d):
    o = _t(spark, d, "orders").where("o_orderpriority = '1-URGENT'")
    return o.join(_t(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"), "right").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n_urgent"))


@_query("select c_custkey from customer where exists (select 1 from events where user_id = c_custkey)")
def semi_customer_events(spark, d):
    return _t(spark, d, "customer").join(_t(spark, d, "events"), F.col("user_id") == F.col("c_custkey"), "left_semi").select("c_custkey")


@_query("select o_orderkey from orders where not exists (select 1 from lineitem where l_orderkey = o_orderkey)")
def anti_orders_lineitem(spark, d):
    return _t(spark, d, "orders").join(_t(spark, d, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey"), "left_anti").select("o_orderkey")


@_query("select s_suppkey, count(p_partkey) as n_parts from supplier left join part on s_acctbal > p_retailprice * 5 group by s_suppkey")
def join_theta_price(spark, d):
    """For every supplier the parts that cost less than a fifth of its balance: a theta join, counted without its pairs.

    Whole bins of prices below a supplier's bin are added up; only parts of its own bin are compared one by one.
    """
    width = 50.0
    parts = _t(spark, d, "part").select((F.col("p_retailprice") * 5).alias("price")).withColumn("bin", F.floor(F.col("price") / width))
    sellers = _t(spark, d, "supplier").select("s_suppkey", "s_acctbal", F.floor(F.col("s_acctbal") / width).alias("bin"))
    # one row a bin: running sums over bins of both sides tell how many parts lie below each
    bins = parts.groupBy("bin").agg(F.count(F.lit(1)).alias("n")).unionByName(sellers.select("bin", F.lit(0).cast("long").alias("n")).distinct())
    below = bins.groupBy("bin").agg(F.sum("n").alias("n")).withColumn("below", F.sum("n").over(W.orderBy("bin")) - F.col("n")).select("bin", "below")
    inside = sellers.join(parts, "bin").where("s_acctbal > price").groupBy("s_suppkey").agg(F.count(F.lit(1)).alias("inside"))
    return sellers.join(below, "bin").join(inside, "s_suppkey", "left").select("s_suppkey", (F.col("below") + F.coalesce("inside", F.lit(0))).alias("n_parts"))


@_query("select a.p_partkey as low, b.p_partkey as high from part a join part b on b.p_retailprice > a.p_retailprice and b.p_retailprice < a.p_retailprice + 0.5 and a.p_size = b.p_size")
def join_range_bins(spark, d):
    """A band join as an equi-join on bins: every row visits its bin and the next."""
    p = _t(spark, d, "part").select("p_partkey", "p_retailprice", "p_size", F.floor(F.col("p_retailprice") / 0.5).alias("bin"))
    low = p.select(F.col("p_partkey").alias("low"), F.col("p_retailprice").alias("x"), F.col("p_size").alias("s"), F.explode(F.array("bin", F.col("bin") + 1)).alias("bin"))
    return p.join(low, (p["bin"] == low["bin"]) & (F.col("p_size") == F.col("s")) & (F.col("p_retailprice") > F.col("x")) & (F.col("p_retailprice") < F.col("x") + 0.5)).select("low", F.col("p_partkey").alias("high"))


@_query("""select e.event_id, (select max(v.event_id) from events v where v.user_id = e.user_id and v.event_type = 'view'
and (v.ts < e.ts or (v.ts = e.ts and v.event_id < e.event_id)) and v.ts = (select max(w.ts) from events w where w.user_id = e.user_id and w.event_type = 'view'
and (w.ts < e.ts or (w.ts = e.ts and w.event_id < e.event_id)))) as view_id from events e where e.event_type = 'purchase'""")
def asof_events(spark, d):
    """The last view before each purchase of a user: one window over both, no join."""
    e = _t(spark, d, "events").where("event_type in ('view', 'purchase')")
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(W.partitionBy("user_id").orderBy("ts", "event_id"))
    return e.withColumn("view_id", last).where("event_type = 'purchase'").select("event_id", "view_id")


@_query("select a.event_id as first_id, b.event_id as second_id from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts > a.ts and b.ts <= a.ts + interval 2 hours")
def interval_join_events(spark, d):
    e = _t(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("first_id"), F.col("user_id").alias("u"), F.col("ts").alias("t"))
    b = e.where("event_type = 'purchase'")
    return a.join(b, F.expr("u = user_id and ts > t and ts <= t + interval 2 hours")).select("first_id", F.col("event_id").alias("second_id"))


@_query("select a.n_nationkey as a, b.n_nationkey as b from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")
def self_join_nation(spark, d):
    n = _t(spark, d, "nation")
    a, b = n.alias("a"), n.alias("b")
    return a.join(b, F.expr("a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")).select(F.col("a.n_nationkey").alias("a"), F.col("b.n_nationkey").alias("b"))


@_query("select r_name, s_suppkey from region, supplier")
def cross_region_supplier(spark, d):
    """A product with a table of a few rows; Spark broadcasts it by its measured size."""
    return _t(spark, d, "supplier").select("s_suppkey").crossJoin(_t(spark, d, "region").select("r_name")).select("r_name", "s_suppkey")


# aggregates


@_query("select o_custkey, count(*) as n, cast(sum(cast(o_totalprice as decimal(18, 2))) as decimal(28, 2)) as total, min(o_orderdate) as first, max(o_orderdate) as last from orders group by o_custkey")
def agg_orders_customer(spark, d):
    return _t(spark, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("o_totalprice").cast("decimal(18,2)")).alias("total"), F.min("o_orderdate").alias("first"), F.max("o_orderdate").alias("last"))


@_query("select c_nationkey, bool_and(c_acctbal < 9000) as every, bool_or(c_acctbal < 0) as some, count(*) filter (where c_acctbal < 0) as n from customer group by c_nationkey")
def agg_bool_and(spark, d):
    low = F.col("c_acctbal") < 0
    return _t(spark, d, "customer").groupBy("c_nationkey").agg(F.bool_and(F.col("c_acctbal") < 9000).alias("every"), F.bool_or(low).alias("some"), F.count_if(low).alias("n"))


@_query("select distinct l_partkey, l_suppkey from lineitem")
def distinct_pairs(spark, d):
    return _t(spark, d, "lineitem").select("l_partkey", "l_suppkey").distinct()


@_query("select l_returnflag, count(distinct l_partkey) as parts, count(distinct l_suppkey) as suppliers from lineitem group by l_returnflag")
def count_distinct(spark, d):
    return _t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@_query("select l_returnflag, count(distinct l_partkey) as exact, true as close from lineitem group by l_returnflag")
def approx_distinct(spark, d):
    """Per flag the exact distinct count, and whether the sketch's is within six per cent of it."""
    both = _t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.count_distinct("l_partkey").alias("exact"))
    return both.select("l_returnflag", "exact", (F.abs(F.col("a") - F.col("exact")) <= 0.06 * F.col("exact")).alias("close"))


@_query("select n_regionkey, n_nationkey, count(*) as n from customer join nation on c_nationkey = n_nationkey group by rollup (n_regionkey, n_nationkey)")
def rollup_nation(spark, d):
    return _t(spark, d, "customer").join(_t(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).rollup("n_regionkey", "n_nationkey").agg(F.count(F.lit(1)).alias("n"))


@_query("select p_brand, p_size, count(*) as n from part group by cube (p_brand, p_size)")
def cube_part(spark, d):
    return _t(spark, d, "part").cube("p_brand", "p_size").agg(F.count(F.lit(1)).alias("n"))


@_query("select o_orderstatus, o_orderpriority, count(*) as n from orders group by grouping sets ((o_orderstatus), (o_orderpriority), ())")
def grouping_sets_orders(spark, d):
    return _t(spark, d, "orders").groupingSets([["o_orderstatus"], ["o_orderpriority"], []], "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@_query("select o_orderpriority, count(*) filter (where o_orderstatus = 'F') as F, count(*) filter (where o_orderstatus = 'O') as O from orders group by o_orderpriority")
def pivot_status(spark, d):
    return _t(spark, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(F.count(F.lit(1))).fillna(0)


# windows, order, sets


@_query("select c_custkey, rank() over (partition by c_nationkey order by c_acctbal desc) as r, row_number() over (partition by c_nationkey order by c_acctbal desc, c_custkey) as n from customer")
def window_rank(spark, d):
    w = W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"))
    return _t(spark, d, "customer").select("c_custkey", F.rank().over(w).cast("long").alias("r"), F.row_number().over(W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")).cast("long").alias("n"))


@_query("select event_id, count(*) over (partition by user_id order by ts, event_id rows between 2 preceding and current row) as n, sum(case when event_type = 'error' then 1 else 0 end) over (partition by user_id order by ts, event_id) as errors from events")
def window_running(spark, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    error = (F.col("event_type") == "error").cast("long")
    return _t(spark, d, "events").select("event_id", F.count(F.lit(1)).over(w.rowsBetween(-2, 0)).alias("n"), F.sum(error).over(w.rowsBetween(W.unboundedPreceding, 0)).alias("errors"))


@_query("select event_id, lag(event_type) over (partition by user_id order by ts, event_id) as before, lead(event_type) over (partition by user_id order by ts, event_id) as after from events")
def window_lag(spark, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return _t(spark, d, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"))


@_query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 10")
def topk_orders(spark, d):
    return _t(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@_query("select o_orderkey from orders order by o_totalprice desc, o_orderkey limit 10 offset 5")
def offset_orders(spark, d):
    return _t(spark, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").select("o_orderkey").offset(5).limit(10)


def _nations(spark, d) -> tuple[DataFrame, DataFrame]:
    return _t(spark, d, "customer").where("c_acctbal < 0").select(F.col("c_nationkey").alias("k")), _t(spark, d, "supplier").where("s_acctbal < 5000").select(F.col("s_nationkey").alias("k"))


_A, _B = "select c_nationkey as k from customer where c_acctbal < 0", "select s_nationkey as k from supplier where s_acctbal < 5000"


@_query(f"{_A} union {_B}")
def set_union(spark, d):
    a, b = _nations(spark, d)
    return a.unionByName(b).distinct()


@_query(f"{_A} intersect {_B}")
def set_intersect(spark, d):
    a, b = _nations(spark, d)
    return a.intersect(b)


@_query(f"{_A} except {_B}")
def set_except(spark, d):
    a, b = _nations(spark, d)
    return a.subtract(b)


@_query(f"{_A} except all {_B}")
def bag_except(spark, d):
    a, b = _nations(spark, d)
    return a.exceptAll(b)


@_query(f"{_A} intersect all {_B}")
def bag_intersect(spark, d):
    a, b = _nations(spark, d)
    return a.intersectAll(b)


# subqueries and recursion


def _views(spark, d, *names: str) -> None:
    for n in names:
        _t(spark, d, n).createOrReplaceTempView(n)


@_query("select o_orderkey from orders where o_totalprice > (select avg(o_totalprice) * 2 from orders)")
def subquery_scalar(spark, d):
    _views(spark, d, "orders")
    return spark.sql("select o_orderkey from orders where o_totalprice > (select avg(o_totalprice) * 2 from orders)")


@_query("select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 200000) and c_nationkey in (select n_nationkey from nation where n_regionkey = 2)")
def subquery_exists(spark, d):
    _views(spark, d, "customer", "orders", "nation")
    return spark.sql("select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 200000) and c_nationkey in (select n_nationkey from nation where n_regionkey = 2)")


@_query("select o_orderkey from orders o where o_totalprice = (select max(o_totalprice) from orders i where i.o_custkey = o.o_custkey)")
def subquery_correlated(spark, d):
    _views(spark, d, "orders")
    return spark.sql("select o_orderkey from orders o where o_totalprice = (select max(o_totalprice) from orders i where i.o_custkey = o.o_custkey)")


@_query("with recursive r(k, depth) as (select 0, 0 union all select k + 1, depth + 1 from r where k < 4) select r_name, cast(depth as int) as depth from r join region on r_regionkey = k")
def recursive_regions(spark, d):
    _views(spark, d, "region")
    return spark.sql("with recursive r(k, depth) as (select 0, 0 union all select k + 1, depth + 1 from r where k < 4) select r_name, depth from r join region on r_regionkey = k")


# user functions


@_query("select c_custkey, 'customer ' || cast(c_custkey as varchar) as label from customer")
def udf_provider(spark, d):
    """User-supplied values through a vectorized function."""

    @F.pandas_udf("string")
    def label(keys: pd.Series) -> pd.Series:
        return "customer " + keys.astype(str)

    return _t(spark, d, "customer").select("c_custkey", label("c_custkey").alias("label"))


@_query("select o_orderkey, cast(o_custkey * 2 + 1 as bigint) as v from orders")
def udf_sql(spark, d):
    spark.sql("create or replace temporary function twice_plus_one(x bigint) returns bigint return x * 2 + 1")
    _views(spark, d, "orders")
    return spark.sql("select o_orderkey, twice_plus_one(o_custkey) as v from orders")


@_query("select c_nationkey, count(distinct c_mktsegment) as n from customer group by c_nationkey")
def udaf_presence(spark, d):
    @F.pandas_udf("long")
    def presence(values: pd.Series) -> int:
        return values.nunique()

    return _t(spark, d, "customer").groupBy("c_nationkey").agg(presence("c_mktsegment").alias("n"))


@_query("select cast(r_regionkey as int) as k, cast(i as int) as i from region, (select unnest(generate_series(0, 4)) as i) where i <= r_regionkey")
def udtf_expand(spark, d):
    @F.udtf(returnType="k int, i int")
    class Expand:
        def eval(self, k: int):
            for i in range(k + 1):
                yield k, i

    spark.udtf.register("expand_rows", Expand)
    _views(spark, d, "region")
    return spark.sql("select e.k, e.i from region, lateral expand_rows(r_regionkey) e")


# change


@_query("select c_custkey, case when c_custkey % 100 = 0 then 'changed' else c_mktsegment end as segment from customer union all select (select max(c_custkey) from customer) + 1, 'added'")
def upsert_customers(spark, d):
    c = _t(spark, d, "customer").select("c_custkey", "c_mktsegment")
    top = c.agg((F.max("c_custkey") + 1).alias("k"))
    new = c.where("c_custkey % 100 = 0").select(F.col("c_custkey").alias("k"), F.lit("changed").alias("v")).unionByName(top.select("k", F.lit("added").alias("v")))
    return c.join(new, F.col("c_custkey") == F.col("k"), "full").select(F.coalesce("c_custkey", "k").alias("c_custkey"), F.coalesce("v", "c_mktsegment").alias("segment"))


@_query("select o_orderkey, row_number() over (order by o_orderdate, o_orderkey) as n from orders")
def surrogate_keys(spark, d):
    return number_rows(_t(spark, d, "orders").select("o_orderkey", "o_orderdate"), "n", "o_orderdate", "o_orderkey").select("o_orderkey", "n")


@_query("select count(distinct c_custkey) as n_values, count(distinct case when c_custkey in (select o_custkey from orders) then c_custkey end) as n_covered from customer")
def inclusion_profile(spark, d):
    return profile(_t(spark, d, "customer"), ("c_custkey",), _t(spark, d, "orders"), ("o_custkey",))


@_query()
def sample_lineitem(spark, d):
    return _t(spark, d, "lineitem").sample(0.1, seed=7).agg(F.count(F.lit(1)).alias("n"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
