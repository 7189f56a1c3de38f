"""Registered queries against their SQL, plans, the store and the streams."""

import datetime as dt
import decimal
import hashlib
import math
import os
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry_module
from refmonitor import workloads
from refmonitor.operators import ops
from refmonitor.session import Monitor
from refmonitor.sources.store import CommitConflict, SnapshotStore
from refmonitor.streaming import streams

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        p = f"{sf_dir}/{t}.parquet"
        con.sql(f"create view {t} as select * from read_parquet('{p + '/*.parquet' if os.path.isdir(p) else p}')")
    return con


def plain(v):
    if isinstance(v, bool) or v is None:
        return v
    if isinstance(v, (float, decimal.Decimal)):
        return "nan" if math.isnan(v) else round(float(v), 9)
    return int(v) if isinstance(v, int) else str(v)


FAST = [n for n in workloads.NAMES if n != "executed_costs"]
CASES = FAST[::2] + list(ops.oracle_sql())[::3] + list(streams.ORACLES)


@pytest.mark.parametrize("name", CASES)
def test_query_equals_its_sql(name, spark, sf_dir, duck):
    df = entry_module.queries()[name](spark, sf_dir)
    names = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in names) for r in df.collect()), key=repr)
    relation = duck.sql(entry_module.oracle_sql()[name])
    at = [relation.columns.index(c) for c in names]
    assert len(relation.columns) == len(names)
    assert got == sorted((tuple(plain(r[i]) for i in at) for r in relation.fetchall()), key=repr)


def test_policy_matrix_is_consistent(spark, sf_dir):
    rows = workloads.policy_matrix(spark, sf_dir).collect()
    assert len(rows) == 10 and all(r["dangling"] == 0 for r in rows)


@pytest.mark.parametrize("where", ["sf0.001", "sf0.01"])
def test_policy_matrix_reads_tables(spark, where):
    df = workloads.policy_matrix(spark, f"/root/testdata/{where}")
    assert {"customer.parquet", "orders.parquet", "supplier.parquet"} <= {f.rsplit("/", 1)[1] for f in df.inputFiles()}
    con = duckdb.connect()
    for t in ("customer", "orders", "supplier"):
        con.sql(f"create view {t} as select * from read_parquet('/root/testdata/{where}/{t}.parquet')")
    want = con.sql(entry_module.oracle_sql()["policy_matrix"]).fetchall()
    assert sorted(map(tuple, df.collect())) == sorted(want) and len(set(want)) == 10


def test_entry(spark):
    rows = entry_module.entry(spark).collect()
    assert [r["relation"] for r in sorted(rows)] == ["region", "nation", "customer", "orders", "lineitem"]


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("name", ["ref_block_delete", "ind_block_delete", "deep_cascade_orders"])
def test_plans_stay_in_the_engine(name, spark, sf_dir):
    text = plan(entry_module.queries()[name](spark, sf_dir))
    assert "CartesianProduct" not in text and "BatchEvalPython" not in text and "ArrowEvalPython" not in text


def test_a_cascade_does_not_shuffle_the_large_relation(spark):
    """Some thousands of settled keys are broadcast by their measured size, below a threshold that the relation's estimate is above."""
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "400k")
    try:
        state, _ = workloads._deep(spark, "/root/testdata/sf0.01")
        text = plan(state["lineitem"].select("l_orderkey", "l_quantity"))
        assert "BroadcastHashJoin" in text and "SortMergeJoin" not in text and "Exchange hashpartitioning" not in text
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_executed_costs(spark, sf_dir):
    rows = {(r["session"], r["variant"]): r for r in workloads.executed_costs(spark, sf_dir).collect()}
    assert len(rows) == 12 and all(r["scans"] > 0 and r["queries"] > 0 for r in rows.values())
    # collecting referenced values alone costs a join; a self anti-join reads the relation once more
    assert rows["propagating", "referenced_collection"]["joins"] > rows["propagating", "default"]["joins"]
    assert rows["propagating", "two_statements"]["queries"] > rows["propagating", "default"]["queries"]


def test_scans_are_pruned(spark, sf_dir):
    text = plan(workloads.lost_after_delete(spark, sf_dir))
    assert "c_name" not in text and "c_mktsegment" not in text


def test_store_commits_touch_few_files(spark, tmp_path):
    store = SnapshotStore(spark, f"file://{tmp_path}/store")
    df = spark.range(400).selectExpr("id as k", "id % 7 as v").repartitionByRange(4, "k")
    one = store.create({"t": df}, {"t": ("k",)})
    before = {f: hashlib.md5(Path(f.removeprefix("file:")).read_bytes()).hexdigest() for f in store.manifest(one)["relations"]["t"]["files"]}
    state = store.read(one)
    changed = state["t"].where("k <> 5").unionByName(spark.createDataFrame([(1000, 1)], "k long, v long"))
    two = store.commit({"t": changed}, one)
    files = store.manifest(two)["relations"]["t"]["files"]
    assert len(set(files) & set(before)) == 3
    assert sorted(r[0] for r in store.read()["t"].select("k").collect()) == sorted([k for k in range(400) if k != 5] + [1000])
    assert store.read(one)["t"].count() == 400
    assert all(hashlib.md5(Path(f.removeprefix("file:")).read_bytes()).hexdigest() == h for f, h in before.items())
    with pytest.raises(CommitConflict):
        store.commit({"t": df}, one)


def test_store_sees_nulls_change_places(spark, tmp_path):
    store = SnapshotStore(spark, f"file://{tmp_path}/a folder/with blanks é")
    store.create({"t": spark.createDataFrame([(1, 5, None), (2, None, 7)], "k int, a int, b int").coalesce(1)}, {"t": ("k",)})
    swapped = store.read()["t"].selectExpr("k", "b as a", "a as b")
    store.commit({"t": swapped}, 1)
    assert sorted(map(str, store.read()["t"].collect())) == sorted(map(str, spark.createDataFrame([(1, None, 5), (2, 7, None)], "k int, a int, b int").collect()))
    store.commit({"t": store.read()["t"].where("k = 2")}, 2)
    assert [tuple(r) for r in store.read()["t"].collect()] == [(2, 7, None)]
    assert store.read(1)["t"].count() == 2 and store.vacuum(1) >= 1 and store.read()["t"].count() == 1


def test_one_of_two_writers_wins(spark, tmp_path):
    one, two = (SnapshotStore(spark, f"file://{tmp_path}/store") for _ in range(2))
    df = spark.createDataFrame([(1, 1)], "k int, v int")
    one.create({"t": df}, {"t": ("k",)})
    relations = one.manifest(1)["relations"]
    assert one._publish(1, relations) == 2
    with pytest.raises(CommitConflict):  # got as far as publishing before it could see the other's version
        two._publish(1, relations)
    assert not list(Path(tmp_path, "store").glob(".manifest*"))


def feed(spark, rows):
    """rows: (seq, minute, relation, op, JSON)."""
    at = [(s, dt.datetime(2024, 1, 1) + dt.timedelta(minutes=m), r, o, j) for s, m, r, o, j in rows]
    return spark.createDataFrame(at, streams.FEED)


def test_micro_batches_equal_a_replay_and_late_rows_are_kept_apart(spark, tmp_path):
    account, activity = (lambda u: f'{{"user_id": {u}}}'), (lambda e, u: f'{{"event_id": {e}, "user_id": {u}}}')
    batches = [
        [(1, 0, "account", "insert", account(1)), (2, 1, "account", "insert", account(2)), (3, 2, "activity", "insert", activity(3, 1)), (4, 3, "activity", "insert", activity(4, 9))],
        # a pause, then the account of the first session goes, and comes back within the same session
        [(5, 90, "account", "delete", account(2)), (6, 91, "activity", "insert", activity(6, 2)), (7, 92, "account", "delete", account(1)), (8, 93, "account", "insert", account(1)),
         (9, 200, "activity", "insert", activity(9, 1)), (10, 201, "activity", "insert", activity(10, 2))],
        [(11, 5, "account", "insert", account(7)), (12, 202, "account", "insert", account(3)), (13, 203, "activity", "insert", activity(13, 3))],
    ]
    source = tmp_path / "feed"
    catalog, start = streams.accounts_catalog(spark)
    monitor = streams.StreamingMonitor(catalog, start, base=f"file://{tmp_path}/stream")
    for rows in batches:
        feed(spark, rows).coalesce(1).write.mode("append").parquet(str(source))
        state = monitor.run(spark.readStream.schema(streams.FEED).parquet(f"file://{source}"))
    got = {n: sorted(tuple(r) for r in df.collect()) for n, df in state.items()}
    # the same sessions by hand
    by_hand = Monitor(catalog, start)
    sessions = [batches[0], batches[1][:4], batches[1][4:], batches[2][1:]]
    for rows in sessions:
        session = by_hand.session()
        for op in streams.net_operations(feed(spark, rows), catalog, by_hand.state):
            session.submit(op)
        session.commit()
    assert got == {n: sorted(tuple(r) for r in df.collect()) for n, df in by_hand.state.items()}
    assert got == {"account": [(1,), (3,)], "activity": [(3, 1), (9, 1), (13, 3)]}
    assert [(r["seq"], r["batch"]) for r in monitor.dead().collect()] == [(11, 2)]
    version = monitor.store.version()
    monitor.batch(feed(spark, batches[2]), 2)  # a batch that runs again
    assert monitor.store.version() == version
    again = streams.StreamingMonitor(catalog, start, base=f"file://{tmp_path}/stream")  # a restarted driver
    assert {n: sorted(tuple(r) for r in df.collect()) for n, df in again.state().items()} == got


def test_the_corpus_folder_is_optional(tmp_path):
    root = Path(entry_module.__file__).parent
    for p in root.rglob("*.py"):
        rel = p.relative_to(root)
        if "llm" not in rel.parts and rel.name != "corpus_pipeline.py":
            (tmp_path / rel).parent.mkdir(parents=True, exist_ok=True)
            (tmp_path / rel).write_text(p.read_text())
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 100 and not any(n.startswith('op1_') or n == 'pipeline' for n in q); e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True)


def test_a_broken_import_is_not_hidden(tmp_path):
    root = Path(entry_module.__file__).parent
    for p in root.rglob("*.py"):
        rel = p.relative_to(root)
        if "llm" not in rel.parts:
            (tmp_path / rel).parent.mkdir(parents=True, exist_ok=True)
            (tmp_path / rel).write_text(p.read_text())
    (tmp_path / "refmonitor/llm").mkdir()
    (tmp_path / "refmonitor/llm/__init__.py").write_text("")
    (tmp_path / "refmonitor/llm/queries.py").write_text("import no_such_module_at_all\n")
    assert subprocess.run([sys.executable, "-c", "import __spark_entry__"], cwd=tmp_path, capture_output=True).returncode
