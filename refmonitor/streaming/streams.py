"""Structured Streaming forms: sessions per micro-batch, windows, late rows, and presence kept per value."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..catalog import Catalog, OnGain, OnLoss, Reference, RelationScheme
from ..frames import checkpoint_folder, cut
from ..operations import Delete, InsertRows, Member
from ..session import DatabaseState, Monitor, Options
from ..settle import SessionAborted
from ..sources.store import SnapshotStore


def _folder(spark: SparkSession, name: str) -> str:
    return f"{checkpoint_folder(spark)}/{name}-{uuid.uuid4().hex}"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream; its times become timestamps, which watermarks need."""
    path = f"{sf_dir}/events.parquet"
    reader = spark.readStream.schema(spark.read.parquet(path).schema)
    # a stream reads a folder: the table's own, or that of the one file
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    folder = where.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(where).isDirectory()
    rows = reader.parquet(path) if folder else reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def run_to_table(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run what is available and return what was written, with the batch it came in."""
    spark = stream.sparkSession
    out = _folder(spark, name)

    def write(batch: DataFrame, batch_id: int) -> None:
        # a folder per batch, overwritten: a batch that is run again replaces itself
        batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", _folder(spark, f"{name}-offsets")).trigger(availableNow=True).foreachBatch(write).start()
    query.awaitTermination()
    return spark.read.schema(T.StructType([*stream.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(out)


FEED = "seq long, ts timestamp, relation string, op string, row string"
_PROGRESS = "progress"


class StreamingMonitor:
    """Sessions over a change feed: rows of FEED, where row is JSON of an inserted row or of a deleted row's key.

    A micro-batch is split into sessions where its rows leave a gap of event time. A session is folded to its net effect
    (the last change of a key, by ts and seq), submitted to a Session of the monitor (deletions first, then insertions,
    targets before sources; a present key is not inserted again) and committed; a refused session changes nothing. The
    state of every batch is a version of a SnapshotStore, so a batch that is run again finds its version and does nothing.
    Rows that come later than `delay` after the newest row of the batches before go to the folder `dead`, by batch.
    """

    def __init__(self, catalog: Catalog, start: dict[str, DataFrame], gap: str = "30 minutes", delay: str = "30 minutes", options: Options | None = None, base: str | None = None) -> None:
        self.spark = next(iter(start.values())).sparkSession
        self.catalog, self.gap, self.delay, self.options = catalog, gap, delay, options
        self.base = base or _folder(self.spark, "stream-sessions")
        self.store = SnapshotStore(self.spark, f"{self.base}/state")
        if not self.store.version():
            progress = self.spark.createDataFrame([(0, None)], "k int, newest timestamp")
            keys = {r.name: r.primary_key for r in catalog.relations}
            self.store.create({**{n: df.select(*catalog[n].schema.names) for n, df in start.items()}, _PROGRESS: progress}, {**keys, _PROGRESS: ("k",)})
        self.refused = 0

    def state(self) -> dict[str, DataFrame]:
        return {n: df for n, df in self.store.read().items() if n != _PROGRESS}

    def dead(self) -> DataFrame:
        """The rows that came too late."""
        return self.spark.read.schema(FEED + ", batch int").parquet(f"{self.base}/dead")

    def batch(self, rows: DataFrame, batch_id: int) -> None:
        """One micro-batch; its version follows that of the batch before."""
        version = batch_id + 1
        if self.store.version() > version:
            return
        held = self.store.read(version)
        newest = held.pop(_PROGRESS).first()["newest"]
        rows = rows.select("seq", "ts", "relation", "op", "row")
        line = F.lit(newest).cast("timestamp") - F.expr(f"interval {self.delay}") if newest is not None else None
        late = rows.where(F.col("ts") < line) if line is not None else rows.limit(0)
        late.write.mode("overwrite").parquet(f"{self.base}/dead/batch={batch_id}")
        rows = cut(rows.where(F.col("ts") >= line) if line is not None else rows)
        last = rows.agg(F.max("ts")).first()[0]
        newest = max(x for x in (newest, last) if x is not None) if newest or last else None
        # one row a session: where the feed pauses
        found = rows.groupBy(F.session_window("ts", self.gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("w.start", "w.end").orderBy("start").collect()
        monitor = Monitor(self.catalog, held, self.options)
        for w in found:
            self._session(monitor, rows.where((F.col("ts") >= F.lit(w["start"])) & (F.col("ts") < F.lit(w["end"]))))
        state = {**monitor.state, _PROGRESS: self.spark.createDataFrame([(0, newest)], "k int, newest timestamp")}
        self.store.commit(state, version)

    def _session(self, monitor: Monitor, rows: DataFrame) -> None:
        session = monitor.session()
        try:
            for op in net_operations(rows, self.catalog, monitor.state):
                session.submit(op)
            session.commit()
        except SessionAborted:
            self.refused += 1
        monitor.state = DatabaseState({n: cut(df) for n, df in monitor.state.items()})

    def run(self, stream: DataFrame) -> dict[str, DataFrame]:
        """Take what is available; a later call goes on after it."""
        query = stream.writeStream.foreachBatch(self.batch).option("checkpointLocation", f"{self.base}/offsets").trigger(availableNow=True).start()
        query.awaitTermination()
        return self.state()


def net_operations(rows: DataFrame, catalog: Catalog, state: dict[str, DataFrame]) -> list:
    """The net effect of a session of FEED rows: per relation its last deletions, then its last insertions, targets first."""
    from ..catalog import ConstraintGraph

    levels = ConstraintGraph(catalog).levels() or {}
    schemes = sorted(catalog.relations, key=lambda r: (levels.get(r.name, 0), r.name))
    deletes, inserts = [], []
    for scheme in schemes:
        key, schema = scheme.primary_key, scheme.schema
        parsed = rows.where(F.col("relation") == scheme.name).select("seq", "ts", "op", F.from_json("row", schema).alias("r"))
        last = parsed.groupBy(*[F.col(f"r.{k}").alias(f"__{k}") for k in key]).agg(F.max_by(F.struct("op", "r"), F.struct("ts", "seq")).alias("x"))
        gone = last.where("x.op = 'delete'").select(*[F.col(f"__{k}").alias(k) for k in key])
        new = last.where("x.op = 'insert'").select("x.r.*").join(state[scheme.name].select(*key), list(key), "left_anti")
        deletes.append(Delete(scheme.name, Member(key, gone)))
        inserts.append(InsertRows(scheme.name, new))
    return deletes[::-1] + inserts


def accounts_catalog(spark: SparkSession) -> tuple[Catalog, dict[str, DataFrame]]:
    """Accounts and the activities that refer to them: gains are blocked, losses cascade."""
    start = {"account": spark.createDataFrame([], "user_id long"), "activity": spark.createDataFrame([], "event_id long, user_id long")}
    schemes = [RelationScheme("account", start["account"].schema, ("user_id",)), RelationScheme("activity", start["activity"].schema, ("event_id",))]
    return Catalog(schemes, [Reference("activity", "user_id", "account", "user_id", OnLoss.CASCADE, OnGain.BLOCK)]), start


def feed_of_events(events: DataFrame) -> DataFrame:
    """signup inserts an account, error deletes it, any other event inserts an activity."""
    own = F.col("event_type").isin("signup", "error")
    row = F.when(own, F.to_json(F.struct("user_id"))).otherwise(F.to_json(F.struct("event_id", "user_id")))
    op = F.when(F.col("event_type") == "error", "delete").otherwise("insert")
    return events.select(F.col("event_id").alias("seq"), "ts", F.when(own, "account").otherwise("activity").alias("relation"), op.alias("op"), row.alias("row"))


def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions end at pauses of four hours: the table has a handful of these at every size."""
    catalog, start = accounts_catalog(spark)
    return StreamingMonitor(catalog, start, gap="4 hours").run(feed_of_events(event_stream(spark, sf_dir)))["activity"]


def staged(spark: SparkSession, parts: list[DataFrame], build: Callable[[DataFrame], DataFrame], name: str) -> DataFrame:
    """Run a stream over parts that arrive one after the other, restarted for each from its checkpoint; what it appended."""
    arrivals, out, offsets = (_folder(spark, f"{name}-{x}") for x in ("in", "out", "offsets"))
    for k, part in enumerate(parts):
        part.write.mode("append").parquet(arrivals)
        stream = build(spark.readStream.schema(part.schema).parquet(arrivals))

        def write(batch: DataFrame, batch_id: int) -> None:
            batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

        stream.writeStream.outputMode("append").option("checkpointLocation", offsets).trigger(availableNow=True).foreachBatch(write).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out).drop("batch")


def _windowed(spark: SparkSession, sf_dir: str, window: Callable, name: str) -> DataFrame:
    counts = event_stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(window(F.col("ts")).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    written = run_to_table(counts.select(F.col("w.start").alias("start"), "event_type", "n"), name, "update")
    # in update mode a window is reported again when it changes: the last report holds
    last = written.groupBy("start", "event_type").agg(F.max_by("n", "batch").alias("n"))
    return last.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def win_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windowed(spark, sf_dir, lambda ts: F.window(ts, "1 day"), "tumbling")


def win_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windowed(spark, sf_dir, lambda ts: F.window(ts, "2 days", "1 day"), "sliding")


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def win_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions per user: a gap of six hours ends one. A last event long after the others closes them all."""
    events = _events(spark, sf_dir).select("user_id", "ts")
    closing = events.agg((F.max("ts") + F.expr("interval 30 days")).alias("ts")).select(F.lit(-1).cast("long").alias("user_id"), "ts")

    def count(stream: DataFrame) -> DataFrame:
        found = stream.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
        return found.select("user_id", F.col("w.start").alias("start"), "n")

    return staged(spark, [events, closing], count, "session").where("user_id >= 0").select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n")


def stream_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Views arrive after all other events, all events twice: ids are kept once, and views of more than a day before the newest event are late and dropped."""
    events = _events(spark, sf_dir).select("event_id", "user_id", "event_type", "ts")
    first, second = events.where("event_type <> 'view'"), events.where("event_type = 'view'")

    def once(stream: DataFrame) -> DataFrame:
        return stream.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")

    return staged(spark, [first.unionByName(first), second.unionByName(second)], once, "late")


def _trace(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    """Keep (present, was ever present) of one value; report whether it is lost."""
    present, ever = state.get if state.exists else (False, False)
    rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
    for now in rows["present"]:
        present = bool(now)
        ever = ever or present
    state.update((present, ever))
    yield pd.DataFrame({"user_id": [key[0]], "lost": [ever and not present]})


def stream_stateful_lost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users whose account was created and deleted since: presence kept per value in the state store."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    changes = event_stream(spark, sf_dir).where("event_type in ('signup', 'error')").select("user_id", "event_id", "ts", (F.col("event_type") == "signup").alias("present"))
    traced = changes.groupBy("user_id").applyInPandasWithState(_trace, "user_id long, lost boolean", "present boolean, ever boolean", "update", GroupStateTimeout.NoTimeout)
    written = run_to_table(traced, "lost", "update")
    return written.groupBy("user_id").agg(F.max_by("lost", "batch").alias("lost")).where("lost").select("user_id")


def stream_static_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Narrowing a stream of inserts: events of customers that exist and owe nothing."""
    customer = spark.read.parquet(f"{sf_dir}/customer.parquet").where("c_acctbal >= 0").select("c_custkey")
    events = event_stream(spark, sf_dir).select("event_id", "user_id")
    return run_to_table(events.join(customer, events.user_id == customer.c_custkey, "left_semi"), "static").select("event_id", "user_id")


def stream_stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases within an hour after a view of the same user."""
    events = event_stream(spark, sf_dir)
    views = events.where("event_type = 'view'").select(F.col("user_id").alias("v_user"), F.col("ts").alias("v_ts"), F.col("event_id").alias("view_id")).withWatermark("v_ts", "1 hour")
    buys = events.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase_id")).withWatermark("ts", "1 hour")
    on = F.expr("user_id = v_user and ts >= v_ts and ts <= v_ts + interval 1 hour")
    return run_to_table(buys.join(views, on).select("view_id", "purchase_id"), "pairs").select("view_id", "purchase_id")


QUERIES = {f.__name__: f for f in (stream_sessions, win_tumbling, win_sliding, win_session, stream_late, stream_stateful_lost, stream_static_semi, stream_stream_join)}

ORACLES = {
    "stream_sessions": """with e as (select event_id, user_id, ts, event_type, case when ts >= lag(ts) over (order by ts) + interval 4 hours then 1 else 0 end as cut from events),
s as (select *, sum(cut) over (order by ts, event_id) as k from e),
ends as (select user_id, k, arg_max(event_type, row(ts, event_id)) = 'signup' as present from s where event_type in ('signup', 'error') group by user_id, k)
select event_id, user_id from s where event_type not in ('signup', 'error')
and coalesce((select arg_max(present, n.k) from ends n where n.user_id = s.user_id and n.k <= s.k), false)
and coalesce((select bool_and(present) from ends n where n.user_id = s.user_id and n.k > s.k), true)""",
    "win_tumbling": "select date_trunc('day', ts) as start, event_type, count(*) as n from events group by all",
    "win_sliding": """select start, event_type, count(*) as n from (select date_trunc('day', ts) as start, event_type from events
union all select date_trunc('day', ts) - interval 1 day, event_type from events) group by all""",
    "win_session": """with g as (select *, case when ts >= lag(ts) over (partition by user_id order by ts) + interval 6 hours then 1 else 0 end as cut from events),
s as (select *, sum(cut) over (partition by user_id order by ts, event_id) as k from g) select user_id, min(ts) as start, count(*) as n from s group by user_id, k""",
    "stream_late": "select event_id, user_id from events where event_type <> 'view' or ts >= (select max(ts) from events where event_type <> 'view') - interval 1 day",
    "stream_stateful_lost": """select user_id from (select user_id, arg_max(event_type, row(ts, event_id)) as ends, count(*) filter (where event_type = 'signup') as n
from events where event_type in ('signup', 'error') group by user_id) where ends = 'error' and n > 0""",
    "stream_static_semi": "select event_id, user_id from events where user_id in (select c_custkey from customer where c_acctbal >= 0)",
    "stream_stream_join": """select v.event_id as view_id, p.event_id as purchase_id from events v join events p on v.user_id = p.user_id
and v.event_type = 'view' and p.event_type = 'purchase' and p.ts >= v.ts and p.ts <= v.ts + interval 1 hour""",
}
