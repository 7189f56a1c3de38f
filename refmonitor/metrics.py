"""What the monitor counts about its own work."""

from __future__ import annotations

import time
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession


@dataclass
class SessionMetrics:
    base_accesses: int = 0  # C1: plans over a base relation, for operations, tests and corrective operations
    joins: int = 0  # C2: joins between a source and a target
    tests_run: int = 0  # C3
    tests_avoided: int = 0
    fired: int = 0  # C5
    vacuous: int = 0
    cancelled: int = 0
    rollback_at: int = -1  # C6: number of operations done when the session was given up
    rounds: int = 0
    cuts: int = 0  # plans cut
    narrowed: dict[str, int] = field(default_factory=dict)  # C7: by constraint, where counting is asked for
    propagated: list[tuple[int, str, int]] = field(default_factory=list)  # C8: (level, relation, rows)
    seconds: float = 0.0  # C12
    began: float = field(default_factory=time.time)

    def frame(self, spark: SparkSession) -> DataFrame:
        """One row."""
        flat = {k: v for k, v in asdict(self).items() if isinstance(v, (int, float)) and k != "began"}
        flat |= {"narrowed_rows": sum(self.narrowed.values()), "propagated_rows": sum(n for _, _, n in self.propagated)}
        return spark.createDataFrame([tuple(flat.values())], list(flat))


@dataclass(frozen=True)
class Executed:
    """C1, C2, C12 as executed: what Spark's own status store says of the queries that ran between two marks."""

    scans: int  # leaves that read a relation: files, rows in memory, checkpoints
    file_scans: int
    joins: int
    exchanges: int
    queries: int
    shuffle_bytes: int
    seconds: float

    @staticmethod
    def mark(spark: SparkSession) -> tuple[int, int, float]:
        """(last query, shuffle bytes written so far, now)."""
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
        return _last_query(spark), _shuffled(spark), time.time()

    @classmethod
    def since(cls, spark: SparkSession, mark: tuple[int, int, float]) -> Executed:
        seconds = time.time() - mark[2]
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
        store = spark._jsparkSession.sharedState().statusStore()
        names: list[str] = []
        queries = 0
        for i in range(mark[0] + 1, _last_query(spark) + 1):
            if store.execution(i).isDefined():
                queries += 1
                nodes = store.planGraph(i).allNodes().iterator()
                while nodes.hasNext():
                    names.append(nodes.next().name())
        leaf = ("Scan", "LocalTableScan", "FileScan", "BatchScan", "Range")
        return cls(
            sum(n.startswith(leaf) for n in names), sum(n.startswith(("Scan parquet", "FileScan", "BatchScan")) for n in names),
            sum("Join" in n or n == "CartesianProduct" for n in names), sum(n == "Exchange" for n in names), queries, _shuffled(spark) - mark[1], seconds,
        )


def _last_query(spark: SparkSession) -> int:
    found, last = spark._jsparkSession.sharedState().statusStore().executionsList().iterator(), -1
    while found.hasNext():
        last = max(last, found.next().executionId())
    return last


def _shuffled(spark: SparkSession) -> int:
    """Bytes that the executors have written for shuffles."""
    found, total = spark.sparkContext._jsc.sc().statusStore().executorList(False).iterator(), 0
    while found.hasNext():
        total += found.next().totalShuffleWrite()
    return total


def ledger_sizes(session) -> DataFrame:
    """C4: per entry, its values and how many of them no source row holds."""
    from .frames import semi
    from .ledger import held_values

    spark, out = session.spark, None
    for (kind, rel, attrs), entry in session.ledger.entries.items():
        held = entry.values
        holders = [(session.state[c.source], c.source_attrs) for c in session.catalog.on_target(rel) if c.target_attrs == attrs]
        if kind == "LOST" and holders:
            held = semi(held, attrs, held_values(holders, attrs))
        row = entry.values.selectExpr("count(*) as n_values").crossJoin(held.selectExpr("count(*) as n_held"))
        row = row.selectExpr(f"'{kind}' as kind", f"'{rel}' as relation", f"'{','.join(attrs)}' as attrs", "n_values", "n_values - n_held as unreferenced")
        out = row if out is None else out.unionByName(row)
    return out if out is not None else spark.createDataFrame([], "kind string, relation string, attrs string, n_values long, unreferenced long")


def exactness(values: DataFrame, replayed: DataFrame) -> DataFrame:
    """C10: values missing from an entry and superfluous in it, against replay."""
    missing, extra = replayed.subtract(values), values.subtract(replayed)
    return missing.selectExpr("count(*) as missing").crossJoin(extra.selectExpr("count(*) as superfluous"))
