"""The bundled tables as relations, and the constraints that hold or nearly hold on them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .catalog import Catalog, Inclusion, OnGain, OnLoss, Reference, RelationScheme
from .providers import surrogate_keys

KEYS = {
    "region": ("r_regionkey",), "nation": ("n_nationkey",), "customer": ("c_custkey",), "supplier": ("s_suppkey",), "part": ("p_partkey",),
    "orders": ("o_orderkey",), "events": ("event_id",), "documents": ("doc_id",), "labels": ("doc_id",), "embeddings": ("vec_id",),
    "conversations": ("conv_id", "turn"), "conversation_tree": ("conv_id", "turn"), "line_keyed": ("line_id",),
    "part_supplier": ("ps_partkey", "ps_suppkey"), "slice": ("c_custkey",),
}
#: name: (class, source, source attributes, target, target attributes)
CONSTRAINTS = {
    "NR": (Reference, "nation", "n_regionkey", "region", "r_regionkey"),
    "CN": (Reference, "customer", "c_nationkey", "nation", "n_nationkey"),
    "SN": (Reference, "supplier", "s_nationkey", "nation", "n_nationkey"),
    "OC": (Reference, "orders", "o_custkey", "customer", "c_custkey"),
    "LO": (Reference, "lineitem", "l_orderkey", "orders", "o_orderkey"),
    "LP": (Reference, "line_keyed", "l_partkey", "part", "p_partkey"),
    "LS": (Reference, "line_keyed", "l_suppkey", "supplier", "s_suppkey"),
    "LPS": (Reference, "line_keyed", ("l_partkey", "l_suppkey"), "part_supplier", ("ps_partkey", "ps_suppkey")),
    "BD": (Reference, "labels", "doc_id", "documents", "doc_id"),
    "EC": (Reference, "events", "user_id", "customer", "c_custkey"),
    "ED": (Reference, "embeddings", "vec_id", "documents", "doc_id"),
    "TT": (Reference, "conversation_tree", ("prev_conv", "prev_turn"), "conversation_tree", ("conv_id", "turn")),
    "SC": (Inclusion, "supplier", "s_nationkey", "customer", "c_nationkey"),
    "CS": (Inclusion, "customer", "c_nationkey", "supplier", "s_nationkey"),
    "OL": (Inclusion, "orders", "o_orderkey", "lineitem", "l_orderkey"),
    "PL": (Inclusion, "part", "p_partkey", "lineitem", "l_partkey"),
    "CO": (Inclusion, "customer", "c_custkey", "orders", "o_custkey"),
    "PAIR": (Inclusion, "slice", ("c_nationkey", "c_mktsegment"), "customer", ("c_nationkey", "c_mktsegment")),
}


def constraint(name: str, on_loss: OnLoss = OnLoss.BLOCK, on_gain: OnGain = OnGain.BLOCK, **more) -> Inclusion:
    kind, *sides = CONSTRAINTS[name]
    return kind(*sides, on_loss, on_gain, name=name, **more)


def relation(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A bundled table, or a relation derived from some."""
    if name == "part_supplier":
        return relation(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("ps_partkey"), F.col("l_suppkey").alias("ps_suppkey")).distinct()
    if name == "line_keyed":
        lines = relation(spark, sf_dir, "lineitem")
        return surrogate_keys(lines, "line_id", *lines.columns).select("line_id", *lines.columns)
    if name == "conversation_tree":
        turns = relation(spark, sf_dir, "conversations")
        later = F.col("turn") > 0
        return turns.withColumns({"prev_conv": F.when(later, F.col("conv_id")), "prev_turn": F.when(later, F.col("turn") - 1)})
    if name == "slice":
        return relation(spark, sf_dir, "customer").where("c_acctbal < 0")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scheme(name: str, df: DataFrame) -> RelationScheme:
    return RelationScheme(name, df.schema, KEYS.get(name, tuple(df.columns)))


def setup(spark: SparkSession, sf_dir: str, constraints: list[Inclusion], replaced: dict[str, DataFrame] | None = None, extra: tuple[str, ...] = ()) -> tuple[Catalog, dict[str, DataFrame]]:
    """The catalog of some constraints and the relations they speak about."""
    names = sorted({n for c in constraints for n in (c.source, c.target)} | set(extra))
    state = {n: (replaced or {}).get(n) if n in (replaced or {}) else relation(spark, sf_dir, n) for n in names}
    schemes = []
    for n in names:
        s = scheme(n, state[n])
        wanted = {a for c in constraints if c.source == n and not c.is_reference for a in c.source_attrs}
        schemes.append(RelationScheme(n, s.schema, s.primary_key, tuple(sorted(wanted))))
    return Catalog(tuple(schemes), tuple(constraints)), state
