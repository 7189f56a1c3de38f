"""Plan helpers: joins on attribute lists, value sets, and cutting of long plans."""

from __future__ import annotations

from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

#: A value set of at most so many values is held as rows of the plan.
LITERALS_MAX = 1_000


def join_values(left: DataFrame, attrs: tuple[str, ...], values: DataFrame, value_attrs: tuple[str, ...], how: str, null_safe: bool = False) -> DataFrame:
    """Semi or anti join of rows with a set of values; a null matches nothing unless null_safe."""
    right = values.select(*[F.col(v).alias(f"__v{i}") for i, v in enumerate(value_attrs)])
    pairs = [(F.col(a), F.col(f"__v{i}")) for i, a in enumerate(attrs)]
    on = reduce(lambda x, y: x & y, [a.eqNullSafe(b) if null_safe else a == b for a, b in pairs])
    return left.join(right, on, how)


def semi(left: DataFrame, attrs: tuple[str, ...], values: DataFrame, value_attrs: tuple[str, ...] | None = None, null_safe: bool = False) -> DataFrame:
    return join_values(left, attrs, values, value_attrs or attrs, "left_semi", null_safe)


def anti(left: DataFrame, attrs: tuple[str, ...], values: DataFrame, value_attrs: tuple[str, ...] | None = None, null_safe: bool = False) -> DataFrame:
    return join_values(left, attrs, values, value_attrs or attrs, "left_anti", null_safe)


def distinct_values(df: DataFrame, attrs: tuple[str, ...], names: tuple[str, ...] | None = None) -> DataFrame:
    return df.select(*[F.col(a).alias(n) for a, n in zip(attrs, names or attrs, strict=True)]).distinct()


def all_null(attrs: tuple[str, ...]) -> Column:
    return reduce(lambda x, y: x & y, [F.col(a).isNull() for a in attrs])


def empty_values(spark: SparkSession, df: DataFrame, attrs: tuple[str, ...]) -> DataFrame:
    """No value, with the types of some columns."""
    return local_rows(spark, [], df.select(*attrs).schema)


def local_rows(spark: SparkSession, rows: list[tuple], schema: T.StructType) -> DataFrame:
    """A few rows as constants of the plan: the optimizer knows their size, and drops joins with none of them.

    Rows that Spark takes from Python lists would be an RDD of unknown, that is unlimited, size.
    """
    kinds = to_arrow_schema(schema)
    columns = list(zip(*rows, strict=True)) if rows else [()] * len(schema)
    try:
        table = pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(columns, kinds, strict=True)], schema=kinds)
    except (pa.ArrowInvalid, pa.ArrowTypeError, pa.ArrowNotImplementedError):
        return spark.createDataFrame(rows, schema)
    return spark.createDataFrame(table, schema)


def checkpoint_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a folder of one machine only where all runs in one process."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = "/tmp/checkpoints"
    return where.rstrip("/")


def cut(df: DataFrame, eager: bool = True) -> DataFrame:
    """A reliable checkpoint in the shared folder: the plan behind it is gone and a lost executor costs nothing."""
    spark = df.sparkSession
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(checkpoint_folder(spark))
    return df.checkpoint(eager)


def size_estimate(df: DataFrame) -> int:
    """The optimizer's estimate of a plan's bytes."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


class ValueSet:
    """A settled set of values, cut from its plan and measured.

    Up to LITERALS_MAX values are constants of the plan itself, which every join with them broadcasts. A larger set stays a
    checkpointed frame; it is marked for broadcast if its measured bytes are below the session's own threshold, since
    Spark would go by the estimate of the plan that made it. Beyond that, joins shuffle.
    """

    def __init__(self, df: DataFrame, attrs: tuple[str, ...]) -> None:
        self.attrs = attrs
        spark, named = df.sparkSession, df.select(*attrs)
        settled = cut(named)
        head = settled.limit(LITERALS_MAX + 1).toArrow()
        self.few = head.num_rows <= LITERALS_MAX
        if self.few:
            self.size = head.num_rows
            self.df = spark.createDataFrame(head, named.schema)
        else:
            width = sum((F.coalesce(F.octet_length(F.col(a).cast("string")), F.lit(0)) + 8 for a in attrs), F.lit(8))
            self.size, n_bytes = settled.agg(F.count(F.lit(1)), F.sum(width.cast("long"))).first()
            limit = spark._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold()
            self.df = F.broadcast(settled) if n_bytes <= limit else settled

    @property
    def empty(self) -> bool:
        return self.size == 0

    def __len__(self) -> int:
        return self.size
