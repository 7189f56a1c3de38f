"""Where the other columns of supplied target rows come from."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .catalog import RelationScheme
from .frames import semi


class ProviderRefused(Exception):
    """No values are supplied; the session cannot be settled."""


class ValueProvider:
    """Turns a frame of missing target values into whole target rows."""

    def __init__(self, build: Callable[[DataFrame, RelationScheme, DataFrame], DataFrame]) -> None:
        self._build = build

    def rows(self, missing: DataFrame, scheme: RelationScheme, target: DataFrame) -> DataFrame:
        built = self._build(missing, scheme, target)
        return built.select(*[(F.col(f.name) if f.name in built.columns else F.lit(None)).cast(f.dataType).alias(f.name) for f in scheme.schema])

    @classmethod
    def constants(cls, **values) -> ValueProvider:
        return cls(lambda missing, scheme, target: missing.withColumns({k: F.lit(v) for k, v in values.items()}))

    @classmethod
    def expressions(cls, exprs: dict[str, Column | str]) -> ValueProvider:
        return cls(lambda missing, scheme, target: missing.withColumns({k: F.expr(e) if isinstance(e, str) else e for k, e in exprs.items()}))

    @classmethod
    def lookup(cls, table: DataFrame, *on: str) -> ValueProvider:
        """Rows of a table whose columns match the missing values; values that it lacks are not supplied."""
        return cls(lambda missing, scheme, target: semi(table, on, missing))

    @classmethod
    def keyed(cls, key: str, exprs: dict[str, Column | str]) -> ValueProvider:
        """Fresh keys above the present largest: for a target that is not referred to by its key."""

        def build(missing: DataFrame, scheme: RelationScheme, target: DataFrame) -> DataFrame:
            top = target.agg(F.coalesce(F.max(key), F.lit(0)).alias("__top"))
            numbered = surrogate_keys(missing, "__n", *missing.columns)
            filled = numbered.crossJoin(F.broadcast(top)).withColumn(key, F.col("__top") + F.col("__n"))
            return filled.withColumns({k: F.expr(e) if isinstance(e, str) else e for k, e in exprs.items()})

        return cls(build)

    @classmethod
    def udf(cls, fn: Callable[[DataFrame], DataFrame]) -> ValueProvider:
        return cls(lambda missing, scheme, target: fn(missing))

    @classmethod
    def refuse(cls) -> ValueProvider:
        def build(missing: DataFrame, scheme: RelationScheme, target: DataFrame) -> DataFrame:
            raise ProviderRefused(f"no values for new rows of {scheme.name}")

        return cls(build)


def surrogate_keys(df: DataFrame, name: str, *order: str, buckets: int = 64) -> DataFrame:
    """Gapless numbers from 1 in the order of some columns, the same on every run.

    Ranges of the order are numbered in parallel, and each starts after the sum of those before it.
    """
    ranged = df.repartitionByRange(buckets, *order).sortWithinPartitions(*order)
    # the range a row falls in is its partition; the partition is a function of the row's values alone
    tagged = ranged.withColumn("__part", F.spark_partition_id())
    from .frames import cut

    tagged = cut(tagged)
    counts = tagged.groupBy("__part").count().withColumn("__before", F.sum("count").over(W.orderBy("__part")) - F.col("count")).select("__part", "__before")
    numbered = tagged.join(F.broadcast(counts), "__part")
    return numbered.withColumn(name, (F.col("__before") + F.row_number().over(W.partitionBy("__part").orderBy(*order))).cast("long")).drop("__part", "__before")
