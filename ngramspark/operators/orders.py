"""Suffix order and context order, and a check of either."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schemas import context, keys


def suffix_order(df: DataFrame, n: int, partitions: int | None = None) -> DataFrame:
    """Last word first in importance: r1, r2, .. rn."""
    return _sorted(df, keys(n), partitions)


def context_order(df: DataFrame, n: int, partitions: int | None = None) -> DataFrame:
    """The word before the last first in importance: r2, .. rn, then r1."""
    return _sorted(df, [*context(n), "r1"], partitions)


def _sorted(df: DataFrame, by: list[str], partitions: int | None) -> DataFrame:
    ranged = df.repartitionByRange(partitions, *by) if partitions else df.repartitionByRange(*by)
    return ranged.sortWithinPartitions(*by)


def is_sorted(df: DataFrame, by: list[str]) -> bool:
    """Whether each partition's rows come in order."""
    w = Window.partitionBy("part").orderBy("at")
    rows = df.select(F.struct(*by).alias("k")).withColumn("part", F.spark_partition_id()).withColumn("at", F.monotonically_increasing_id())
    return rows.withColumn("above", F.lag("k").over(w)).where(F.col("above") > F.col("k")).limit(1).count() == 0
