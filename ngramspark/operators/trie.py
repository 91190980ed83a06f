"""A reversed trie: nodes of each order in suffix order, children of a node side by side."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.staging import keep
from ..schemas import keys


def numbered(df: DataFrame, order_by: list) -> DataFrame:
    """The frame with ``node``: its place in the total order, from 0. Ranges are kept once, then numbered apart; only their sizes meet on the driver."""
    ranged = keep(df.repartitionByRange(*order_by).withColumn("part", F.spark_partition_id()))
    local = ranged.withColumn("at", F.row_number().over(Window.partitionBy("part").orderBy(*order_by)) - 1)
    sizes = {r["part"]: r["n"] for r in ranged.groupBy("part").agg(F.count("*").alias("n")).collect()}
    start, base = 0, []
    for part in sorted(sizes):
        base.append((part, start))
        start += sizes[part]
    offsets = df.sparkSession.createDataFrame(base or [(0, 0)], "part int, base long")
    return local.join(F.broadcast(offsets), "part").withColumn("node", F.col("base") + F.col("at")).drop("part", "at", "base")


def build(orders: Mapping[int, DataFrame]) -> dict[int, DataFrame]:
    """``node, parent, word, first_child, last_child, p, b`` of each order. A node's parent is the n-gram without its first word; children are the words that may stand before."""
    ids: dict[int, DataFrame] = {}
    for n in sorted(orders):
        ids[n] = numbered(orders[n], keys(n))
    out = {}
    for n in sorted(orders):
        rows = ids[n].withColumnRenamed(f"r{n}", "word")
        if n > 1:
            rows = rows.join(ids[n - 1].select(*keys(n - 1), F.col("node").alias("parent")), keys(n - 1), "left")
        else:
            rows = rows.withColumn("parent", F.lit(None).cast("long"))
        out[n] = rows.select("node", "parent", "word", "p", "b")
    for n in sorted(orders):
        if n + 1 in out:
            span = out[n + 1].groupBy("parent").agg(F.min("node").alias("first_child"), F.max("node").alias("last_child"))
            out[n] = out[n].join(span.withColumnRenamed("parent", "of"), F.col("node") == F.col("of"), "left").drop("of")
        else:
            out[n] = out[n].withColumn("first_child", F.lit(None).cast("long")).withColumn("last_child", F.lit(None).cast("long"))
        out[n] = out[n].select("node", "parent", "word", "first_child", "last_child", "p", "b")
    return out


def children(trie: Mapping[int, DataFrame], n: int, node: int) -> DataFrame:
    """The nodes of order n + 1 below a node of order n."""
    return trie[n + 1].where(F.col("parent") == node)
