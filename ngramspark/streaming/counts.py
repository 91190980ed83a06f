"""Counts that follow a growing corpus, and models made from them from time to time."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import counting, score
from ..plans.estimate import NGramModel, from_adjusted
from ..schemas import BEGIN, keys


def source(spark: SparkSession, path: str, schema: str, files: int = 1) -> DataFrame:
    """Parquet files of a folder, some a batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def ticking(spark: SparkSession, rows_per_second: int = 100) -> DataFrame:
    """A stream of made sentences, for trying things out: each tick writes its number's digits as words."""
    ticks = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return ticks.select(F.col("value").alias("doc_id"), F.lit(0).alias("sent_no"), F.split(F.col("value").cast("string"), "(?<=.)(?=.)").alias("tokens"))


def to_files(stream: DataFrame, path: str, checkpoint: str):
    """Starts a query that appends all there is to Parquet files."""
    return stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()


def counts(sents: DataFrame, order: int) -> DataFrame:
    """Running counts of the top order: additive, so exact at any time."""
    return counting.windows(sents, order).groupBy(*keys(order)).agg(F.count("*").alias("c"))


class CountTables:
    """Adjusted counts of all orders, kept as versioned tables and changed by each batch alone.

    A raw count adds up. An adjusted count changes only when a longer n-gram occurs for
    the first time: new n-grams of order n + 1, found by an anti-join to the state, add
    one to their suffix. A batch that is run again writes the same version anew.
    """

    def __init__(self, folder: str, order: int):
        self.folder, self.order = folder.rstrip("/"), order

    def _versions(self, spark: SparkSession) -> list[int]:
        jvm = spark._jvm
        where = jvm.org.apache.hadoop.fs.Path(self.folder)
        fs = where.getFileSystem(spark._jsc.hadoopConfiguration())
        if not fs.exists(where):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(where)]
        done = [int(m[1]) for x in names if (m := re.fullmatch(r"v=(\d+)", x)) and fs.exists(jvm.org.apache.hadoop.fs.Path(f"{self.folder}/{x}/n=1/_SUCCESS"))]
        return sorted(done)

    def table(self, spark: SparkSession, n: int, before: int | None = None) -> DataFrame:
        found = [v for v in self._versions(spark) if before is None or v < before]
        schema = ", ".join([*(f"{k} string" for k in keys(n)), "a long", "c long"])
        return spark.read.schema(schema).parquet(f"{self.folder}/v={found[-1]}/n={n}") if found else spark.createDataFrame([], schema)

    def update(self, sents: DataFrame, batch_id: int) -> None:
        """For foreachBatch: order N first, order 1 (whose presence ends a version) last."""
        spark = sents.sparkSession
        fresh = counting.windows(sents, self.order).groupBy(*keys(self.order)).agg(F.count("*").alias("c"))
        fresh = fresh.select(*keys(self.order), "c", F.lit(0).cast("long").alias("k"))
        for n in range(self.order, 0, -1):
            state = self.table(spark, n, batch_id)
            both = state.select(*keys(n), "a", "c", F.lit(0).cast("long").alias("k"), F.lit(0).cast("long").alias("dc"), F.lit(1).alias("old"))
            both = both.unionByName(fresh.select(*keys(n), F.lit(0).cast("long").alias("a"), F.lit(0).cast("long").alias("c"), "k", F.col("c").alias("dc"), F.lit(0).alias("old")))
            merged = both.groupBy(*keys(n)).agg(F.sum("a").alias("a"), F.sum("c").alias("c"), F.sum("k").alias("k"), F.sum("dc").alias("dc"), F.max("old").alias("old"))
            raw = F.col("c") + F.col("dc")
            a = raw if n == self.order else F.when(F.col(f"r{n}") == BEGIN, raw).otherwise(F.col("a") + F.col("k"))
            path = f"{self.folder}/v={batch_id}/n={n}"
            merged.select(*keys(n), a.alias("a"), raw.alias("c"), (F.col("old") == 0).alias("is_new"), "dc").write.mode("overwrite").parquet(path)
            if n > 1:
                rows = spark.read.parquet(path).where("dc > 0")
                fresh = rows.groupBy(*keys(n - 1)).agg(F.sum("dc").alias("c"), F.count_if("is_new").alias("k"))

    def adjusted(self, spark: SparkSession) -> dict[int, DataFrame]:
        return {n: self.table(spark, n) for n in range(1, self.order + 1)}

    def refresh(self, spark: SparkSession) -> NGramModel:
        """The model of what has been seen so far; discounts and sums change everywhere, so they are made anew."""
        return from_adjusted(self.adjusted(spark))

    def follow(self, sents: DataFrame, checkpoint: str):
        """Starts a query that reads all there is, batch by batch."""
        return sents.writeStream.foreachBatch(self.update).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def scored(stream: DataFrame, model: NGramModel) -> DataFrame:
    """Windows of a stream of sentences with p under a fixed model: stream-static joins."""
    own = counting.windows(stream, model.order, ["doc_id", "sent_no"])
    return score.windows(model.orders, own)
