"""Corpora, count files and models as files."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import quantize, trie
from ..plans.estimate import NGramModel
from ..schemas import keys


def read_text(spark: SparkSession, path: str, whole: bool = False) -> DataFrame:
    """``doc_id, text``: one document a line, or a file."""
    return spark.read.text(path, wholetext=whole).select(F.monotonically_increasing_id().alias("doc_id"), F.col("value").alias("text"))


def read_json(spark: SparkSession, path: str, schema: str = "doc_id long, text string") -> DataFrame:
    """JSON lines of a known schema; lines that don't parse have a ``_corrupt`` column."""
    return spark.read.schema(f"{schema}, _corrupt string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt").json(path)


def read_grams_csv(spark: SparkSession, path: str) -> DataFrame:
    """``gram, c`` of a tab-separated list."""
    return spark.read.schema("gram string, c long").option("sep", "\t").csv(path)


def save_counts(top: DataFrame, path: str, order: int) -> None:
    """Top counts, dealt and sorted by their last words: estimation can start from them."""
    deal = keys(order)[:2]
    top.repartition(*deal).sortWithinPartitions(*keys(order)).write.option("compression", "zstd").parquet(path)


def load_counts(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def save_model(model: NGramModel, path: str, storage: str = "float64") -> None:
    """One folder an order in suffix order, discounts, and a manifest. ``storage``: float64, float32, or q and a number of bits (codes and a codebook)."""
    spark = next(iter(model.orders.values())).sparkSession
    orders, book = model.orders, None
    if storage.startswith("q"):
        orders, book = quantize.apply(model.orders, quantize.train(model.orders, int(storage[1:])))
        book.write.parquet(f"{path}/codebook")
    for n, df in orders.items():
        if storage == "float32":
            df = df.select(*keys(n), F.col("p").cast("float").alias("p"), F.col("b").cast("float").alias("b"))
        df.repartitionByRange(*keys(n)).sortWithinPartitions(*keys(n)).write.option("compression", "zstd").parquet(f"{path}/n={n}")
    model.discounts.write.parquet(f"{path}/discounts")
    model.counts_of_counts.write.parquet(f"{path}/counts_of_counts")
    manifest = {"order": model.order, "vocab_size": model.vocab_size, "b_empty": model.b_empty, "storage": storage, "options": model.options}
    spark.createDataFrame([(json.dumps(manifest),)], "value string").coalesce(1).write.text(f"{path}/manifest")
    model.orders[1].where("p IS NOT NULL").select("r1").write.text(f"{path}/vocabulary")


def load_model(spark: SparkSession, path: str) -> NGramModel:
    m = json.loads(spark.read.text(f"{path}/manifest").first()["value"])
    orders = {n: spark.read.parquet(f"{path}/n={n}") for n in range(1, m["order"] + 1)}
    if m["storage"].startswith("q"):
        orders = quantize.decode(orders, spark.read.parquet(f"{path}/codebook"))
    elif m["storage"] == "float32":
        orders = {n: df.select(*keys(n), F.col("p").cast("double"), F.col("b").cast("double")) for n, df in orders.items()}
    return NGramModel(orders, spark.read.parquet(f"{path}/discounts"), spark.read.parquet(f"{path}/counts_of_counts"), m["vocab_size"], m["b_empty"], m["options"])


def shard(model: NGramModel, name: str, buckets: int = 64) -> None:
    """Tables bucketed by the last two words: scoring joins bucket to bucket, without an exchange of the model."""
    for n, df in model.orders.items():
        df.write.mode("overwrite").bucketBy(buckets, *keys(n)[:2]).sortBy(*keys(n)[:2]).saveAsTable(f"{name}_{n}")


def sharded(spark: SparkSession, name: str, order: int) -> dict[int, DataFrame]:
    """The orders of a model that ``shard`` wrote, for ``score.windows``."""
    return {n: spark.table(f"{name}_{n}") for n in range(1, order + 1)}


def save_trie(model: NGramModel, path: str) -> None:
    """A folder for each order of the reversed trie, nodes in order."""
    for n, df in trie.build(model.orders).items():
        df.repartitionByRange("node").sortWithinPartitions("node").write.option("compression", "zstd").parquet(f"{path}/n={n}")


def load_trie(spark: SparkSession, path: str, order: int) -> dict[int, DataFrame]:
    return {n: spark.read.parquet(f"{path}/n={n}") for n in range(1, order + 1)}


def from_trie(nodes: dict[int, DataFrame]) -> dict[int, DataFrame]:
    """Tables r1 .. rn, p, b of a trie: each node's words are its parent's and its own."""
    out, known = {}, None
    for n in sorted(nodes):
        rows = nodes[n].select("node", "parent", F.col("word").alias(f"r{n}"), "p", "b")
        if known is not None:
            rows = rows.join(known, F.col("parent") == F.col("of"))
        known = rows.select(F.col("node").alias("of"), *keys(n))
        out[n] = rows.select(*keys(n), "p", "b")
    return out


def save_backoffs(model: NGramModel, path: str) -> None:
    """Backoffs alone, 4 bytes each, with the n-grams that they belong to: rows have no places here that could tell."""
    for n, df in model.orders.items():
        df.where("b IS NOT NULL").select(*keys(n), F.col("b").cast("float")).repartitionByRange(*keys(n)).sortWithinPartitions(*keys(n)).write.option("compression", "zstd").parquet(f"{path}/n={n}")
