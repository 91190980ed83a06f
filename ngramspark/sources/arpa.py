"""The standard text format of n-gram models, as files and as a data source ``arpa``."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..plans.estimate import NGramModel
from ..schemas import UNKNOWN, keys

SCHEMA = "n int, gram string, log10_p double, log10_b double"


def lines(model: NGramModel, digits: int = 7) -> DataFrame:
    """``n, at, line``: headers, entries and end line; ``at`` orders a section."""
    spark = next(iter(model.orders.values())).sparkSession
    counts = {n: df.count() for n, df in model.orders.items()}
    head = ["\\data\\", *(f"ngram {n}={k}" for n, k in counts.items())]
    rows = [(0, f"{i:03d}", x) for i, x in enumerate(head)]
    rows += [(n, "", f"\n\\{n}-grams:") for n in model.orders]
    rows += [(model.order + 1, "", "\n\\end\\")]
    frame = spark.createDataFrame(rows, "n int, at string, line string")
    text = lambda c: F.format_string(f"%.{digits}f", c)
    long = model.long()
    own = long.select("n", F.concat(F.lit(" "), "gram").alias("at"), F.concat_ws("\t", text(F.col("log10_p")), "gram", F.when(F.col("log10_b").isNotNull(), text(F.col("log10_b")))).alias("line"))
    return frame.unionByName(own)


def write(model: NGramModel, path: str, digits: int = 7) -> None:
    """Text files in order, one for each range of rows: read in the order of their names they are the whole file."""
    lines(model, digits).repartitionByRange("n", "at").sortWithinPartitions("n", "at").select("line").write.text(path)


def parse(text: DataFrame) -> DataFrame:
    """``n, gram, log10_p, log10_b`` of lines (column ``value``); an entry's length follows from its words."""
    parts = F.split("value", "\t")
    rows = text.where(F.col("value").rlike(r"^-?[0-9.]+\t")).select(parts.alias("x"))
    return rows.select(F.size(F.split(F.get("x", F.lit(1)), " ")).alias("n"), F.get("x", F.lit(1)).alias("gram"), F.get("x", F.lit(0)).cast("double").alias("log10_p"), F.get("x", F.lit(2)).cast("double").alias("log10_b"))


def read(spark: SparkSession, path: str) -> NGramModel:
    """A model from files of ``write`` or of other tools."""
    return from_long(parse(spark.read.text(path)))


def from_long(long: DataFrame) -> NGramModel:
    order = long.agg(F.max("n")).first()[0]
    orders = {}
    for n in range(1, order + 1):
        words = F.reverse(F.split("gram", " "))
        p = F.when(F.col("log10_p") > -99, F.pow(F.lit(10.0), "log10_p"))
        orders[n] = long.where(F.col("n") == n).select(*(F.get(words, F.lit(k)).alias(c) for k, c in enumerate(keys(n))), p.alias("p"), F.pow(F.lit(10.0), "log10_b").alias("b"))
    empty = long.sparkSession.createDataFrame([], "n int")
    unk = orders[1].where(F.col("r1") == UNKNOWN).select("p").first()
    types = orders[1].where("p IS NOT NULL").count()
    return NGramModel(orders, empty, empty, types, (unk["p"] if unk else 0.0) * types)


class _Lines(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        import glob
        import os

        files = sorted(glob.glob(os.path.join(self.path, "part-*"))) if os.path.isdir(self.path) else [self.path]
        return [InputPartition(f) for f in files]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        with open(partition.value, encoding="utf-8") as f:
            for line in f:
                x = line.rstrip("\n").split("\t")
                if len(x) >= 2 and x[0].lstrip("-")[:1].isdigit():
                    yield (x[1].count(" ") + 1, x[1], float(x[0]), float(x[2]) if len(x) > 2 else None)


class ArpaDataSource(DataSource):
    """``spark.read.format("arpa").load(path)`` for files that every executor can open; ``read`` takes any path that Spark reads."""

    @classmethod
    def name(cls) -> str:
        return "arpa"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Lines(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ArpaDataSource)
