"""One value for each n-gram: backoffs folded into probabilities, totals of sentences unchanged."""

from __future__ import annotations

from collections.abc import Mapping
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schemas import BEGIN, keys, marker


def _factors(df: DataFrame, orders: Mapping[int, DataFrame], n: int, first: int, name: str) -> DataFrame:
    """The frame with the product of the backoffs of its suffixes: those of r(first) .. r(first + j - 1), j = 1 .. n."""
    columns = []
    for j in range(1, n + 1):
        b = orders[j].where("b IS NOT NULL").select(*(F.col(f"r{k}").alias(f"r{k + first - 1}") for k in range(1, j + 1)), F.col("b").alias(f"{name}{j}"))
        df = df.join(b, [f"r{k + first - 1}" for k in range(1, j + 1)], "left")
        columns.append(f"{name}{j}")
    product = reduce(lambda x, y: x * y, (F.coalesce(c, F.lit(1.0)) for c in columns), F.lit(1.0))
    return df.withColumn(name, product).drop(*columns)


def to_single(orders: Mapping[int, DataFrame]) -> dict[int, DataFrame]:
    """``r1 .. rn, q``: p times the backoffs of the n-gram's own suffixes, divided by those of its context's."""
    top = max(orders)
    out = {}
    for n, df in orders.items():
        rows = _factors(df.where("p IS NOT NULL").select(*keys(n), "p"), orders, min(n, top - 1), 1, "own")
        rows = _factors(rows, orders, n - 1, 2, "before")
        out[n] = rows.select(*keys(n), (F.col("p") * F.col("own") / F.col("before")).alias("q"))
    return out


def windows(single: Mapping[int, DataFrame], rows: DataFrame, unknown: float) -> DataFrame:
    """The rows with q of the longest n-gram known; no backoff is looked up."""
    out = rows.join(single[1].withColumnRenamed("q", "q1"), "r1", "left").withColumn("q", F.coalesce("q1", F.lit(unknown))).drop("q1")
    for n in range(2, max(single) + 1):
        out = out.join(single[n].withColumnRenamed("q", "qn"), keys(n), "left").withColumn("q", F.coalesce("qn", "q")).drop("qn")
    return out


def begin_factor(orders: Mapping[int, DataFrame]) -> float:
    """By what the collapsed total of a sentence must be multiplied: the backoffs of the markers in front, which its first words divide by."""
    out = 1.0
    for n in range(1, max(orders)):
        row = orders[n].where(reduce(lambda x, y: x & y, (F.col(k) == marker(orders[n], BEGIN) for k in keys(n)))).select("b").first()
        out *= row["b"] if row and row["b"] is not None else 1.0
    return out
