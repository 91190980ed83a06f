"""Sums by context, backoffs, discounted probabilities."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schemas import context, keys
from .discounts import discount

Discounts = tuple[float, float, float]


def sums():
    a = F.col("a")
    return [F.sum("a").alias("s"), F.count_if(a == 1).alias("m1"), F.count_if(a == 2).alias("m2"), F.count_if(a >= 3).alias("m3")]


def backoff(d: Discounts):
    """The mass that discounting takes from a context, from whole numbers by one division."""
    return (F.lit(d[0]) * F.col("m1") + F.lit(d[1]) * F.col("m2") + F.lit(d[2]) * F.col("m3")) / F.col("s")


def context_stats(adjusted: DataFrame, n: int, d: Discounts) -> DataFrame:
    """``r2 .. rn, s, m1, m2, m3, b`` of every context; partial sums alone are exchanged. For n = 1: one row for the empty context."""
    rows = adjusted.groupBy(*context(n)).agg(*sums()) if n > 1 else adjusted.agg(*sums())
    return rows.withColumn("b", backoff(d))


def pseudo(adjusted: DataFrame, n: int, d: Discounts, stats: DataFrame | None = None, method: str = "join") -> DataFrame:
    """``r1 .. rn, u, b_ctx``. ``join``: sums computed ahead are joined to the rows; ``window``: one pass over each context's rows, which the window buffers."""
    if method == "window" and n > 1:
        w = Window.partitionBy(*context(n))
        a = F.col("a")
        rows = adjusted.select(*keys(n), "a", F.sum("a").over(w).alias("s"), *(F.sum(F.when(c, 1).otherwise(0)).over(w).alias(f"m{i}") for i, c in ((1, a == 1), (2, a == 2), (3, a >= 3))))
        rows = rows.withColumn("b", backoff(d))
    else:
        stats = context_stats(adjusted, n, d) if stats is None else stats
        rows = adjusted.join(stats, context(n)) if n > 1 else adjusted.crossJoin(F.broadcast(stats))  # one row
    return rows.select(*keys(n), ((F.col("a") - discount(F.col("a"), d)) / F.col("s")).alias("u"), F.col("b").alias("b_ctx"))
