"""Probabilities of all orders from discounted ones, shortest first."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schemas import UNKNOWN, context, keys, marker, suffix


@dataclass(frozen=True)
class Uniform:
    """Where the recursion ends: mass of the empty context, and words to share it."""

    b_empty: float
    vocabulary: int


def unigrams(pseudo: DataFrame, end: Uniform, unk: str = "interpolate", threshold: float = 3e-6, interpolate: bool = True) -> DataFrame:
    """``r1, p`` with the unknown word. ``unk``: ``interpolate`` shares the empty context's mass among all words; ``concentrate`` gives it to the unknown word if its share would be under the threshold; ``always`` does so in any case."""
    share = end.b_empty / end.vocabulary
    gather = not interpolate or unk == "always" or (unk == "concentrate" and share < threshold)
    known = pseudo.select("r1", (F.col("u") + F.lit(0.0 if gather else share)).alias("p"))
    return known.unionByName(pseudo.sparkSession.createDataFrame([(marker(pseudo, UNKNOWN), end.b_empty if gather else share)], f"r1 {pseudo.schema['r1'].dataType.simpleString()}, p double"))


def step(pseudo: DataFrame, lower: DataFrame, n: int, interpolate: bool = True) -> DataFrame:
    """``r1 .. rn, p`` from the discounted rows of order n and the probabilities of order n - 1; the join is on the suffix key, by which both sides may be dealt already."""
    if not interpolate:
        return pseudo.select(*keys(n), F.col("u").alias("p"))
    return pseudo.join(lower.select(*suffix(n), F.col("p").alias("p_low")), suffix(n)).select(*keys(n), (F.col("u") + F.col("b_ctx") * F.col("p_low")).alias("p"))


def rescaled(stats: DataFrame, pseudo: DataFrame, lower: DataFrame, n: int) -> DataFrame:
    """Context sums of a model without interpolation: the freed mass divided by what shorter contexts give to the words not seen."""
    seen = pseudo.join(lower.select(*suffix(n), F.col("p").alias("p_low")), suffix(n)).groupBy(*context(n)).agg(F.sum("p_low").alias("covered"))
    return stats.join(seen, context(n)).withColumn("b", F.coalesce(F.try_divide(F.col("b"), 1 - F.col("covered")), F.lit(0.0))).drop("covered")


def with_backoff(p: DataFrame, stats: DataFrame | None, n: int) -> DataFrame:
    """``r1 .. rn, p, b``: probabilities joined to the backoffs of the same n-grams as contexts of order n + 1. No context: b is null. Only a context (all markers): p is null."""
    if stats is None:
        return p.withColumn("b", F.lit(None).cast("double"))
    b = stats.select(*(F.col(f"r{k + 1}").alias(f"r{k}") for k in range(1, n + 1)), "b")
    return p.join(b, keys(n), "full_outer").select(*keys(n), "p", "b")
