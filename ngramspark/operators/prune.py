"""Pruning: which n-grams a model keeps. Statistics and sums come from all of them."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schemas import context, keys


def kept(adjusted: Mapping[int, DataFrame], thresholds: Mapping[int, int], on: str = "c") -> dict[int, DataFrame]:
    """Tables with a flag ``kept``: a count above the order's threshold, or a longer kept n-gram has it as suffix or context. Unigrams are all kept."""
    top = max(adjusted)
    out: dict[int, DataFrame] = {}
    for n in range(top, 0, -1):
        own = (F.col(on) > thresholds.get(n, 0)) if n > 1 else F.lit(True)
        if n == top:
            out[n] = adjusted[n].withColumn("kept", own)
            continue
        longer = out[n + 1].where("kept")
        needed = longer.select(*keys(n)).unionByName(longer.select(*(F.col(c).alias(k) for c, k in zip(context(n + 1), keys(n), strict=True)))).distinct().withColumn("needed", F.lit(True))
        out[n] = adjusted[n].join(needed, keys(n), "left").withColumn("kept", own | F.coalesce("needed", F.lit(False))).drop("needed")
    return out


def freed(stats: DataFrame, flagged: DataFrame, n: int, discounted) -> DataFrame:
    """Context sums whose backoff also has the mass of dropped n-grams."""
    gone = flagged.where("NOT kept").groupBy(*context(n)).agg(F.sum(F.col("a") - discounted).alias("mass"))
    return stats.join(gone, context(n), "left").withColumn("b", F.col("b") + F.coalesce("mass", F.lit(0.0)) / F.col("s")).drop("mass")
