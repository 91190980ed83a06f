"""Adjusted counts: raw for the top order and behind a begin marker, else the number of distinct words before."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schemas import BEGIN, keys, marker
from .counting import single_marker


def shorter(longer: DataFrame, n: int, by: list[str] | None = None) -> DataFrame:
    """``r1 .. rn, a, c`` from the table of order n + 1, whose rows are distinct."""
    by = by or []
    rows = longer.groupBy(*by, *keys(n)).agg(F.count("*").alias("k"), F.sum("c").alias("c"))
    return rows.select(*by, *keys(n), F.when(F.col(f"r{n}") == marker(longer, BEGIN), F.col("c")).otherwise(F.col("k")).alias("a"), "c")


def adjusted_counts(top: DataFrame, order: int, method: str = "cascade", bos: str = "repeat", by: list[str] | None = None) -> dict[int, DataFrame]:
    """Tables ``r1 .. rn, a, c`` for n = 1 .. N from the counts of order N.

    ``cascade``: order n from order n + 1, whose rows are distinct already. ``distinct``:
    each order from the top by counting distinct words. ``scan``: sorted by suffix, each
    row that differs from the one above in its first n + 1 columns adds one to its n-gram.
    """
    by = by or []
    out = {order: top.select(*by, *keys(order), F.col("c").alias("a"), "c")}
    for n in range(order - 1, 0, -1):
        if method == "cascade":
            out[n] = shorter(out[n + 1], n, by)
            continue
        if method == "distinct":
            rows = top.groupBy(*by, *keys(n)).agg(F.count_distinct(f"r{n + 1}").alias("k"), F.sum("c").alias("c"))
        elif method == "scan":
            w = Window.partitionBy(*by, *keys(min(n, 2))).orderBy(*keys(order))
            above = [F.lag(k).over(w).alias(f"above_{k}") for k in keys(n + 1)]
            new = ~F.lit(True)
            for k in keys(n + 1):
                new = new | ~F.col(k).eqNullSafe(F.col(f"above_{k}"))
            rows = top.select(*by, *keys(order), "c", *above).groupBy(*by, *keys(n)).agg(F.count_if(new).alias("k"), F.sum("c").alias("c"))
        else:
            raise ValueError(f"unknown method: {method}")
        out[n] = rows.select(*by, *keys(n), F.when(F.col(f"r{n}") == marker(top, BEGIN), F.col("c")).otherwise(F.col("k")).alias("a"), "c")
    return {n: single_marker(out[n], n, bos) for n in range(1, order + 1)}
