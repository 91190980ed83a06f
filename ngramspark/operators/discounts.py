"""Counts of counts, closed-form discounts, and what to do where they are undefined."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Discounts of an order whose statistics allow none.
FALLBACK = (0.5, 1.0, 1.5)


def count_of_counts(adjusted: Mapping[int, DataFrame], by: list[str] | None = None, column: str = "a") -> DataFrame:
    """``n, t1 .. t4``: n-grams of length n with the count 1 .. 4. One row an order crosses the exchange."""
    out = None
    for n, df in adjusted.items():
        one = df.groupBy(*by) if by else df
        row = one.agg(*(F.count_if(F.col(column) == k).alias(f"t{k}") for k in range(1, 5))).select(*(by or []), F.lit(n).alias("n"), "t1", "t2", "t3", "t4")
        out = row if out is None else out.unionByName(row)
    return out


def closed_form(coc: DataFrame, degenerate: str = "fallback", fallback: tuple[float, float, float] = FALLBACK) -> DataFrame:
    """``n, d1, d2, d3, used_fallback``; an order with a discount that is undefined or outside 0 .. k takes the fallback, or none with ``degenerate="error"``."""
    y = F.try_divide(F.col("t1").cast("double"), (F.col("t1") + 2 * F.col("t2")).cast("double"))
    raw = [F.lit(float(k)) - (k + 1) * y * F.try_divide(F.col(f"t{k + 1}").cast("double"), F.col(f"t{k}").cast("double")) for k in (1, 2, 3)]
    df = coc.select("*", *(r.alias(f"x{k}") for k, r in zip((1, 2, 3), raw, strict=True)))
    fine = F.lit(True)
    for k in (1, 2, 3):
        fine = fine & F.coalesce(F.col(f"x{k}").between(0.0, float(k)), F.lit(False))
    rest = [c for c in coc.columns if c not in ("t1", "t2", "t3", "t4")]
    if degenerate == "error":
        bad = F.raise_error(F.concat(F.lit("no discounts for order "), F.col("n").cast("string"))).cast("double")
        return df.select(*rest, *(F.when(fine, F.col(f"x{k}")).otherwise(bad).alias(f"d{k}") for k in (1, 2, 3)), F.lit(False).alias("used_fallback"))
    return df.select(*rest, *(F.when(fine, F.col(f"x{k}")).otherwise(F.lit(v)).alias(f"d{k}") for k, v in zip((1, 2, 3), fallback, strict=True)), (~fine).alias("used_fallback"))


def discount(a: Column, d: tuple[float, float, float]) -> Column:
    """The discount of a count: none of 0, one for 1, 2, and 3 or more."""
    return F.when(a == 0, F.lit(0.0)).when(a == 1, F.lit(d[0])).when(a == 2, F.lit(d[1])).otherwise(F.lit(d[2]))
