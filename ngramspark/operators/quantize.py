"""Quantisation: a codebook trained in one pass, applied in a second.

Bins of equal width bound the error of every value, so that the few n-grams that make
up most of a text keep theirs; bins of equal mass spend most codes on the many that
are hardly ever asked for. A bin's value is the mean of what lies in it.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..schemas import UNKNOWN, keys, marker
from .trie import numbered

KINDS = ("lp", "lb")


def _logs(orders: Mapping[int, DataFrame]) -> DataFrame:
    rows = (df.select(F.lit(n).alias("n"), F.log10("p").alias("lp"), F.log10("b").alias("lb")) for n, df in orders.items())
    return reduce(lambda a, b: a.unionByName(b), rows)


@dataclass(frozen=True)
class Bins:
    """Bins of equal width from ``low`` on, or between ``bounds``."""

    low: float = 0.0
    width: float = 0.0
    number: int = 1
    bounds: tuple[float, ...] | None = None

    def code(self, value: Column) -> Column:
        """The bin of a value (null: none; minus infinity: the first)."""
        if self.bounds is not None:
            edges = F.array(*(F.lit(x) for x in self.bounds)).cast("array<double>")
            return F.when(value.isNotNull(), F.size(F.filter(edges, lambda x: x < value)))
        at = F.floor((value - F.lit(self.low)) / F.lit(self.width)).cast("int") if self.width else F.lit(0)
        return F.when(value == float("-inf"), F.lit(0)).when(value.isNotNull(), F.greatest(F.lit(0), F.least(at, F.lit(self.number - 1))))


def train(orders: Mapping[int, DataFrame], bits: int, method: str = "width") -> dict[int, dict[str, Bins]]:
    """The bins of log10 p and log10 b of each order, of equal ``width`` or equal ``mass`` (approximate percentiles). One pass over all orders; at most 2 ** bits numbers of each kind reach the driver."""
    logs = _logs(orders)
    if method == "width":
        # a backoff of zero has no logarithm; it shares the first bin
        finite = {k: F.when(F.col(k) > float("-inf"), F.col(k)) for k in KINDS}
        rows = logs.groupBy("n").agg(*(f(finite[k]).alias(f"{k}_{name}") for k in KINDS for name, f in (("low", F.min), ("high", F.max)))).collect()
        return {r["n"]: {k: Bins(r[f"{k}_low"], (r[f"{k}_high"] - r[f"{k}_low"]) / 2**bits, 2**bits) if r[f"{k}_low"] is not None else Bins() for k in KINDS} for r in rows}
    shares = [float(x) for x in np.linspace(0, 1, 2**bits + 1)[1:-1]]
    rows = logs.groupBy("n").agg(*(F.percentile_approx(k, shares, 20 * 2**bits).alias(k) for k in KINDS)).collect()
    return {r["n"]: {k: Bins(bounds=tuple(sorted(set(r[k] or ())))) for k in KINDS} for r in rows}


def apply(orders: Mapping[int, DataFrame], edges: Mapping[int, Mapping[str, Bins]]) -> tuple[dict[int, DataFrame], DataFrame]:
    """Tables ``r1 .. rn, p_code, b_code``, and the codebook ``n, kind, code, centre, n_values``. The unknown word's probability is one value for many words, so that the book has it by itself, as code -1."""
    coded, book = {}, None
    for n, df in orders.items():
        alone = F.col("r1") == marker(df, UNKNOWN) if n == 1 else F.lit(False)
        rows = df.select(*keys(n), F.log10("p").alias("lp"), F.log10("b").alias("lb"))
        rows = rows.withColumn("p_code", F.when(alone, F.lit(-1)).otherwise(edges[n]["lp"].code(F.col("lp")))).withColumn("b_code", edges[n]["lb"].code(F.col("lb")))
        for kind, value in (("p", "lp"), ("b", "lb")):
            part = rows.where(F.col(value).isNotNull()).groupBy(F.col(f"{kind}_code").alias("code")).agg(F.avg(F.when(F.col(value) > float("-inf"), F.col(value))).alias("centre"), F.count("*").alias("n_values")).select(F.lit(n).alias("n"), F.lit(kind).alias("kind"), "code", "centre", "n_values")
            book = part if book is None else book.unionByName(part)
        coded[n] = rows.drop("lp", "lb")
    return coded, book


def decode(coded: Mapping[int, DataFrame], book: DataFrame) -> dict[int, DataFrame]:
    """Tables r1 .. rn, p, b from codes; the codebook has 2 ** (bits + 1) rows an order and is broadcast."""
    out = {}
    for n, df in coded.items():
        for kind in ("p", "b"):
            own = F.broadcast(book.where((F.col("n") == n) & (F.col("kind") == kind)).select(F.col("code").alias(f"{kind}_code"), F.pow(F.lit(10.0), "centre").alias(kind)))
            df = df.join(own, f"{kind}_code", "left")
        out[n] = df.select(*keys(n), "p", "b")
    return out


def tiles(rows: DataFrame, number: int, by: list[str]) -> DataFrame:
    """The rows with ``tile``, 1 to ``number``: tiles of equal size in the order of some columns, by places in it; ranges are sorted apart."""
    total = rows.count()
    big, size = total % number, total // number
    placed = numbered(rows, by)
    at = F.col("node")
    edge = big * (size + 1)
    tile = F.when(at < edge, F.floor(at / (size + 1))).otherwise(big + F.floor((at - edge) / max(1, size)))
    return placed.select(*rows.columns, (tile + 1).cast("int").alias("tile"))
