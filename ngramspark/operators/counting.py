"""Padding and counting of word windows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..schemas import BEGIN, END, keys, marker


def pad(tokens: Column, order: int, begin=BEGIN, end=END) -> Column:
    """N - 1 begin markers in front, one end marker behind."""
    return F.concat(F.array_repeat(F.lit(begin), order - 1), tokens, F.array(F.lit(end))) if order > 1 else F.concat(tokens, F.array(F.lit(end)))


def windows(sents: DataFrame, order: int, carry: list[str] | None = None) -> DataFrame:
    """One row for each token and end marker: it and the order - 1 words before it, as r1 .. rN; ``carry``: columns to keep."""
    kind = sents.schema["tokens"].dataType
    p = pad(F.col("tokens"), order, marker(sents, BEGIN, "tokens"), marker(sents, END, "tokens")).cast(kind)
    padded = sents.select(*(carry or []), p.alias("p"), (F.size("tokens") + 1).alias("m"))
    columns = [F.slice("p", F.lit(order - k + 1), F.col("m")).alias(f"r{k}") for k in range(1, order + 1)]
    return padded.select(*(carry or []), F.inline(F.arrays_zip(*columns)))


def count_top(sents: DataFrame, order: int, layout: str = "combine", by: list[str] | None = None, partitions: int | None = None) -> DataFrame:
    """``r1 .. rN, c``: windows of the full length alone. ``layout``: ``combine`` counts before the exchange; ``suffix`` deals rows by their last words first, as ``adjust`` needs them, which moves equal windows one by one."""
    rows = windows(sents, order, by)
    key = [*(by or []), *keys(order)]
    if layout == "suffix" and order > 1:
        deal = [*(by or []), *keys(min(order, 3))]
        rows = rows.repartition(partitions, *deal) if partitions else rows.repartition(*deal)
    return rows.groupBy(*key).agg(F.count("*").alias("c"))


def count_all(sents: DataFrame, order: int, bos: str = "repeat") -> dict[int, DataFrame]:
    """Raw counts of every order, each counted directly. Lower orders start behind the markers that only longer windows need."""
    return {n: single_marker(windows(sents, n).groupBy(*keys(n)).agg(F.count("*").alias("c")), n, bos) for n in range(1, order + 1)}


def single_marker(df: DataFrame, n: int, bos: str) -> DataFrame:
    """With ``bos="single"``: without n-grams that begin with two markers."""
    if bos == "single" and n >= 2:
        begin = marker(df, BEGIN)
        return df.where(~((F.col(f"r{n}") == begin) & (F.col(f"r{n - 1}") == begin)))
    return df


def choose_layout(order: int) -> str:
    """Windows of sentences that are found again and again must combine before they move; ``suffix`` saves an exchange where there are none."""
    return "combine"
