"""The large model as one more feature of a ranker: candidates, scores, weights, choice."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.asked import combined
from ..plans.measure import bleu, bleu_value
from ..plans.staging import keep
from . import score


def candidates(sents: DataFrame, k: int = 6, kind: str = "swap", frequent: list[str] | None = None) -> DataFrame:
    """``id, k, ref, hyp``: each sentence (k = 0) and k - 1 versions with one fault more each: two neighbours swapped, or with ``kind="replace"`` a word replaced by a frequent one. Faults stand at places that follow from id and k. Sentences of one word, which have no neighbours to swap, are left out."""
    rows = sents.select(F.concat_ws("-", "doc_id", "sent_no").alias("id"), F.col("tokens").alias("ref"))
    rows = rows.where(F.size("ref") >= 2).select("*", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("k"))
    place = (F.pmod(F.crc32(F.concat_ws(":", "id", "k")), F.size("ref") - 1) + 1).cast("int")
    if kind == "swap":
        faulty = F.concat(F.slice("ref", F.lit(1), place - 1), F.slice("ref", place + 1, F.lit(1)), F.slice("ref", place, F.lit(1)), F.slice("ref", place + 2, F.size("ref")))
    else:
        words = F.array(*(F.lit(w) for w in frequent or ["the"]))
        word = F.get(words, F.pmod(F.crc32(F.concat_ws(":", "k", "id")), F.lit(len(frequent or [1]))).cast("int"))
        faulty = F.concat(F.slice("ref", F.lit(1), place - 1), F.array(word), F.slice("ref", place + 1, F.size("ref")))
    return rows.select("id", "k", "ref", F.when(F.col("k") == 0, F.col("ref")).otherwise(faulty).alias("hyp"))


def features(rows: DataFrame, models: dict[str, dict]) -> DataFrame:
    """The candidates with log10 probabilities under each model (``models``: name to its orders)."""
    for name, orders in models.items():
        own = rows.select(F.col("id").alias("doc_id"), F.col("k").alias("sent_no"), F.col("hyp").alias("tokens"))
        lp = score.sentences(orders, own).select(F.col("doc_id").alias("id"), F.col("sent_no").alias("k"), F.col("log10_p").alias(name))
        rows = rows.join(lp, ["id", "k"])
    return rows


def best(rows: DataFrame, weights: dict[str, float]) -> DataFrame:
    """The candidate of the greatest weighted score for each id; ties go to the greatest text, so that none knows the number of faults."""
    total = sum((F.col(n) * w for n, w in weights.items()), F.lit(0.0))
    return rows.groupBy("id").agg(F.max_by(F.struct("k", "ref", "hyp"), F.struct(total.alias("total"), F.array_join("hyp", " ").alias("text"))).alias("x")).select("id", "x.k", "x.ref", "x.hyp")


def tune(rows: DataFrame, names: list[str], grid: list[tuple[float, ...]]) -> dict[str, float]:
    """The weights of the grid that give the best BLEU; the grid is a handful of rows, so that all are tried in one pass."""
    spark = rows.sparkSession
    points = spark.createDataFrame([(i, *g) for i, g in enumerate(grid)], ", ".join(["g int", *(f"w_{n} double" for n in names)]))
    total = sum((F.col(n) * F.col(f"w_{n}") for n in names), F.lit(0.0))
    tried = rows.crossJoin(F.broadcast(points)).groupBy("g", "id").agg(F.max_by(F.struct("ref", "hyp"), F.struct(total.alias("total"), F.array_join("hyp", " ").alias("text"))).alias("x")).select("g", "id", "x.ref", "x.hyp")
    won = bleu(tried, ["g"]).orderBy(F.desc("bleu"), "g").first()
    return dict(zip(names, grid[won["g"] if won else 0], strict=True))


def tune_by_pairs(rows: DataFrame, names: list[str], steps: int = 40, rate: float = 1.0) -> dict[str, float]:
    """Weights by which better candidates of a sentence score above worse ones: logistic regression on differences of features between each candidate and the next one by faults (k), k the fewer the better. Each step is one aggregation; the weights are a handful of numbers."""
    w = Window.partitionBy("id").orderBy("k")
    pairs = rows.select("id", "k", *names, *(F.lead(n).over(w).alias(f"next_{n}") for n in names)).where(F.col(f"next_{names[0]}").isNotNull())
    diffs = keep(pairs.select(*((F.col(n) - F.col(f"next_{n}")).alias(n) for n in names)))
    scale = diffs.agg(*(F.coalesce(F.stddev(n), F.lit(1.0)).alias(n) for n in names)).first()
    scale = {n: scale[n] or 1.0 for n in names}
    weights = dict.fromkeys(names, 0.0)
    for _ in range(steps):
        total = sum((F.col(n) * F.lit(weights[n] / scale[n]) for n in names), F.lit(0.0))
        miss = 1 / (1 + F.exp(total))
        slope = diffs.agg(*(F.avg(miss * F.col(n) / F.lit(scale[n])).alias(n) for n in names)).first()
        weights = {n: weights[n] + rate * (slope[n] or 0.0) for n in names}
    return {n: weights[n] / scale[n] for n in names}


#: What BLEU sums of a pair.
STATS = [*(f"m{n}" for n in range(1, 5)), *(f"c{n}" for n in range(1, 5)), "hyp_len", "ref_len"]


def with_stats(rows: DataFrame) -> DataFrame:
    """The candidates with what BLEU sums of each (``STATS``), so that no choice among them needs their n-grams again."""
    columns = rows.columns
    low = lambda c: F.transform(c, lambda t: F.xxhash64(F.lower(t))).alias(f"{c}_hashes")

    def grams(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        word, size = column.flatten().to_numpy().view(np.uint64), np.diff(column.offsets.to_numpy())
        row = np.repeat(np.arange(len(size)), size)
        left = np.repeat(np.cumsum(size), size) - np.arange(len(word))  # words from here to the end of the text
        h = word
        for n in range(1, 5):
            if n > 1:
                after = np.zeros(len(word), np.uint64)
                after[: max(0, len(word) - n + 1)] = word[n - 1 :]
                h = (h ^ (h >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15) + after
            yield row[left >= n], h[left >= n]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hyp, ref = batch.column("hyp_hashes"), batch.column("ref_hashes")
            matched, made = [], []
            for (r, h), (r2, h2) in zip(grams(hyp), grams(ref), strict=True):
                (row, _), times = combined([np.append(r, r2).astype(np.uint32), np.append(h, h2)], np.append(np.full(len(r), 1), np.full(len(r2), 1 << 32)))
                matched.append(np.bincount(row, weights=np.minimum(times & 0xFFFFFFFF, times >> 32), minlength=batch.num_rows))
                made.append(np.bincount(r, minlength=batch.num_rows))
            lengths = [np.diff(x.offsets.to_numpy()) for x in (hyp, ref)]
            own = [batch.column(c) for c in columns]
            yield pa.RecordBatch.from_arrays([*own, *(pa.array(x.astype(np.int64)) for x in (*matched, *made, *lengths))], names=[*columns, *STATS])

    schema = T.StructType([*rows.schema.fields, *(T.StructField(name, T.LongType()) for name in STATS)])
    return rows.select("*", low("hyp"), low("ref")).mapInArrow(run, schema)


def weighted(weights: dict[str, float]) -> Column:
    """The order in which ``best`` puts candidates."""
    total = sum((F.col(n) * w for n, w in weights.items()), F.lit(0.0))
    return F.struct(total.alias("total"), F.array_join("hyp", " ").alias("text"))


def bleu_of_choices(rows: DataFrame, choices: dict[str, Column]) -> dict[str, float]:
    """For each choice BLEU of the candidates (with ``STATS``) that are greatest by it among those of their id; all are made in one pass."""
    picks = rows.groupBy("id").agg(*(F.max_by(F.struct(*STATS), by).alias(name) for name, by in choices.items()))
    sums = picks.agg(*(F.sum(F.col(name)[c]).alias(f"{name}_{c}") for name in choices for c in STATS))
    out = sums.select(F.inline(F.array(*(F.struct(F.lit(name).alias("name"), *(F.col(f"{name}_{c}").alias(c) for c in STATS)) for name in choices))))
    return {r["name"]: r["bleu"] for r in out.select("name", bleu_value().alias("bleu")).collect()}
