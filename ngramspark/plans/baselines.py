"""Other estimators that the method is compared with, on the same tables.

Stand-ins are marked: of the approximate toolkit and of the inner stages of the
five-job chain only outlines are known.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterable, Mapping
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import adjust, counting, discounts, normalize
from ..operators.interpolate import Uniform, step, unigrams, with_backoff
from ..schemas import BEGIN, END, UNKNOWN, context, keys
from .estimate import NGramModel, estimate, from_adjusted
from .staging import keep


# five-job chain -------------------------------------------------------------


def staged(sents: DataFrame, order: int = 5) -> NGramModel:
    """Five jobs, each written to the shared folder and read by the next: counts, adjusted counts, context sums, discounted rows, probabilities (stand-in for the inner stages). Same numbers, more copies."""
    spark = sents.sparkSession
    top = keep(counting.count_top(sents, order))
    adjusted = {order: top.select(*keys(order), F.col("c").alias("a"), "c")}
    for n in range(order - 1, 0, -1):
        adjusted[n] = keep(adjust.shorter(adjusted[n + 1], n))
    coc = spark.createDataFrame(discounts.count_of_counts(adjusted).collect(), "n int, t1 long, t2 long, t3 long, t4 long")
    table = discounts.closed_form(coc)
    d = {r["n"]: (r["d1"], r["d2"], r["d3"]) for r in table.collect()}
    stats = {n: keep(normalize.context_stats(adjusted[n], n, d[n])) for n in range(1, order + 1)}
    pseudo = {n: keep(normalize.pseudo(adjusted[n], n, d[n], stats[n])) for n in range(1, order + 1)}
    b_empty, types = stats[1].first()["b"], adjusted[1].count()
    p = {1: keep(unigrams(pseudo[1], Uniform(b_empty, types + 1)))}
    for n in range(2, order + 1):
        p[n] = keep(step(pseudo[n], p[n - 1], n))
    return NGramModel({n: with_backoff(p[n], stats.get(n + 1), n) for n in p}, table, coc, types + 1, b_empty, {"stages": 5})


# approximate toolkit ----------------------------------------------------------


def shift_beta(sents: DataFrame, order: int = 3, kinds: str = "three") -> NGramModel:
    """Raw counts at all orders in place of adjusted ones (stand-in), with three discounts or with one, t1 / (t1 + 2 t2), for all counts."""
    tables = {n: keep(df.withColumn("a", F.col("c"))) for n, df in counting.count_all(sents, order).items()}
    if kinds == "three":
        return from_adjusted(tables)
    coc = discounts.count_of_counts(tables).collect()
    d = {r["n"]: r["t1"] / (r["t1"] + 2 * r["t2"]) if r["t1"] + r["t2"] else 0.5 for r in coc}
    spark = sents.sparkSession
    stats = {n: keep(normalize.context_stats(tables[n], n, (d[n],) * 3)) for n in range(1, order + 1)}
    b_empty, types = stats[1].first()["b"], tables[1].count()
    p = {}
    for n in range(1, order + 1):
        u = normalize.pseudo(tables[n], n, (d[n],) * 3, stats[n])
        p[n] = unigrams(u, Uniform(b_empty, types + 1)) if n == 1 else step(u, p[n - 1], n)
    table = spark.createDataFrame([(n, v, v, v, False) for n, v in d.items()], "n int, d1 double, d2 double, d3 double, used_fallback boolean")
    return NGramModel({n: with_backoff(p[n], stats.get(n + 1), n) for n in p}, table, spark.createDataFrame(coc), types + 1, b_empty, {"smoothing": "one discount"})


def split(sents: DataFrame, order: int = 3, k: int = 3) -> list[tuple[float, NGramModel]]:
    """A model of each of k pieces of the corpus, with its share of the tokens."""
    pieces = [keep(sents.where(F.pmod("doc_id", F.lit(k)) == i)) for i in range(k)]
    sizes = [p.agg(F.sum(F.size("tokens") + 1)).first()[0] or 0 for p in pieces]
    return [(n / sum(sizes), shift_beta(p, order)) for n, p in zip(sizes, pieces, strict=True) if n]


def split_resident(sents: DataFrame, order: int = 3, k: int = 3, most_grams: int | None = None) -> DataFrame:
    """``piece, n, gram, p, b``: a resident model of each of k pieces, each made whole by one task. A piece beyond ``most_grams``, if given, ends the job, as it would on the machine of one."""
    import pandas as pd

    def make(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        model = resident((list(t) for t in rows["tokens"]), order, most_grams)
        return pd.DataFrame([(key[0], n, " ".join(g), p, b) for n, entries in model.items() for g, (p, b) in entries.items()], columns=["piece", "n", "gram", "p", "b"]).astype({"p": "float64", "b": "float64"})

    pieces = sents.select(F.pmod("doc_id", F.lit(k)).cast("int").alias("piece"), "tokens")
    out = pieces.groupBy("piece").applyInPandas(make, "piece int, n int, gram string, p double, b double")
    return out.select("piece", "n", "gram", *(F.when(~F.isnan(c), F.col(c)).alias(c) for c in ("p", "b")))


def split_windows(models: list[tuple[float, NGramModel]], rows: DataFrame) -> DataFrame:
    """The rows with p, the mean of the pieces' probabilities by their shares; a word is unknown if no piece knows it."""
    from ..operators import score

    order = models[0][1].order
    parts = [score.windows(m.orders, rows).withColumn("p", F.col("p") * F.lit(share)) for share, m in models]
    out = reduce(lambda a, b: a.unionByName(b), parts)
    return out.groupBy(*keys(order), "times").agg(F.sum("p").alias("p"), F.min("oov").alias("oov"))


# deferred estimator -------------------------------------------------------------


class Deferred:
    """Counts and context sums alone are kept; discounting and interpolation wait for the query. No probabilities exist to be written to a file."""

    def __init__(self, sents: DataFrame, order: int = 3):
        self.order = order
        top = keep(counting.count_top(sents, order))
        self.adjusted = {order: top.select(*keys(order), F.col("c").alias("a"), "c")}
        for n in range(order - 1, 0, -1):
            self.adjusted[n] = keep(adjust.shorter(self.adjusted[n + 1], n))
        coc = sents.sparkSession.createDataFrame(discounts.count_of_counts(self.adjusted).collect(), "n int, t1 long, t2 long, t3 long, t4 long")
        self.d = {r["n"]: (r["d1"], r["d2"], r["d3"]) for r in discounts.closed_form(coc).collect()}
        self.stats = {n: keep(normalize.context_stats(self.adjusted[n], n, (0.0, 0.0, 0.0)).drop("b")) for n in range(1, order + 1)}

    def windows(self, rows: DataFrame) -> DataFrame:
        """The rows with p, made from the counts of their n-grams and contexts."""
        one, types = self.stats[1].first(), self.adjusted[1].count()
        b1 = (self.d[1][0] * one["m1"] + self.d[1][1] * one["m2"] + self.d[1][2] * one["m3"]) / one["s"]
        a = self.adjusted[1].select("r1", F.col("a").alias("a1"))
        u1 = (F.col("a1") - discounts.discount(F.col("a1"), self.d[1])) / F.lit(one["s"])
        out = rows.join(a, "r1", "left").withColumn("oov", F.col("a1").isNull()).withColumn("p", F.coalesce(u1, F.lit(0.0)) + F.lit(b1 / (types + 1))).drop("a1")
        for n in range(2, self.order + 1):
            a = self.adjusted[n].select(*keys(n), F.col("a").alias("an"))
            out = out.join(a, keys(n), "left").join(self.stats[n], context(n), "left")
            u = F.when(F.col("an").isNull(), F.lit(0.0)).otherwise((F.col("an") - discounts.discount(F.col("an"), self.d[n])) / F.col("s"))
            out = out.withColumn("p", F.when(F.col("s").isNull(), F.col("p")).otherwise(u + normalize.backoff(self.d[n]) * F.col("p"))).drop("an", "s", "m1", "m2", "m3")
        return out


# constant-factor backoff ----------------------------------------------------------


def constant_backoff(counts: Mapping[int, DataFrame], rows: DataFrame, alpha: float = 0.4) -> DataFrame:
    """The rows with ``score``: relative frequency of the longest n-gram known, times alpha for each word cut off. Not a probability; 0 for an unknown word."""
    total = counts[1].agg(F.sum("c").alias("total"))
    uni = counts[1].select("r1", F.col("c").alias("c1"))
    out = rows.join(uni, "r1", "left").join(F.broadcast(total)).withColumn("score", F.coalesce(F.col("c1") / F.col("total"), F.lit(0.0))).drop("c1", "total")
    for n in range(2, max(counts) + 1):
        sums = counts[n].groupBy(*context(n)).agg(F.sum("c").alias("s"))
        share = counts[n].join(sums, context(n)).select(*keys(n), (F.col("c") / F.col("s")).alias("sn"))
        out = out.join(share, keys(n), "left").withColumn("score", F.coalesce("sn", F.lit(alpha) * F.col("score"))).drop("sn")
    return out


# simple smoothings ----------------------------------------------------------------


def unigram_floor(sents: DataFrame) -> DataFrame:
    """``r1, mle, add_one``: relative frequencies, and with one added to every word and the unknown one."""
    c = counting.windows(sents, 1).groupBy("r1").agg(F.count("*").alias("c"))
    sums = c.agg(F.sum("c").alias("total"), (F.count("*") + 1).alias("types"))
    return c.join(F.broadcast(sums)).select("r1", (F.col("c") / F.col("total")).alias("mle"), ((F.col("c") + 1) / (F.col("total") + F.col("types"))).alias("add_one"))


# numeric comparison ----------------------------------------------------------------


def complement_backoff(model: NGramModel, n: int) -> DataFrame:
    """``context, b, b_complement``: backoffs of contexts of order n as stored, and as the mass that seen words leave over what the shorter context leaves, by sums of many floats."""
    mass = model.mass(n)
    return mass.select(*context(n), "b", ((1 - F.col("seen")) / (1 - F.col("covered"))).alias("b_complement"))


# resident estimator -------------------------------------------------------------------


def resident(sentences: Iterable[list[str]], order: int, most_grams: int | None = None) -> dict[int, dict[tuple[str, ...], tuple[float | None, float | None]]]:
    """All in this process's memory: n-gram (first word first) to (p, b). For corpora of few different n-grams, and as the oracle of tests; ``resident.of_sentences`` holds many more in arrays. Sentences pass by; what is held, and bounded if the caller says so, are their distinct n-grams."""
    c: Counter = Counter()
    for tokens in sentences:
        padded = [BEGIN] * (order - 1) + list(tokens) + [END]
        for i in range(order - 1, len(padded)):
            c[tuple(padded[i - order + 1 : i + 1])] += 1
        if most_grams is not None and len(c) > most_grams:
            raise MemoryError("the counts are too many to be kept in memory")
    return resident_from_counts(c, order)


def resident_disk_counts(sents: DataFrame, order: int, most_grams: int | None = None) -> dict[int, dict[tuple[str, ...], tuple[float | None, float | None]]]:
    """Counting on disk, all else in this process's memory. Stops, as the resident one does, before it takes in more than the caller lets it hold."""
    top = keep(counting.count_top(sents, order))
    if most_grams is not None and top.count() > most_grams:
        raise MemoryError("the counts are too many to be kept in memory")
    return resident_from_counts({tuple(reversed([r[k] for k in keys(order)])): r["c"] for r in top.toLocalIterator()}, order)


def resident_from_counts(c: Mapping[tuple[str, ...], int], order: int) -> dict[int, dict[tuple[str, ...], tuple[float | None, float | None]]]:
    """The same from counts of the top order that were made elsewhere, e.g. by ``counting.count_top`` on disk."""
    raw: dict[int, Counter] = {n: Counter() for n in range(1, order + 1)}
    left: dict[int, dict] = {n: defaultdict(set) for n in range(1, order)}
    for g, k in c.items():
        for n in range(1, order + 1):
            raw[n][g[order - n :]] += k
            if n < order:
                left[n][g[order - n :]].add(g[order - n - 1])
    a = {n: {g: k if n == order or g[0] == BEGIN else len(left[n][g]) for g, k in raw[n].items()} for n in raw}
    d = {}
    for n in a:
        t = [0, *(sum(v == k for v in a[n].values()) for k in range(1, 5))]
        try:
            d[n] = [0.0, *(k - (k + 1) * t[1] * t[k + 1] / ((t[1] + 2 * t[2]) * t[k]) for k in (1, 2, 3))]
            if any(not 0 <= d[n][k] <= k for k in (1, 2, 3)):
                raise ZeroDivisionError
        except ZeroDivisionError:
            d[n] = [0.0, *discounts.FALLBACK]
    s: dict[int, Counter] = {n: Counter() for n in a}
    freed: dict[int, dict] = {n: defaultdict(float) for n in a}
    for n in a:
        for g, v in a[n].items():
            s[n][g[:-1]] += v
            freed[n][g[:-1]] += d[n][min(v, 3)]
    b = {n: {h: freed[n][h] / s[n][h] for h in s[n]} for n in a}
    size = len(a[1]) + 1
    p: dict[int, dict] = {1: {g: (v - d[1][min(v, 3)]) / s[1][()] + b[1][()] / size for g, v in a[1].items()}}
    p[1][(UNKNOWN,)] = b[1][()] / size
    for n in range(2, order + 1):
        p[n] = {g: (v - d[n][min(v, 3)]) / s[n][g[:-1]] + b[n][g[:-1]] * p[n - 1][g[1:]] for g, v in a[n].items()}
    return {n: {g: (p[n].get(g), b.get(n + 1, {}).get(g)) for g in {*p[n], *b.get(n + 1, {})} if len(g) == n} for n in p}


def constrained(sents: DataFrame, order: int = 3, permille: int = 56) -> NGramModel:
    """The estimator on 5.6 % of the sentences, the share of the smaller corpus in the larger."""
    from ..operators.corpus import sample

    return estimate(sample(sents, permille), order)
