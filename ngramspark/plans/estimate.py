"""From sentences to a model: count, adjust, normalise, interpolate and join."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import adjust, counting, discounts, interpolate, normalize, prune, score, vocab
from ..schemas import BEGIN, NUMBERED, UNKNOWN, keys, marker
from . import passes
from .staging import keep, release


@dataclass
class NGramModel:
    """``orders[n]``: r1 .. rn, p (null: only a context), b (null: no context). Words are text, or numbers that ``words`` (id, word) tells."""

    orders: dict[int, DataFrame]
    discounts: DataFrame
    counts_of_counts: DataFrame
    vocab_size: int
    b_empty: float
    options: dict = field(default_factory=dict)
    words: DataFrame | None = None
    entries: DataFrame | None = None

    def released(self) -> None:
        """Deletes the model's files, once what was asked of it has been computed and kept."""
        if self.entries is not None:
            release(self.entries.sparkSession, self.entries, self.words)

    def own(self, sents: DataFrame) -> DataFrame:
        """Sentences with words as this model writes them."""
        return vocab.encode(sents, self.options.get("encoding", "text"), self.words)

    def decoded(self) -> NGramModel:
        """The model with words as text."""
        if self.words is None:
            return self
        orders = {n: vocab.decode(df, keys(n), self.words) for n, df in self.orders.items()}
        return NGramModel(orders, self.discounts, self.counts_of_counts, self.vocab_size, self.b_empty, self.options | {"encoding": "text"})

    @property
    def order(self) -> int:
        return max(self.orders)

    def long(self) -> DataFrame:
        """``n, gram, log10_p, log10_b``, words first to last with blanks between; -99 where there is no probability."""
        out = None
        for n, df in self.decoded().orders.items():
            row = df.select(F.lit(n).alias("n"), F.concat_ws(" ", *reversed(keys(n))).alias("gram"), F.coalesce(F.log10("p"), F.lit(-99.0)).alias("log10_p"), F.log10("b").alias("log10_b"))
            out = row if out is None else out.unionByName(row)
        return out

    def score(self, sents: DataFrame) -> DataFrame:
        return score.sentences(self.orders, self.own(sents))

    def windows(self, sents: DataFrame) -> DataFrame:
        return score.windows(self.orders, score.distinct_windows(self.own(sents), self.order))

    def perplexity(self, sents: DataFrame) -> DataFrame:
        return score.perplexity(self.windows(sents))

    def top_next(self, k: int = 3, context_words: list[str] | None = None, n: int | None = None) -> DataFrame:
        """The k most probable seen words behind each context of order n, or behind one context."""
        from pyspark.sql import Window

        n = n or self.order
        df = self.orders[n].where("p IS NOT NULL")
        for c, w in zip(keys(n)[1:], reversed(context_words or []), strict=False):
            df = df.where(F.col(c) == w)
        w = Window.partitionBy(*keys(n)[1:]).orderBy(F.desc("p"), "r1") if n > 1 else Window.orderBy(F.desc("p"), "r1")
        return df.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)

    def ending_with(self, words: list[str], n: int | None = None) -> DataFrame:
        """N-grams whose last words are these."""
        df = self.orders[n or self.order]
        for c, w in zip(keys(self.order), reversed(words), strict=False):
            df = df.where(F.col(c) == w)
        return df

    def describe(self) -> DataFrame:
        """``n, entries, contexts, values``: rows, backoffs, and numbers kept for each order."""
        out = None
        for n, df in self.orders.items():
            row = df.agg(F.count("p").alias("entries"), F.count("b").alias("contexts")).select(F.lit(n).alias("n"), "entries", "contexts", (F.col("entries") + F.col("contexts")).alias("n_values"))
            out = row if out is None else out.unionByName(row)
        return out

    def mass(self, n: int) -> DataFrame:
        """For every context of order n: the sum of its words' probabilities over the whole vocabulary. Seen words as they are; for the others, b times what the shorter context leaves."""
        own = self.orders[n].where("p IS NOT NULL")
        if n == 1:
            return own.agg(F.sum("p").alias("total"))
        low = self.orders[n - 1].where("p IS NOT NULL").select(*keys(n - 1), F.col("p").alias("p_low"))
        b = self.orders[n - 1].where("b IS NOT NULL").select(*(F.col(f"r{k}").alias(f"r{k + 1}") for k in range(1, n)), "b")
        seen = own.drop("b").join(low, keys(n - 1)).groupBy(*keys(n)[1:]).agg(F.sum("p").alias("seen"), F.sum("p_low").alias("covered"))
        return seen.join(b, keys(n)[1:]).withColumn("total", F.col("seen") + F.col("b") * (1 - F.col("covered")))

    def page(self, n: int, offset: int, size: int) -> DataFrame:
        """Some entries of order n, in suffix order."""
        return self.orders[n].orderBy(*keys(n)).offset(offset).limit(size)

    def following(self, context_words: list[str], n: int | None = None) -> DataFrame:
        """The entries of a context (first word first), most probable first."""
        n = n or len(context_words) + 1
        df = self.orders[n].where("p IS NOT NULL")
        for c, w in zip(keys(n)[1:], reversed(context_words), strict=True):
            df = df.where(F.col(c) == w)
        return df.orderBy(F.desc("p"), "r1")

    def diff(self, other: NGramModel, tolerance: float = 1e-9) -> DataFrame:
        """``n, gram, p, p_other, b, b_other``: entries that one of the models lacks, or whose numbers are further apart than the tolerance."""
        out = None
        for n in sorted({*self.orders, *other.orders}):
            sides = [m.decoded().orders[n] if n in m.orders else next(iter(m.decoded().orders.values())).limit(0).select(*(F.lit("").alias(k) for k in keys(n)), "p", "b") for m in (self, other)]
            both = sides[0].join(sides[1].withColumnsRenamed({"p": "p_other", "b": "b_other"}), keys(n), "full_outer")
            far = lambda x, y: ~F.col(x).eqNullSafe(F.col(y)) & ~F.coalesce(F.abs(F.col(x) - F.col(y)) <= tolerance, F.lit(False))
            row = both.where(far("p", "p_other") | far("b", "b_other")).select(F.lit(n).alias("n"), F.concat_ws(" ", *reversed(keys(n))).alias("gram"), "p", "p_other", "b", "b_other")
            out = row if out is None else out.unionByName(row)
        return out

    def equals(self, other: NGramModel) -> bool:
        """Whether two models have the same entries with the same numbers."""
        if set(self.orders) != set(other.orders):
            return False
        pairs = [(self.decoded().orders[n], other.decoded().orders[n]) for n in self.orders]
        return all(a.exceptAll(b.select(*a.columns)).isEmpty() and b.select(*a.columns).exceptAll(a).isEmpty() for a, b in pairs)

    def register(self, name: str) -> None:
        """A temporary view of each order and of the long form."""
        for n, df in self.orders.items():
            df.createOrReplaceTempView(f"{name}_{n}")
        self.long().createOrReplaceTempView(name)


def prepared(sents: DataFrame, reserved: str = "escape", keep_empty: bool = True) -> DataFrame:
    """Sentences that are safe to count. ``reserved``: tokens written like a marker get a backslash in front (``escape``), end the plan with an error (``error``), or are taken for the marker (``keep``). ``keep_empty``: whether a sentence without tokens counts as an end marker."""
    names = F.array(*(F.lit(x) for x in NUMBERED))
    if reserved == "escape":
        safe = F.transform("tokens", lambda t: F.when(F.array_contains(names, t), F.concat(F.lit("\\"), t)).otherwise(t))
        sents = sents.withColumn("tokens", F.when(F.arrays_overlap("tokens", names), safe).otherwise(F.col("tokens")))
    elif reserved == "error":
        sents = sents.withColumn("tokens", F.when(F.arrays_overlap("tokens", names), F.raise_error(F.lit("a token is written like a marker")).cast("array<string>")).otherwise(F.col("tokens")))
    return sents if keep_empty else sents.where(F.size("tokens") > 0)


def estimate(
    sents: DataFrame,
    order: int = 5,
    bos: str = "repeat",
    unk: str = "interpolate",
    unk_threshold: float = 3e-6,
    interpolated: bool = True,
    degenerate: str = "fallback",
    fallback: tuple[float, float, float] = discounts.FALLBACK,
    thresholds: Mapping[int, int] | None = None,
    prune_on: str = "c",
    adjust_method: str = "cascade",
    normalize_method: str = "window",
    layout: str | None = None,
    vocab_size_includes_bos: bool = False,
    checkpoint: str = "files",
    encoding: str = "text",
    reserved: str = "escape",
    keep_empty: bool = True,
) -> NGramModel:
    """A model of the sentences (column ``tokens``). Discounts are a barrier: counts are kept once, at ``checkpoint``, and read for both. ``encoding``: words as ``text``, as 64-bit hashes (``hash64``) or as dense numbers (``dense32``); the numbers of the model are the same."""
    own, words = prepared(sents, reserved, keep_empty), None
    if encoding != "text":
        words = keep(vocab.words(own, encoding), checkpoint)
        own = vocab.encode(own, encoding, words)
    layout = layout or counting.choose_layout(order)
    top = counting.count_top(own, order, layout)
    said = {"bos": bos, "encoding": encoding}
    if adjust_method == "cascade":
        rows = passes.adjusted(top, order, bos, None, layout == "suffix", checkpoint)
        stacked = keep(rows, checkpoint, "n")
        release(sents.sparkSession, getattr(rows, "made_of", None))
        tables = {n: passes.one(stacked, n, ["a", "c"]) for n in range(1, order + 1)}
    else:
        tables = adjust.adjusted_counts(keep(top, checkpoint), order, adjust_method, bos)
        stacked = None
    model = from_adjusted(tables, unk, unk_threshold, interpolated, degenerate, fallback, thresholds, prune_on, normalize_method, vocab_size_includes_bos, checkpoint, said, stacked)
    model.words = words
    return model


def from_adjusted(
    adjusted: Mapping[int, DataFrame],
    unk: str = "interpolate",
    unk_threshold: float = 3e-6,
    interpolated: bool = True,
    degenerate: str = "fallback",
    fallback: tuple[float, float, float] = discounts.FALLBACK,
    thresholds: Mapping[int, int] | None = None,
    prune_on: str = "c",
    normalize_method: str = "window",
    vocab_size_includes_bos: bool = False,
    checkpoint: str = "files",
    options: dict | None = None,
    stacked: DataFrame | None = None,
) -> NGramModel:
    """The model of tables r1 .. rn, a, c (``stacked``: the same as one table that is kept already). What goes to the driver: four counts an order, and the sums of the empty context. Pruned models, those without interpolation and ``normalize_method="join"`` join order by order; others take the passes over all orders."""
    if stacked is None:
        stacked = keep(passes.stack(dict(adjusted), ["a", "c"]), checkpoint, "n")
        adjusted = {n: passes.one(stacked, n, ["a", "c"]) for n in adjusted}
    order, spark = max(adjusted), stacked.sparkSession
    coc, table = passes.discounts_of(stacked, degenerate, fallback)
    empty = passes.unigrams(stacked, table, None, vocab_size_includes_bos)
    found = empty.first()
    vocabulary, b_empty = (found["vocabulary"], found["b_empty"]) if found else (1 + int(vocab_size_includes_bos), 1.0)
    if interpolated and not thresholds and normalize_method == "window":
        told = spark.createDataFrame([(b_empty, vocabulary, found["s"] if found else 1, tuple(found["d"]) if found else fallback)], "b_empty double, vocabulary long, s long, d struct<d1:double,d2:double,d3:double>")
        p1 = passes.probabilities_of_words(stacked, table, told, unk, unk_threshold, marker(stacked, UNKNOWN))
        if order == 1:
            return NGramModel({1: keep(p1.withColumn("b", F.lit(None).cast("double")), checkpoint)}, table, coc, vocabulary, b_empty, options or {})
        norm = keep(passes.normalised(stacked, table, order), checkpoint, "n")
        final = keep(passes.interpolated(norm, p1, order), checkpoint, "n")
        release(spark, norm, stacked)
        out = NGramModel({n: passes.one(final, n, ["p", "b"]) for n in range(1, order + 1)}, table, coc, vocabulary, b_empty, options or {})
        out.entries = final
        return out
    return _joined(adjusted, table, coc, found, vocabulary, b_empty, unk, unk_threshold, interpolated, thresholds, prune_on, checkpoint, options)


def _joined(adjusted, table, coc, found, vocabulary, b_empty, unk, unk_threshold, interpolated, thresholds, prune_on, checkpoint, options) -> NGramModel:
    """Order by order: context sums joined to the rows, probabilities joined to those of the shorter order, backoffs joined to both."""
    order = max(adjusted)
    d = {r["n"]: (r["d1"], r["d2"], r["d3"]) for r in table.collect()}
    flagged = prune.kept(adjusted, thresholds, prune_on) if thresholds else None
    stats = {}
    for n in range(2, order + 1):
        stats[n] = normalize.context_stats(adjusted[n], n, d[n])
        if flagged:
            stats[n] = prune.freed(stats[n], flagged[n], n, discounts.discount(F.col("a"), d[n]))
        stats[n] = keep(stats[n], checkpoint)
    p: dict[int, DataFrame] = {}
    final = dict(stats)
    for n in range(1, order + 1):
        rows = flagged[n].where("kept").drop("kept") if flagged else adjusted[n]
        if n == 1:
            u = rows.select("r1", ((F.col("a") - discounts.discount(F.col("a"), d[1])) / F.lit(found["s"] if found else 1)).alias("u"))
            p[1] = interpolate.unigrams(u, interpolate.Uniform(b_empty, vocabulary), unk, unk_threshold, interpolated)
        else:
            u = normalize.pseudo(rows, n, d[n], stats[n])
            p[n] = interpolate.step(u, p[n - 1], n, interpolated)
            if not interpolated:
                final[n] = interpolate.rescaled(stats[n], u, p[n - 1], n)
        if n < order:
            p[n] = keep(p[n], checkpoint)
    orders = {n: interpolate.with_backoff(p[n], final.get(n + 1), n) for n in p}
    if flagged:  # a context whose words are all dropped stays a context; one that is dropped itself has no entry
        orders = {n: df.where(F.col("p").isNotNull() | (F.col("r1") == marker(df, BEGIN))) for n, df in orders.items()}
    return NGramModel({n: keep(df, checkpoint) for n, df in orders.items()}, table, coc, vocabulary, b_empty, options or {})


@dataclass
class GroupedModel:
    """A model of each group: ``entries`` has n, the columns ``by``, r1 .. rN, p, b."""

    entries: DataFrame
    by: list[str]
    order: int
    discounts: DataFrame
    empty: DataFrame

    @property
    def orders(self) -> dict[int, DataFrame]:
        return {n: passes.one(self.entries, n, ["p", "b"], self.by) for n in range(1, self.order + 1)}

    def windows(self, sents: DataFrame) -> DataFrame:
        """Windows of sentences, which carry the columns ``by``, under the model of their own group."""
        return score.windows(self.orders, score.distinct_windows(sents, self.order, self.by), self.by)

    def perplexity(self, sents: DataFrame) -> DataFrame:
        return score.perplexity(self.windows(sents), self.by)


def estimate_groups(sents: DataFrame, by: list[str], order: int = 3, unk: str = "interpolate", checkpoint: str = "files") -> GroupedModel:
    """A model of each group of sentences, all in the same passes: the columns ``by`` are further keys of every step."""
    own = prepared(sents)
    stacked = keep(passes.adjusted(counting.count_top(own, order, "combine", by), order, "repeat", by, False, checkpoint), checkpoint, "n")
    _, table = passes.discounts_of(stacked, "fallback", discounts.FALLBACK, by)
    empty = keep(passes.unigrams(stacked, table, by), checkpoint)
    p1 = passes.probabilities_of_words(stacked, table, empty, unk, 3e-6, UNKNOWN, by)
    norm = keep(passes.normalised(stacked, table, order, by), checkpoint, "n")
    return GroupedModel(keep(passes.interpolated(norm, p1, order, by), checkpoint, "n"), by, order, table, empty)
