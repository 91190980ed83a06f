"""Functions for SQL and expressions. Built-in plans are the default path; these serve small models and single look-ups."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..plans.estimate import NGramModel
from ..schemas import BEGIN, END, UNKNOWN, keys

#: Entries of a model that may be broadcast.
MOST_ENTRIES = 2_000_000

Table = dict[tuple[str, ...], tuple[float | None, float | None]]


def small_table(model: NGramModel, most: int = MOST_ENTRIES) -> Table:
    """A model as a dictionary, n-gram (first word first) to (p, b); refuses larger ones."""
    size = sum(df.count() for df in model.orders.values())
    if size > most:
        raise ValueError(f"{size} entries are too many for a function; join with score.windows instead")
    return {tuple(reversed([r[k] for k in keys(n)])): (r["p"], r["b"]) for n, df in model.orders.items() for r in df.toLocalIterator()}


def look_up(table: Table, order: int, context: tuple[str, ...], word: str) -> tuple[float, int, float]:
    """(p, length matched, product of backoffs)."""
    h = context[-(order - 1) :] if order > 1 else ()
    factor = 1.0
    while True:
        entry = table.get((*h, word))
        if entry and entry[0] is not None:
            return factor * entry[0], len(h) + 1, factor
        if not h:
            return factor * table[(UNKNOWN,)][0], 0, factor
        b = table.get(h)
        factor *= b[1] if b and b[1] is not None else 1.0
        h = h[1:]


def register(spark: SparkSession, model: NGramModel, most: int = MOST_ENTRIES) -> None:
    """``ngram_prob(context, word)`` and ``sent_logprob(tokens)`` in SQL, ``backoff_trace(tokens)`` as a table function."""
    held, order = spark.sparkContext.broadcast(small_table(model, most)), model.order

    @F.pandas_udf("double")
    def ngram_prob(context: pd.Series, word: pd.Series) -> pd.Series:
        return pd.Series([look_up(held.value, order, tuple(c), w)[0] for c, w in zip(context, word, strict=True)])

    @F.pandas_udf("double")
    def sent_logprob(tokens: pd.Series) -> pd.Series:
        out = []
        for t in tokens:
            x = [BEGIN] * (order - 1) + list(t) + [END]
            out.append(sum(math.log10(look_up(held.value, order, tuple(x[i - order + 1 : i]), x[i])[0]) for i in range(order - 1, len(x))))
        return pd.Series(out)

    class Trace:
        def eval(self, tokens: list[str]):
            x = [BEGIN] * (order - 1) + list(tokens) + [END]
            for i in range(order - 1, len(x)):
                p, matched, factor = look_up(held.value, order, tuple(x[i - order + 1 : i]), x[i])
                yield x[i], matched, factor, p

    spark.udf.register("ngram_prob", ngram_prob)
    spark.udf.register("sent_logprob", sent_logprob)
    spark.udtf.register("backoff_trace", F.udtf(Trace, returnType="word string, matched int, factor double, p double"))


class Ngrams:
    """Table function: the n-grams of a list of tokens."""

    def eval(self, tokens: list[str], n: int):
        for i in range(len(tokens) - n + 1):
            yield (" ".join(tokens[i : i + n]),)


class ArpaLine:
    """Table function: the parts of an entry's line."""

    def eval(self, line: str):
        x = (line or "").split("\t")
        if len(x) >= 2 and x[0].lstrip("-")[:1].isdigit():
            yield x[1].count(" ") + 1, x[1], float(x[0]), float(x[2]) if len(x) > 2 else None


def register_table_functions(spark: SparkSession) -> None:
    spark.udtf.register("ngrams", F.udtf(Ngrams, returnType="gram string"))
    spark.udtf.register("arpa_line", F.udtf(ArpaLine, returnType="n int, gram string, log10_p double, log10_b double"))


def mean_perplexity():
    """Aggregate: perplexity of a group's log10 probabilities."""

    @F.pandas_udf("double")
    def perplexity(log10_p: pd.Series) -> float:
        return float(10 ** -log10_p.mean())

    return perplexity
