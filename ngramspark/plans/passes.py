"""The estimator as passes over one table of all orders: each deals the rows once, whatever the order of the model.

N-grams of every length are rows ``n, r1 .. rN`` of one table, columns beyond n null.

1. Counting combines equal windows; the distinct ones are dealt by their last three
   words, and the adjusted counts of all orders from 3 on follow without an exchange.
   Orders 2 and 1 are sums of those, combined before they move.
2. Normalisation deals all orders by context: one window gives each row the sums of its
   context, and the first row of a context also gives its backoff. Contexts of one word
   may have a vocabulary of rows; their sums are aggregates that are joined.
3. Interpolation deals all orders by suffix again, merges backoffs with the n-grams that
   they belong to, and goes up the orders in one sort.

Columns ``by`` (groups that have a model each) are further keys of every step.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import adjust, discounts, normalize
from ..schemas import context, keys
from .staging import keep, keep_dealt

#: Rows are dealt by so many last words: a frequent pair, as of a full stop and the end, has a share of all rows.
DEALT = 3


def wide(df: DataFrame, n: int, order: int, values: list[str], by: list[str]) -> DataFrame:
    """Rows of order n in the layout of all orders."""
    kind = df.schema["r1"].dataType
    columns = [F.col(k) if i < n else F.lit(None).cast(kind).alias(k) for i, k in enumerate(keys(order))]
    return df.select(F.lit(n).alias("n"), *by, *columns, *values)


def stack(tables: dict[int, DataFrame], values: list[str], by: list[str] | None = None) -> DataFrame:
    """Tables of single orders as one."""
    order = max(tables)
    return reduce(lambda a, b: a.unionByName(b), (wide(df, n, order, values, by or []) for n, df in tables.items()))


def one(stacked: DataFrame, n: int, values: list[str], by: list[str] | None = None) -> DataFrame:
    """The table of one order."""
    return stacked.where(F.col("n") == n).select(*(by or []), *keys(n), *values)


def adjusted(top: DataFrame, order: int, bos: str = "repeat", by: list[str] | None = None, dealt: bool = False, checkpoint: str = "checkpoint") -> DataFrame:
    """Adjusted and raw counts of all orders from those of the top one. ``dealt``: the rows lie by their last words already. They are kept so, as a checkpoint remembers how its rows are dealt and files don't; each order reads it, and those from 3 on need no exchange. Up to order 3 that spares none, and the rows are kept as they come, in compressed files."""
    by = by or []
    if order <= DEALT:
        rows = keep(top, "none" if checkpoint == "none" else "files")
        out = stack(adjust.adjusted_counts(rows, order, "cascade", bos, by), ["a", "c"], by)
        out.made_of = rows
        return out
    rows = top if dealt else top.repartition(*by, *keys(min(order, DEALT)))
    rows = rows if checkpoint == "none" else keep_dealt(rows)
    return stack(adjust.adjusted_counts(rows, order, "cascade", bos, by), ["a", "c"], by)


def count_of_counts(stacked: DataFrame, by: list[str] | None = None) -> DataFrame:
    """``n, t1 .. t4`` from one reading of all orders; a row for each order crosses the exchange."""
    return stacked.groupBy(*(by or []), "n").agg(*(F.count_if(F.col("a") == k).alias(f"t{k}") for k in range(1, 5)))


def with_discounts(rows: DataFrame, table: DataFrame, by: list[str] | None = None) -> DataFrame:
    """The rows with ``d1, d2, d3`` of their order (and group): literals, or a join with one row for each group and order."""
    if by:
        return rows.join(table.select(*by, "n", "d1", "d2", "d3"), [*by, "n"])
    found = {r["n"]: r for r in table.collect()}
    choose = lambda k: reduce(lambda c, r: c.when(F.col("n") == r["n"], F.lit(r[k])), found.values(), F.when(F.lit(False), F.lit(0.0)))
    return rows.withColumns({k: choose(k) for k in ("d1", "d2", "d3")})


def discounted(a: Column) -> Column:
    """A count less its discount, from columns d1 .. d3."""
    return a - F.when(a == 0, F.lit(0.0)).when(a == 1, F.col("d1")).when(a == 2, F.col("d2")).otherwise(F.col("d3"))


def _backoff() -> Column:
    return (F.col("d1") * F.col("m1") + F.col("d2") * F.col("m2") + F.col("d3") * F.col("m3")) / F.col("s")


def unigrams(stacked: DataFrame, table: DataFrame, by: list[str] | None = None, includes_bos: bool = False) -> DataFrame:
    """``b_empty, vocabulary, s`` of the empty context: one row (for each group)."""
    rows = with_discounts(stacked.where("n = 1"), table, by)
    sums = rows.groupBy(*(by or []), "d1", "d2", "d3").agg(*normalize.sums(), F.count("*").alias("types"))
    return sums.select(*(by or []), _backoff().alias("b_empty"), (F.col("types") + 1 + int(includes_bos)).alias("vocabulary"), "s", F.struct("d1", "d2", "d3").alias("d"))


def normalised(stacked: DataFrame, table: DataFrame, order: int, by: list[str] | None = None) -> DataFrame:
    """``n, r1 .. rN, u, b_ctx, b``: of each n-gram (from order 2) the discounted share of its context and the context's backoff; and of each context, as an n-gram itself, its backoff alone."""
    by = by or []
    nothing = F.lit(None).cast("double")
    kind = stacked.schema["r1"].dataType
    names = keys(order)
    rows = with_discounts(stacked.where("n >= 2"), table, by)

    def entry() -> Column:
        return F.struct(F.col("n").alias("n"), *names, (discounted(F.col("a")) / F.col("s")).alias("u"), _backoff().alias("b_ctx"), nothing.alias("b"))

    def own() -> Column:
        shifted = [F.col(names[i + 1]).alias(k) if i + 1 < order else F.lit(None).cast(kind).alias(k) for i, k in enumerate(names)]
        return F.struct((F.col("n") - 1).alias("n"), *shifted, nothing.alias("u"), nothing.alias("b_ctx"), _backoff().alias("b"))

    # contexts of one word: partial sums move, and the join splits a frequent one
    two = rows.where("n = 2")
    sums = two.groupBy(*by, "r2", "d1", "d2", "d3").agg(*normalize.sums())
    low = two.join(sums.drop("d1", "d2", "d3"), [*by, "r2"]).select(*by, F.inline(F.array(entry())))
    first = sums.select(*by, F.lit(1).alias("n"), F.col("r2").alias("r1"), *(F.lit(None).cast(kind).alias(k) for k in names[1:]), nothing.alias("u"), nothing.alias("b_ctx"), _backoff().alias("b"))
    out = low.unionByName(first)
    if order > 2:
        key = Window.partitionBy(*by, "n", *context(order)).orderBy("r1")
        whole = key.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
        a = F.col("a")
        summed = rows.where("n >= 3").withColumns(
            {"s": F.sum("a").over(whole)} | {f"m{i}": F.sum(F.when(c, 1).otherwise(0)).over(whole) for i, c in ((1, a == 1), (2, a == 2), (3, a >= 3))} | {"place": F.row_number().over(key)}
        )
        out = out.unionByName(summed.select(*by, F.inline(F.when(F.col("place") == 1, F.array(entry(), own())).otherwise(F.array(entry())))))
    return out.select("n", *by, *names, "u", "b_ctx", "b")


def interpolated(norm: DataFrame, p1: DataFrame, order: int, by: list[str] | None = None) -> DataFrame:
    """``n, r1 .. rN, p, b`` of all orders. ``norm`` is read several times, so it should lie in files; ``p1``: probabilities of words."""
    by = by or []
    names = keys(order)
    nothing = F.lit(None).cast("double")
    done = {1: p1.select(*by, "r1", "p")}
    for n in range(2, min(order, DEALT) + 1):
        low = done[n - 1].withColumnRenamed("p", "p_low")
        done[n] = one(norm.where("u IS NOT NULL"), n, ["u", "b_ctx"], by).join(low, [*by, *keys(n - 1)]).select(*by, *keys(n), (F.col("u") + F.col("b_ctx") * F.col("p_low")).alias("p"))
    parts = [wide(df, n, order, ["p"], by).select("n", *by, *names, "p", nothing.alias("u"), nothing.alias("b_ctx"), nothing.alias("b")) for n, df in done.items()]
    parts.append(norm.where(f"n > {DEALT} OR b IS NOT NULL").select("n", *by, *names, nothing.alias("p"), "u", "b_ctx", "b"))
    rows = reduce(lambda a, b: a.unionByName(b), parts).repartition(*by, *keys(min(order, DEALT)))
    rows = rows.groupBy("n", *by, *names).agg(*(F.max(c).alias(c) for c in ("p", "u", "b_ctx", "b")))
    if order > DEALT:
        rows = rows.sortWithinPartitions(*by, *names)
    for n in range(DEALT + 1, order + 1):
        shorter = F.max(F.when(F.col("n") == n - 1, F.col("p"))).over(Window.partitionBy(*by, *keys(n - 1)))
        rows = rows.withColumn("low", shorter).withColumn("p", F.when(F.col("n") == n, F.col("u") + F.col("b_ctx") * F.col("low")).otherwise(F.col("p")))
    return rows.select("n", *by, *names, "p", "b")


def probabilities_of_words(stacked: DataFrame, table: DataFrame, empty: DataFrame, unk: str, threshold: float, unknown, by: list[str] | None = None) -> DataFrame:
    """``r1, p`` of all words and the unknown one, whose convention ``unk`` names (``interpolate``, ``always``, ``concentrate``). ``empty``: as ``unigrams`` gives it."""
    by = by or []
    share = F.col("b_empty") / F.col("vocabulary")
    gather = {"interpolate": F.lit(False), "always": F.lit(True), "concentrate": share < threshold}[unk]
    told = empty.select(*by, "s", "d.*", F.when(gather, F.lit(0.0)).otherwise(share).alias("plus"), F.when(gather, F.col("b_empty")).otherwise(share).alias("p_unknown"))
    rows = stacked.where("n = 1").select(*by, "r1", "a")
    rows = rows.join(told, by) if by else rows.crossJoin(F.broadcast(told))  # one row
    known = rows.select(*by, "r1", (discounted(F.col("a")) / F.col("s") + F.col("plus")).alias("p"))
    return known.unionByName(told.select(*by, F.lit(unknown).cast(stacked.schema["r1"].dataType).alias("r1"), F.col("p_unknown").alias("p")))


def discounts_of(stacked: DataFrame, degenerate: str, fallback: tuple[float, float, float], by: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """Counts of counts and discounts as local tables: a row for each order (and group)."""
    spark = stacked.sparkSession
    coc = count_of_counts(stacked, by)
    coc = spark.createDataFrame(coc.collect(), coc.schema)
    table = discounts.closed_form(coc, degenerate, fallback)
    return coc, spark.createDataFrame(table.collect(), T.StructType([T.StructField(f.name, f.dataType) for f in table.schema]))
