"""Queries by backoff: the probability of words in contexts, of sentences, of corpora."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.staging import keep, release
from ..schemas import UNKNOWN, context, keys, marker
from .counting import windows as make_windows


def windows(orders: Mapping[int, DataFrame], rows: DataFrame, by: list[str] | None = None) -> DataFrame:
    """The rows (r1 .. rN and others) with ``p, matched, oov``: the longest n-gram known gives p, each longer context that is known as one a factor b. A word that the model lacks is the unknown one; contexts with it are no entries, so they need no mapping.

    One left join for each order and one for each context, on keys of both sides. ``by``: columns of both that name a group with a model of its own.
    """
    top, by = max(orders), by or []
    name = marker(orders[1], UNKNOWN)
    unknown = orders[1].where(F.col("r1") == name).groupBy(*by).agg(F.first("p").alias("p_unk"))
    uni = orders[1].where("p IS NOT NULL").where(F.col("r1") != name).select(*by, "r1", F.col("p").alias("p1"))
    out = rows.join(uni, [*by, "r1"], "left")
    out = out.join(unknown, by) if by else out.join(F.broadcast(unknown))  # one row
    out = out.withColumn("oov", F.col("p1").isNull()).withColumn("p", F.coalesce("p1", "p_unk")).withColumn("matched", F.when(F.col("oov"), 0).otherwise(1)).drop("p1", "p_unk")
    for n in range(2, top + 1):
        entry = orders[n].where("p IS NOT NULL").select(*by, *keys(n), F.col("p").alias("pn"))
        b = orders[n - 1].where("b IS NOT NULL").select(*by, *(F.col(f"r{k}").alias(f"r{k + 1}") for k in range(1, n)), F.col("b").alias("bn"))
        out = out.join(entry, [*by, *keys(n)], "left").join(b, [*by, *context(n)], "left")
        out = out.withColumn("p", F.coalesce("pn", F.coalesce("bn", F.lit(1.0)) * F.col("p"))).withColumn("matched", F.when(F.col("pn").isNotNull(), n).otherwise(F.col("matched"))).drop("pn", "bn")
    return out


def distinct_windows(sents: DataFrame, order: int, by: list[str] | None = None) -> DataFrame:
    """``r1 .. rN, times``: each window of a corpus (or of each group) once."""
    return make_windows(sents, order, by).groupBy(*(by or []), *keys(order)).agg(F.count("*").alias("times"))


def sentences(orders: Mapping[int, DataFrame], sents: DataFrame) -> DataFrame:
    """``doc_id, sent_no, log10_p, n_tokens, n_oov``; distinct windows are scored once."""
    top = max(orders)
    scored = windows(orders, distinct_windows(sents, top)).select(*keys(top), "p", "oov")
    own = make_windows(sents, top, ["doc_id", "sent_no"]).join(scored, keys(top))
    return own.groupBy("doc_id", "sent_no").agg(F.sum(F.log10("p")).alias("log10_p"), F.count("*").alias("n_tokens"), F.count_if("oov").alias("n_oov"))


def documents(orders: Mapping[int, DataFrame], sents: DataFrame) -> DataFrame:
    """``doc_id, log10_p, n_tokens`` of whole documents, in steps that are kept, so that only the files of one join lie on disk at once. Equal windows of a document move once."""
    top, spark = max(orders), sents.sparkSession
    own = keep(make_windows(sents, top, ["doc_id"]).groupBy("doc_id", *keys(top)).agg(F.count("*").alias("times")))
    rows = keep(own.select(*keys(top)).distinct())
    release(spark)
    name = marker(orders[1], UNKNOWN)
    p_unknown = orders[1].where(F.col("r1") == name).first()["p"]
    uni = orders[1].where("p IS NOT NULL").where(F.col("r1") != name).select("r1", "p")
    last = rows
    rows = keep(rows.join(uni, "r1", "left").withColumn("p", F.coalesce("p", F.lit(p_unknown))))
    release(spark, last)
    for n in range(2, top + 1):
        b = orders[n - 1].where("b IS NOT NULL").select(*(F.col(f"r{k}").alias(f"r{k + 1}") for k in range(1, n)), "b")
        entry = orders[n].where("p IS NOT NULL").select(*keys(n), F.col("p").alias("pn"))
        for other, on, p in ((b, context(n), F.coalesce("b", F.lit(1.0)) * F.col("p")), (entry, keys(n), F.coalesce("pn", "p"))):
            last = rows
            rows = keep(rows.join(other, on, "left").select(*keys(top), p.alias("p")))
            release(spark, last)
    out = keep(own.join(rows, keys(top)).groupBy("doc_id").agg(F.sum(F.log10("p") * F.col("times")).alias("log10_p"), F.sum("times").alias("n_tokens")))
    release(spark, own, rows)
    return out


def perplexity(scored: DataFrame, by: list[str] | None = None) -> DataFrame:
    """One row (for each group) from windows with ``p, oov, times``: counts, and perplexity with and without unknown words."""
    lp = F.log10("p") * F.col("times")
    sums = scored.groupBy(*(by or [])).agg(F.sum("times").alias("n_tokens"), F.coalesce(F.sum(F.when(F.col("oov"), F.col("times")).otherwise(0)), F.lit(0)).alias("n_oov"), F.sum(lp).alias("all_log"), F.sum(F.when(~F.col("oov"), lp)).alias("known_log"))
    return sums.select(*(by or []), "n_tokens", "n_oov", F.pow(F.lit(10.0), -F.col("all_log") / F.col("n_tokens")).alias("ppl"), F.pow(F.lit(10.0), F.try_divide(-F.col("known_log"), (F.col("n_tokens") - F.col("n_oov")).cast("double"))).alias("ppl_known"))
