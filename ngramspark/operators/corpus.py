"""From raw tables to token sequences: cleaning, selection, splitting, tokens, sampling."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: A token is a run of letters and digits, or any other character that isn't blank.
TOKEN = r"[\p{L}\p{N}]+|[^ \t\r\n\f\p{L}\p{N}]"


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, where: str | None = None) -> DataFrame:
    """A table, pruned to the columns that are asked for, with the filter pushed to the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if where:
        df = df.where(where)
    return df.select(*columns) if columns else df


def strip_html(html: Column) -> Column:
    """Visible text: without comments, scripts, styles and tags, common entities written out, blanks squeezed."""
    out = F.regexp_replace(html, r"(?s)<!--.*?-->", " ")
    out = F.regexp_replace(out, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(out, r"<[^>]*>", " ")
    for entity, sign in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        out = F.replace(out, F.lit(entity), F.lit(sign))
    return F.trim(F.regexp_replace(out, r"[ \t\r\n\f]+", " "))


def drop_spam(docs: DataFrame, labels: DataFrame, strict: bool = False) -> DataFrame:
    """Without documents labelled as of low quality; ``strict`` also drops those without a label."""
    good = labels.where("quality <> 0").select("doc_id")
    if strict:
        return docs.join(good, "doc_id", "left_semi")
    return docs.join(labels.where("quality = 0").select("doc_id"), "doc_id", "left_anti")


def only_lang(docs: DataFrame, lang: str = "en") -> DataFrame:
    return docs.where(F.col("lang") == lang)


def split(docs: DataFrame, mod: int = 10) -> tuple[DataFrame, DataFrame]:
    """Training and held-out documents, by id."""
    return docs.where(F.col("doc_id") % mod != 0), docs.where(F.col("doc_id") % mod == 0)


def pieces(text: Column) -> Column:
    """Sentences of a text: lines, cut again behind ``.``, ``!`` or ``?`` and blanks."""
    return F.split(F.regexp_replace(text, r"([.!?])[ \t]+", "$1\n"), "\n")


def tokens(text: Column, lower: bool = True) -> Column:
    return F.regexp_extract_all(F.lower(text) if lower else text, F.lit(TOKEN), F.lit(0))


def sentences(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", by: list[str] | None = None, lower: bool = True) -> DataFrame:
    """``doc_id, sent_no, tokens`` (and the columns ``by``); sentences without a token are left out by a test that doesn't repeat the tokenising."""
    cut = docs.select(F.col(doc_id).alias("doc_id"), *(by or []), F.posexplode(pieces(F.col(text))).alias("sent_no", "piece"))
    return cut.where(F.col("piece").rlike(r"[^ \t\r\n\f]")).select("doc_id", *(by or []), "sent_no", tokens(F.col("piece"), lower).alias("tokens"))


def sample(sents: DataFrame, permille: int, seed: int = 0) -> DataFrame:
    """A share of the sentences, the same on every run; smaller samples lie inside larger ones."""
    return sents.where(F.pmod(F.col("doc_id") * 1000003 + F.col("sent_no") * 7919 + seed, F.lit(1000)) < permille)


def dedup(sents: DataFrame) -> DataFrame:
    """The first of equal sentences."""
    first = F.min(F.struct("doc_id", "sent_no")).alias("first")
    return sents.groupBy("tokens").agg(first).select("first.doc_id", "first.sent_no", "tokens")


def unseen(sents: DataFrame, train: DataFrame) -> DataFrame:
    """Sentences that the training sentences don't hold."""
    return sents.join(train.select("tokens").distinct(), "tokens", "left_anti").select(*sents.columns)


def truecase_fit(sents: DataFrame) -> DataFrame:
    """``lower, form``: the most frequent form of each word behind the first place of a sentence; ties go to the greater form. ``sents`` hold tokens as written."""
    forms = sents.select(F.explode(F.slice("tokens", F.lit(2), F.size("tokens"))).alias("form")).groupBy("form").count()
    return forms.groupBy(F.lower("form").alias("lower")).agg(F.max_by("form", F.struct("count", "form")).alias("form"))


def truecase(sents: DataFrame, forms: DataFrame) -> DataFrame:
    """The first token in its usual form, others as written. A join on the first token alone, which AQE broadcasts if the forms are few."""
    first = F.lower(F.element_at("tokens", 1))
    return sents.join(forms, first == F.col("lower"), "left").select(*(c for c in sents.columns if c != "tokens"), F.concat(F.array(F.coalesce("form", F.element_at("tokens", 1))), F.slice("tokens", F.lit(2), F.size("tokens"))).alias("tokens"))


def conversations(turns: DataFrame) -> DataFrame:
    """One transcript for each conversation, in order of turns."""
    said = F.sort_array(F.collect_list(F.struct("turn", "role", "text")))
    return turns.groupBy("conv_id").agg(F.count("*").alias("n_turns"), F.concat_ws("\n", F.transform(said, lambda t: F.concat_ws(": ", t["role"], t["text"]))).alias("text"))


def stats(docs: DataFrame) -> DataFrame:
    """Documents and characters by language and source, by language, and in all."""
    return docs.rollup("lang", "source").agg(F.count("*").alias("n_docs"), F.sum("n_chars").alias("n_chars"), F.grouping_id().alias("level"))


def sequences(rows: DataFrame, key: str, order: list[str], word: str) -> DataFrame:
    """Words of each key in order, as sentences; for events, orders or flags."""
    seq = F.sort_array(F.collect_list(F.struct(*order, F.col(word).alias("w"))))
    return rows.groupBy(F.col(key).alias("doc_id")).agg(F.transform(seq, lambda x: x["w"]).alias("tokens")).select("doc_id", F.lit(0).alias("sent_no"), "tokens")


def words(sents: DataFrame) -> DataFrame:
    """One row for each token."""
    return sents.select("doc_id", "sent_no", F.posexplode("tokens").alias("pos", "word"))


def bigrams(events: DataFrame) -> DataFrame:
    """Each event with the one before it, of one user."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return events.select("user_id", "event_id", F.lag("event_type").over(w).alias("prev"), "event_type")
