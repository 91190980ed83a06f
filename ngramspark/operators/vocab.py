"""Vocabulary: frequencies, dense and hashed ids, coverage, overlap."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schemas import END, NUMBERED, UNKNOWN
from .trie import numbered


def build(sents: DataFrame) -> DataFrame:
    """``word, freq`` of all tokens, end markers included."""
    return sents.select(F.explode(F.concat("tokens", F.array(F.lit(END)))).alias("word")).groupBy("word").agg(F.count("*").alias("freq"))


def words(sents: DataFrame, encoding: str) -> DataFrame:
    """``id, word``: the numbers of all tokens. ``hash64``: 64-bit hashes; ``dense32``: 0, 1, .. by falling frequency."""
    if encoding == "hash64":
        return sents.select(F.explode("tokens").alias("word")).distinct().select(F.xxhash64("word").alias("id"), "word")
    if encoding == "dense32":
        counted = sents.select(F.explode("tokens").alias("word")).groupBy("word").agg(F.count("*").alias("freq"))
        return dense_ids(counted).select("id", "word")
    raise ValueError(f"unknown encoding: {encoding}")


def encode(sents: DataFrame, encoding: str = "hash64", ids: DataFrame | None = None) -> DataFrame:
    """Tokens as numbers. Hashes need no lookup. Dense numbers come by a join of all tokens with ``ids``, before which equal words of a sentence are one; words that it lacks become the unknown one."""
    if encoding == "text":
        return sents
    if encoding == "hash64":
        return sents.withColumn("tokens", F.transform("tokens", lambda t: F.xxhash64(t)))
    rest = [c for c in sents.columns if c != "tokens"]
    known = sents.select(*rest, "tokens", F.explode_outer(F.array_distinct("tokens")).alias("word")).join(ids, "word", "left")
    told = known.groupBy(*rest, "tokens").agg(F.map_from_entries(F.collect_list(F.when(F.col("id").isNotNull(), F.struct("word", "id")))).alias("ids"))
    unknown = F.lit(NUMBERED[UNKNOWN])
    return told.select(*rest, F.transform("tokens", lambda t: F.coalesce(F.try_element_at("ids", t), unknown)).alias("tokens"))


def decode(rows: DataFrame, columns: list[str], ids: DataFrame) -> DataFrame:
    """The rows with text in place of numbers, markers included: a join for each column."""
    kind = rows.schema[columns[0]].dataType
    marks = rows.sparkSession.createDataFrame([(v, k) for k, v in NUMBERED.items()], "id long, word string").select(F.col("id").cast(kind).alias("id"), "word")
    names = ids.select(F.col("id").cast(kind).alias("id"), "word").unionByName(marks)
    out = rows
    for c in columns:
        out = out.withColumnRenamed(c, "id").join(names, "id").withColumnRenamed("word", c).drop("id")
    return out.select(*rows.columns)


def dense_ids(vocab: DataFrame) -> DataFrame:
    """``word, freq, id``: numbers from 0 by falling frequency, then word, 4 bytes each. Ranges are numbered on their own; only their sizes meet on the driver."""
    return numbered(vocab.select("word", "freq"), [F.desc("freq"), "word"]).select("word", "freq", F.col("node").cast("int").alias("id"))


def collisions(vocab: DataFrame) -> DataFrame:
    """Hashes that several words share."""
    return vocab.groupBy(F.xxhash64("word").alias("h64")).agg(F.count("*").alias("n_words")).where("n_words > 1")


def merge_local(parts: list[DataFrame]) -> DataFrame:
    """Vocabularies that pieces of a corpus made on their own, as one, numbered anew."""
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return dense_ids(out.groupBy("word").agg(F.sum("freq").alias("freq")))


def renumbered(parts: list[DataFrame]) -> DataFrame:
    """``piece, local_id, id``: for the numbers of each local vocabulary (``word, freq``) those of the merged one."""
    whole = merge_local(parts)
    out = None
    for i, p in enumerate(parts):
        row = dense_ids(p).select("word", F.col("id").alias("local_id")).join(whole, "word").select(F.lit(i).alias("piece"), "local_id", "id")
        out = row if out is None else out.unionByName(row)
    return out


def estimated_size(sents: DataFrame, error: float = 0.02) -> int:
    """About how many different words there are, without a shuffle of them."""
    return sents.select(F.explode("tokens").alias("word")).agg(F.approx_count_distinct("word", error)).first()[0]


def budget(types: int, mean_bytes: float = 12.0, most: float | None = None) -> dict[str, float]:
    """Bytes of a vocabulary of an estimated size: hashes in memory, words as text; ``over``: whether the hashes need more than ``most`` bytes."""
    hashes = 8.0 * types * 1.5
    return {"hash_bytes": hashes, "text_bytes": types * (mean_bytes + 1), "over": most is not None and hashes > most}


def ranks(vocab: DataFrame) -> DataFrame:
    """``word, freq, rank, percent_rank, cume_dist`` by falling frequency. Words of one frequency rank alike, so that ranks follow from running totals over frequencies, of which there are few."""
    by_freq = Window.orderBy(F.desc("freq"))
    steps = vocab.groupBy("freq").agg(F.count("*").alias("types"))
    upto = F.sum("types").over(by_freq)
    total = F.sum("types").over(Window.partitionBy())
    steps = steps.select("freq", (upto - F.col("types") + 1).cast("int").alias("rank"), F.coalesce(F.try_divide(upto - F.col("types"), total - 1), F.lit(0.0)).alias("percent_rank"), (upto / total).alias("cume_dist"))
    return vocab.join(steps, "freq").select("word", "freq", "rank", "percent_rank", "cume_dist")


def cumulative(vocab: DataFrame) -> DataFrame:
    """``freq, types, covered, words``: running totals of tokens and of words from the highest frequency on."""
    steps = vocab.groupBy("freq").agg(F.count("*").alias("types"))
    w = Window.orderBy(F.desc("freq")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return steps.select("freq", "types", F.sum(F.col("types") * F.col("freq")).over(w).alias("covered"), F.sum("types").over(w).alias("words"))


def zipf(vocab: DataFrame, top: int) -> DataFrame:
    """The ``top`` most frequent words with rank and share."""
    first = vocab.orderBy(F.desc("freq"), "word").limit(top)
    return first.withColumn("rank", F.dense_rank().over(Window.orderBy(F.desc("freq"))))


def coverage(vocab: DataFrame, steps: list[int]) -> DataFrame:
    """How many tokens the words of frequency ``step`` and more cover."""
    sums = [F.sum(F.when(F.col("freq") >= k, F.col("freq")).otherwise(0)).alias(f"c{k}") for k in steps]
    types = [F.count_if(F.col("freq") >= k).alias(f"t{k}") for k in steps]
    one = vocab.agg(*sums, *types)
    return one.select(F.inline(F.array(*(F.struct(F.lit(k).cast("long").alias("least_freq"), F.col(f"t{k}").alias("types"), F.col(f"c{k}").alias("tokens")) for k in steps))))


def oov(test: DataFrame, train: DataFrame) -> DataFrame:
    """Words of one vocabulary that the other lacks."""
    return test.join(train.select("word"), "word", "left_anti")


def shared(one: DataFrame, two: DataFrame) -> DataFrame:
    return one.select("word").intersect(two.select("word"))
