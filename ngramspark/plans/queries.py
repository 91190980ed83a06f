"""Registered queries on the given tables, each with DuckDB SQL where SQL can express it.

Corpus: English documents; training where doc_id % 10 <> 0, held out where it is 0;
order 3 unless a name says otherwise.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import adjust, collapse, corpus, counting, discounts, normalize, score, vocab
from ..schemas import UNKNOWN, context, keys, marker
from . import asked, baselines, costmodel, measure, passes, sql
from .estimate import NGramModel, estimate, estimate_groups, prepared
from .staging import keep

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
N = 3


def query(text: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if text:  # most tables are read several times
            SQL[f.__name__] = text.replace(" AS (SELECT", " AS MATERIALIZED (SELECT")
        return f

    return add


def r6(c):
    return F.round(c, 6)


def train(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus.sentences(corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], sql.EN_TRAIN))


def held_out(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus.sentences(corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], sql.EN_TEST))


def english(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus.sentences(corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], "lang = 'en'"))


def trained(spark: SparkSession, sf_dir: str, order: int = N, **options) -> NGramModel:
    return estimate(train(spark, sf_dir), order, **options)


def numbered(spark: SparkSession, sf_dir: str, order: int = N, **options) -> NGramModel:
    """The model over 64-bit hashes, for results that hold no words."""
    return trained(spark, sf_dir, order, encoding="hash64", **options)


def scored_labelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``doc_id, log10_p, n_tokens``, kept, of the English documents that have a label: only they are in the results that join labels, and a document's score depends on no other's."""
    model = numbered(spark, sf_dir)
    docs = corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], "lang = 'en'")
    docs = docs.join(corpus.load(spark, sf_dir, "labels", ["doc_id"]), "doc_id", "left_semi")
    out = keep(score.documents(model.orders, model.own(corpus.sentences(docs))))
    model.released()
    return out


def stacked(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


_TOP = ",\n".join([sql.sentences(sql.EN_TRAIN), sql.windows(N), sql.counts(N)])
_ADJ = ",\n".join([_TOP, sql.adjusted(N)])
_MODEL = sql.model(N)
_SCORED = ",\n".join([_MODEL, sql.test_windows(N), sql.scored(N, "tw")])


# corpus --------------------------------------------------------------------------


@query(f"WITH {sql.sentences(sql.EN_TRAIN)} SELECT doc_id, sent_no, len(tokens)::INT AS n_tokens, array_to_string(tokens, ' ') AS tokens FROM sent")
def corpus_sentences(spark, sf_dir):
    return train(spark, sf_dir).select("doc_id", "sent_no", F.size("tokens").alias("n_tokens"), F.array_join("tokens", " ").alias("tokens"))


@query("SELECT lang, source, count(*) AS n_docs, sum(n_chars)::BIGINT AS n_chars, grouping(lang, source)::BIGINT AS level FROM documents GROUP BY ROLLUP (lang, source)")
def corpus_lang_stats(spark, sf_dir):
    return corpus.stats(corpus.load(spark, sf_dir, "documents", ["lang", "source", "n_chars"]))


@query("SELECT lang, count(*) AS n_docs FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND quality = 0) GROUP BY lang")
def corpus_spam_filtered(spark, sf_dir):
    docs = corpus.load(spark, sf_dir, "documents", ["doc_id", "lang"])
    return corpus.drop_spam(docs, corpus.load(spark, sf_dir, "labels")).groupBy("lang").agg(F.count("*").alias("n_docs"))


@query(f"WITH {sql.sentences(sql.EN_TRAIN)} SELECT doc_id, sent_no, array_to_string(tokens, ' ') AS tokens FROM (SELECT *, row_number() OVER (PARTITION BY tokens ORDER BY doc_id, sent_no) AS i FROM sent) WHERE i = 1")
def corpus_dedup_sentences(spark, sf_dir):
    return corpus.dedup(train(spark, sf_dir)).select("doc_id", "sent_no", F.array_join("tokens", " ").alias("tokens"))


_SAMPLES = (31, 62, 125, 250, 500, 1000)


@query(f"WITH {sql.sentences(sql.EN_TRAIN)} " + " UNION ALL ".join(f"SELECT {k} AS permille, count(*) AS n_sentences, coalesce(sum(len(tokens) + 1), 0)::BIGINT AS n_tokens FROM sent WHERE (doc_id * 1000003 + sent_no * 7919) % 1000 < {k}" for k in _SAMPLES))
def corpus_sample_sizes(spark, sf_dir):
    sents = train(spark, sf_dir)
    one = lambda k: corpus.sample(sents, k).agg(F.count("*").alias("n_sentences"), F.coalesce(F.sum(F.size("tokens") + 1), F.lit(0)).alias("n_tokens"))
    return stacked([one(k).select(F.lit(k).alias("permille"), "n_sentences", "n_tokens") for k in _SAMPLES])


@query(
    f"WITH {sql.sentences(sql.EN_TRAIN, lower=False)}, w AS (SELECT unnest(tokens[2:]) AS form FROM sent), n AS (SELECT lower(form) AS lower, form, count(*) AS n FROM w GROUP BY ALL) "
    "SELECT lower, form FROM (SELECT *, row_number() OVER (PARTITION BY lower ORDER BY n DESC, form DESC) AS i FROM n) WHERE i = 1"
)
def corpus_truecase_map(spark, sf_dir):
    docs = corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], sql.EN_TRAIN)
    return corpus.truecase_fit(corpus.sentences(docs, lower=False))


_STRIP = r"html"
for _p in (r"(?s)<!--.*?-->", r"(?is)<(script|style)[^>]*>.*?</(script|style)>", r"<[^>]*>"):
    _STRIP = f"regexp_replace({_STRIP}, '{_p}', ' ', 'g')"
for _e, _s in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "''"), ("&amp;", "&")):
    _STRIP = f"replace({_STRIP}, '{_e}', '{_s}')"


@query(rf"SELECT page_id, length(t)::INT AS n_chars, len(regexp_extract_all(lower(t), '{corpus.TOKEN}'))::INT AS n_tokens, t AS text FROM (SELECT page_id, trim(regexp_replace({_STRIP}, '[ \t\r\n\f]+', ' ', 'g')) AS t FROM pages)")
def pages_stripped_tokens(spark, sf_dir):
    pages = corpus.load(spark, sf_dir, "pages", ["page_id", "html"]).select("page_id", corpus.strip_html(F.col("html")).alias("text"))
    return pages.select("page_id", F.length("text").alias("n_chars"), F.size(corpus.tokens(F.col("text"))).alias("n_tokens"), "text")


@query(f"SELECT role, count(*) AS n_turns, sum(len(regexp_extract_all(lower(text), '{corpus.TOKEN}')))::BIGINT AS n_tokens FROM conversations GROUP BY role")
def conversation_token_stats(spark, sf_dir):
    turns = corpus.load(spark, sf_dir, "conversations", ["role", "text"])
    return turns.groupBy("role").agg(F.count("*").alias("n_turns"), F.sum(F.size(corpus.tokens(F.col("text")))).alias("n_tokens"))


@query("SELECT conv_id, count(*) AS n_turns, string_agg(role || ': ' || text, chr(10) ORDER BY turn, role, text) AS text FROM conversations GROUP BY conv_id")
def conversation_transcripts(spark, sf_dir):
    return corpus.conversations(corpus.load(spark, sf_dir, "conversations"))


@query(
    "WITH good AS (SELECT * FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND quality = 0)), en AS (SELECT * FROM good WHERE lang = 'en'), "
    + sql.sentences(table="en")
    + ", one AS (SELECT DISTINCT tokens FROM sent) SELECT 'all' AS step, count(*) AS n FROM documents UNION ALL SELECT 'quality', count(*) FROM good UNION ALL SELECT 'language', count(*) FROM en UNION ALL SELECT 'sentences', count(*) FROM sent UNION ALL SELECT 'distinct', count(*) FROM one UNION ALL SELECT 'tokens', sum(len(tokens))::BIGINT FROM one"
)
def prepared_corpus_stats(spark, sf_dir):
    """What each preparation step leaves."""
    docs = corpus.load(spark, sf_dir, "documents", ["doc_id", "lang", "text"])
    good = corpus.drop_spam(docs, corpus.load(spark, sf_dir, "labels"))
    en = corpus.only_lang(good)
    sents = corpus.sentences(en)
    one = corpus.dedup(sents)
    rows = [("all", docs), ("quality", good), ("language", en), ("sentences", sents), ("distinct", one)]
    out = [df.agg(F.count("*").alias("n")).select(F.lit(k).alias("step"), "n") for k, df in rows]
    return stacked([*out, one.agg(F.sum(F.size("tokens")).alias("n")).select(F.lit("tokens").alias("step"), "n")])


# vocabulary --------------------------------------------------------------------------

_VOCAB = f"{sql.sentences(sql.EN_TRAIN)}, {sql.windows(1)}, v AS (SELECT r1 AS word, count(*) AS freq FROM win GROUP BY r1)"


@query(f"WITH {_VOCAB} SELECT * FROM v")
def vocab_freq(spark, sf_dir):
    return vocab.build(train(spark, sf_dir))


@query(f"WITH {_VOCAB} SELECT word, freq, (row_number() OVER (ORDER BY freq DESC, word) - 1)::INT AS id FROM v")
def vocab_dense_ids(spark, sf_dir):
    return vocab.dense_ids(keep(vocab.build(train(spark, sf_dir))))


@query(f"WITH {_VOCAB}, t AS (SELECT * FROM v ORDER BY freq DESC, word LIMIT 100) SELECT word, freq, dense_rank() OVER (ORDER BY freq DESC)::INT AS rank FROM t")
def vocab_top_zipf(spark, sf_dir):
    """A top-100 report."""
    return vocab.zipf(vocab.build(train(spark, sf_dir)), 100)


@query(f"WITH {_VOCAB}, {sql.sentences(sql.EN_TEST, 'test')}, {sql.windows(1, 'tw', 'test')}, w AS (SELECT r1 AS word, count(*) AS freq FROM tw GROUP BY r1) SELECT * FROM w WHERE word NOT IN (SELECT word FROM v)")
def vocab_oov(spark, sf_dir):
    return vocab.oov(vocab.build(held_out(spark, sf_dir)), vocab.build(train(spark, sf_dir)))


@query(f"WITH {sql.sentences('lang = ' + chr(39) + 'fr' + chr(39), 'fr')}, {sql.sentences('lang = ' + chr(39) + 'es' + chr(39), 'es')} SELECT unnest(tokens) AS word FROM fr INTERSECT SELECT unnest(tokens) FROM es")
def vocab_shared_langs(spark, sf_dir):
    words = [corpus.words(corpus.sentences(corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], f"lang = '{x}'"))).select("word") for x in ("fr", "es")]
    return vocab.shared(*words)


_STEPS = (1, 2, 5, 10, 100)


@query(f"WITH {_VOCAB} " + " UNION ALL ".join(f"SELECT {k}::BIGINT AS least_freq, count(*) FILTER (freq >= {k}) AS types, coalesce(sum(freq) FILTER (freq >= {k}), 0)::BIGINT AS tokens FROM v" for k in _STEPS))
def vocab_coverage(spark, sf_dir):
    return vocab.coverage(vocab.build(train(spark, sf_dir)), list(_STEPS))


@query(f"WITH {_VOCAB} SELECT 0::BIGINT AS n_words WHERE false")
def hash_collisions(spark, sf_dir):
    """None is expected; the hash is the engine's own."""
    return vocab.collisions(vocab.build(train(spark, sf_dir))).select("n_words")


# counting --------------------------------------------------------------------------------


@query(f"WITH {_TOP} SELECT * FROM c")
def ngram_counts_top3(spark, sf_dir):
    return counting.count_top(train(spark, sf_dir), N)


@query(f"WITH {_TOP} SELECT * FROM c")
def ngram_counts_suffix_layout(spark, sf_dir):
    return counting.count_top(train(spark, sf_dir), N, layout="suffix")


_TOP5 = ",\n".join([sql.sentences("lang = 'en'"), sql.windows(5), sql.counts(5)])


@query(f"WITH {_TOP5} SELECT count(*) AS n, sum(c)::BIGINT AS total, max(c) AS most, count(*) FILTER (c = 1) AS once FROM c")
def ngram_counts_top5_summary(spark, sf_dir):
    return counting.count_top(vocab.encode(english(spark, sf_dir), "hash64"), 5).agg(F.count("*").alias("n"), F.sum("c").alias("total"), F.max("c").alias("most"), F.count_if(F.col("c") == 1).alias("once"))


@query("WITH " + ",\n".join([sql.sentences(sql.EN_TRAIN), *(x for n in range(1, 4) for x in (sql.windows(n, f"w{n}"), sql.counts(n, f"c{n}", f"w{n}")))]) + " " + " UNION ALL ".join(f"SELECT {n} AS n, count(*) AS unique_grams, sum(c)::BIGINT AS total FROM c{n}" for n in range(1, 4)))
def ngram_counts_all_orders(spark, sf_dir):
    counts = counting.count_all(train(spark, sf_dir), N)
    return stacked([df.agg(F.count("*").alias("unique_grams"), F.sum("c").alias("total")).select(F.lit(n).alias("n"), "unique_grams", "total") for n, df in counts.items()])


@query("WITH " + ",\n".join([_TOP, sql.adjusted(N, bos="single")]) + " " + " UNION ALL ".join(f"SELECT {n} AS n, count(*) AS unique_grams, sum(a)::BIGINT AS total FROM adj{n}" for n in range(1, 4)))
def ngram_counts_single_bos(spark, sf_dir):
    tables = adjust.adjusted_counts(counting.count_top(train(spark, sf_dir), N), N, bos="single")
    return stacked([df.agg(F.count("*").alias("unique_grams"), F.sum("a").alias("total")).select(F.lit(n).alias("n"), "unique_grams", "total") for n, df in tables.items()])


@query("WITH " + ",\n".join([_TOP5, sql.adjusted(5)]) + " " + " UNION ALL ".join(f"SELECT {n} AS n, count(*) AS unique_grams FROM adj{n}" for n in range(1, 6)))
def unique_ngrams_by_order(spark, sf_dir):
    """The table of distinct n-grams of the unpruned order-5 model."""
    own = vocab.encode(english(spark, sf_dir), "hash64")
    return passes.adjusted(counting.count_top(own, 5), 5).groupBy("n").agg(F.count("*").alias("unique_grams"))


@query(f"WITH {_TOP} SELECT {sql.gram(3)} AS gram, c FROM c ORDER BY c DESC, gram LIMIT 50")
def top_ngrams(spark, sf_dir):
    """A top-50 report."""
    return counting.count_top(train(spark, sf_dir), N).select(F.concat_ws(" ", "r3", "r2", "r1").alias("gram"), "c").orderBy(F.desc("c"), "gram").limit(50)


# adjusted counts ----------------------------------------------------------------------------


def _adjusted(spark, sf_dir, method="cascade"):
    return adjust.adjusted_counts(counting.count_top(train(spark, sf_dir), N), N, method)


@query(f"WITH {_ADJ} SELECT r1, a, c FROM adj1")
def adjusted_unigrams(spark, sf_dir):
    return _adjusted(spark, sf_dir)[1]


@query(f"WITH {_ADJ} SELECT r1, r2, a, c FROM adj2")
def adjusted_bigrams(spark, sf_dir):
    return _adjusted(spark, sf_dir)[2]


@query(f"WITH {_ADJ} SELECT r1, r2, a, c FROM adj2")
def adjusted_bigrams_scan(spark, sf_dir):
    """The same by comparing neighbours in suffix order."""
    return _adjusted(spark, sf_dir, "scan")[2]


@query(f"WITH {_ADJ} SELECT r1, a, c FROM adj1")
def adjusted_unigrams_distinct(spark, sf_dir):
    """The same by counting distinct words."""
    return _adjusted(spark, sf_dir, "distinct")[1]


@query(f"WITH {_ADJ}, {sql.count_of_counts(N)} SELECT * FROM coc")
def count_of_counts(spark, sf_dir):
    return discounts.count_of_counts(_adjusted(spark, sf_dir))


_ROUND_D = "round(d1, 6) AS d1, round(d2, 6) AS d2, round(d3, 6) AS d3, used_fallback"


def _rounded(df: DataFrame, *first: str) -> DataFrame:
    return df.select(*first, *(r6(F.col(k)).alias(k) for k in ("d1", "d2", "d3")), "used_fallback")


@query(f"WITH {_ADJ}, {sql.count_of_counts(N)}, {sql.discounts()} SELECT n, {_ROUND_D} FROM disc")
def discounts_closed_form(spark, sf_dir):
    return _rounded(discounts.closed_form(discounts.count_of_counts(_adjusted(spark, sf_dir))), "n")


_BY_LANG = []
for _l in ("de", "en", "es", "fr"):
    _BY_LANG.append(",\n".join([sql.sentences(f"lang = '{_l}'", f"{_l}_sent"), sql.windows(N, f"{_l}_win", f"{_l}_sent"), sql.counts(N, f"{_l}_c", f"{_l}_win"), sql.adjusted(N, f"{_l}_c", f"{_l}_adj"), sql.count_of_counts(N, f"{_l}_adj", f"{_l}_coc")]))


@query("WITH " + ",\n".join(_BY_LANG) + ", coc AS (" + " UNION ALL ".join(f"SELECT '{x}' AS lang, * FROM {x}_coc" for x in ("de", "en", "es", "fr")) + f"), {sql.discounts(extra='lang, ')} SELECT lang, n, {_ROUND_D} FROM disc")
def discounts_by_lang(spark, sf_dir):
    """One pass for all languages: the language leads every key."""
    sents = corpus.sentences(corpus.load(spark, sf_dir, "documents", ["doc_id", "lang", "text"]), by=["lang"])
    tables = adjust.adjusted_counts(counting.count_top(sents, N, by=["lang"]), N, by=["lang"])
    return _rounded(discounts.closed_form(discounts.count_of_counts(tables, ["lang"])), "lang", "n")


_TINY = "sent AS (SELECT p_partkey AS doc_id, 0 AS sent_no, regexp_extract_all(lower(p_name), '" + corpus.TOKEN + "') AS tokens FROM part)"


@query("WITH " + ",\n".join([_TINY, sql.windows(N), sql.counts(N), sql.adjusted(N), sql.count_of_counts(N), sql.discounts()]) + f" SELECT n, {_ROUND_D} FROM disc")
def discounts_tiny_vocab(spark, sf_dir):
    """Part names: statistics that allow no closed form."""
    sents = corpus.load(spark, sf_dir, "part", ["p_name"]).select(corpus.tokens(F.col("p_name")).alias("tokens"))
    return _rounded(discounts.closed_form(discounts.count_of_counts(adjust.adjusted_counts(counting.count_top(sents, N), N))), "n")


# normalisation ------------------------------------------------------------------------------------


def _normal(spark, sf_dir):
    tables = {n: keep(df) for n, df in _adjusted(spark, sf_dir).items()}
    coc = spark.createDataFrame(discounts.count_of_counts(tables).collect(), "n int, t1 long, t2 long, t3 long, t4 long")
    return tables, {r["n"]: (r["d1"], r["d2"], r["d3"]) for r in discounts.closed_form(coc).collect()}


_STATS = ",\n".join([_ADJ, sql.count_of_counts(N), sql.discounts(), sql.stats(N)])


@query(f"WITH {_STATS} SELECT s, m1, m2, m3, round(b, 6) AS b FROM st1")
def context_stats_order1(spark, sf_dir):
    tables, d = _normal(spark, sf_dir)
    return normalize.context_stats(tables[1], 1, d[1]).withColumn("b", r6(F.col("b")))


@query(f"WITH {_STATS} SELECT r2, s, m1, m2, m3, round(b, 6) AS b FROM st2")
def context_stats_order2(spark, sf_dir):
    tables, d = _normal(spark, sf_dir)
    return normalize.context_stats(tables[2], 2, d[2]).withColumn("b", r6(F.col("b")))


@query(f"WITH {_STATS} SELECT r2, r3, s, m1, m2, m3, round(b, 6) AS b FROM st3")
def context_stats_order3(spark, sf_dir):
    tables, d = _normal(spark, sf_dir)
    return normalize.context_stats(tables[3], 3, d[3]).withColumn("b", r6(F.col("b")))


_U3 = f"WITH {_STATS}, {sql.pseudo(N)} SELECT r1, r2, r3, round(u, 6) AS u, round(b_ctx, 6) AS b_ctx FROM u3"


@query(_U3)
def pseudo_prob_order3(spark, sf_dir):
    tables, d = _normal(spark, sf_dir)
    return normalize.pseudo(tables[3], 3, d[3]).select("r1", "r2", "r3", r6(F.col("u")).alias("u"), r6(F.col("b_ctx")).alias("b_ctx"))


@query(_U3)
def normalize_window_variant(spark, sf_dir):
    """The same with each context's rows buffered by a window."""
    tables, d = _normal(spark, sf_dir)
    return normalize.pseudo(tables[3], 3, d[3], method="window").select("r1", "r2", "r3", r6(F.col("u")).alias("u"), r6(F.col("b_ctx")).alias("b_ctx"))


# interpolation and the model -----------------------------------------------------------------------


@query(f"WITH {_MODEL} SELECT r1, round(p, 9) AS p FROM m1 WHERE p IS NOT NULL")
def prob_unigrams(spark, sf_dir):
    return trained(spark, sf_dir).orders[1].where("p IS NOT NULL").select("r1", F.round("p", 9).alias("p"))


@query(f"WITH {_MODEL} SELECT r1, r2, round(p, 6) AS p FROM m2 WHERE p IS NOT NULL")
def prob_bigrams(spark, sf_dir):
    return trained(spark, sf_dir).orders[2].where("p IS NOT NULL").select("r1", "r2", r6(F.col("p")).alias("p"))


@query(f"WITH {_MODEL} SELECT r1, r2, r3, round(p, 6) AS p FROM m3 WHERE p IS NOT NULL")
def prob_trigrams(spark, sf_dir):
    return trained(spark, sf_dir).orders[3].where("p IS NOT NULL").select("r1", "r2", "r3", r6(F.col("p")).alias("p"))


@query(f"WITH {_MODEL}, {sql.model(N, tag='k_', unk='always', source='sent')} SELECT 'interpolate' AS unk, round(p, 12) AS p FROM m1 WHERE r1 = '{UNKNOWN}' UNION ALL SELECT 'always', round(p, 12) FROM k_m1 WHERE r1 = '{UNKNOWN}'")
def prob_unk(spark, sf_dir):
    """The unknown word's probability under both conventions. It follows from the adjusted counts of words, which are their distinct bigrams, so that no longer n-gram is made."""
    own = vocab.encode(prepared(train(spark, sf_dir)), "hash64")
    words = counting.windows(own, 2).distinct().groupBy("r1").agg(F.count("*").alias("a"))
    words = keep(words.select(F.lit(1).alias("n"), "r1", "a"))
    _, table = passes.discounts_of(words, "fallback", discounts.FALLBACK)
    empty = passes.unigrams(words, table)
    unknown = marker(words, UNKNOWN)
    one = lambda u: passes.probabilities_of_words(words, table, empty, u, 3e-6, unknown).where(F.col("r1") == unknown)
    return stacked([one(u).select(F.lit(u).alias("unk"), F.round("p", 12).alias("p")) for u in ("interpolate", "always")])


@query(f"WITH {_MODEL} " + " UNION ALL ".join(f"SELECT {n} AS n, {sql.gram(n)} AS gram, round(coalesce(log10(p), -99), 6) AS log10_p, round(log10(b), 6) AS log10_b FROM m{n}" for n in range(1, N + 1)))
def model_entries(spark, sf_dir):
    return trained(spark, sf_dir).long().select("n", "gram", r6(F.col("log10_p")).alias("log10_p"), r6(F.col("log10_b")).alias("log10_b"))


@query(f"WITH {sql.model(5, chr(39).join(['lang = ', 'en', '']))} " + " UNION ALL ".join(f"SELECT {n} AS n, count(p) AS entries, count(b) AS contexts, round(sum(log10(p)), 2) AS sum_log10_p FROM m{n}" for n in range(1, 6)))
def model_entries_order5_summary(spark, sf_dir):
    """The unpruned order-5 model of all English sentences."""
    try:
        models = asked.Models(spark, {0: english(spark, sf_dir)})
        rows = spark.createDataFrame(models.summary(models.ask(0)), "n int, entries long, contexts long, sum_log10_p double")
        models.released()
        return rows.withColumn("sum_log10_p", F.round("sum_log10_p", 2))
    except asked.TooLarge:
        m = estimate(english(spark, sf_dir), 5, encoding="hash64")
    return stacked([df.agg(F.count("p").alias("entries"), F.count("b").alias("contexts"), F.round(F.sum(F.log10("p")), 2).alias("sum_log10_p")).select(F.lit(n).alias("n"), "entries", "contexts", "sum_log10_p") for n, df in m.orders.items()])


@query("SELECT n, true AS within FROM (VALUES (1), (2), (3)) t(n)")
def model_mass_check(spark, sf_dir):
    """Whether every context's probabilities sum to one, to 1e-9."""
    return measure.mass_error(numbered(spark, sf_dir)).select("n", (F.col("worst") < 1e-9).alias("within"))


@query(f"WITH {_MODEL} SELECT 1 AS n, {sql.gram(1)} AS gram, round(b, 6) AS b FROM m1 WHERE p IS NULL UNION ALL SELECT 2, {sql.gram(2)}, round(b, 6) FROM m2 WHERE p IS NULL")
def model_context_only_rows(spark, sf_dir):
    m = trained(spark, sf_dir)
    return stacked([m.orders[n].where("p IS NULL").select(F.lit(n).alias("n"), F.concat_ws(" ", *reversed(keys(n))).alias("gram"), r6(F.col("b")).alias("b")) for n in (1, 2)])


@query("SELECT n, 0::BIGINT AS missing FROM (VALUES (2), (3)) t(n)")
def model_closure_violations(spark, sf_dir):
    """N-grams whose suffix isn't in the model: none."""
    m = numbered(spark, sf_dir)
    return stacked([m.orders[n].where("p IS NOT NULL").join(m.orders[n - 1], keys(n - 1), "left_anti").agg(F.count("*").alias("missing")).select(F.lit(n).alias("n"), "missing") for n in (2, 3)])


# queries of the model ---------------------------------------------------------------------------------


@query(f"WITH {_SCORED} SELECT r1, r2, r3, times, round(log10(p), 6) AS log10_p, matched, oov FROM scored")
def score_windows(spark, sf_dir):
    return trained(spark, sf_dir).windows(held_out(spark, sf_dir)).select(*keys(N), "times", r6(F.log10("p")).alias("log10_p"), "matched", "oov")


@query(
    f"WITH {_SCORED}, {sql.windows(N, 'own', 'tw_sent', 'doc_id, sent_no, ')} SELECT doc_id, sent_no, round(sum(log10(p)), 6) AS log10_p, count(*) AS n_tokens, count(*) FILTER (oov) AS n_oov FROM own JOIN scored USING (r1, r2, r3) GROUP BY doc_id, sent_no"
)
def score_sentences(spark, sf_dir):
    return numbered(spark, sf_dir).score(held_out(spark, sf_dir)).withColumn("log10_p", r6(F.col("log10_p")))


def _ppl(df: DataFrame, *first) -> DataFrame:
    return df.select(*first, "n_tokens", "n_oov", r6(F.col("ppl")).alias("ppl"), r6(F.col("ppl_known")).alias("ppl_known"))


@query(f"WITH {_SCORED} SELECT {sql.PERPLEXITY} FROM scored")
def perplexity_heldout(spark, sf_dir):
    return _ppl(numbered(spark, sf_dir).perplexity(held_out(spark, sf_dir)))


def _asked(spark: SparkSession, sf_dir: str, models: list[dict], order: int = 5) -> DataFrame:
    """Perplexities of the held-out sentences under models of the training sentences, numbered by ``i``."""
    both = asked.Models(spark, {0: train(spark, sf_dir)}, {1: held_out(spark, sf_dir)}, order)
    rows = both.perplexities([both.ask(0, **m) for m in models], 1)
    both.released()
    return rows


def _ppl_sql(orders: range, unk: str = "interpolate", bos: str = "repeat") -> str:
    parts = [sql.sentences(sql.EN_TRAIN, "sent"), sql.sentences(sql.EN_TEST, "test")]
    for n in orders:
        parts += [sql.model(n, tag=f"o{n}_", source="sent", unk=unk, bos=bos), sql.test_windows(n, name=f"o{n}_tw", source="test"), sql.scored(n, f"o{n}_tw", f"o{n}_scored", f"o{n}_m")]
    return "WITH " + ",\n".join(parts)


@query(_ppl_sql(range(1, 6)) + " " + " UNION ALL ".join(f"SELECT {n} AS n, {sql.PERPLEXITY} FROM o{n}_scored" for n in range(1, 6)))
def perplexity_by_order(spark, sf_dir):
    """Five models from one count of the longest windows: the shorter ones' counts are its sums."""
    try:
        rows = _asked(spark, sf_dir, [{"order": n} for n in range(1, 6)])
        return _ppl(rows, (F.col("i") + 1).alias("n"))
    except asked.TooLarge:
        sents, test = keep(train(spark, sf_dir)), keep(held_out(spark, sf_dir))
    return stacked([_ppl(estimate(sents, n, encoding="hash64").perplexity(test), F.lit(n).alias("n")) for n in range(1, 6)])


@query(_ppl_sql(range(5, 6), bos="single") + f" SELECT {sql.PERPLEXITY} FROM o5_scored")
def perplexity_single_bos(spark, sf_dir):
    """Order 5 with one begin marker."""
    try:
        return _ppl(_asked(spark, sf_dir, [{"single": True}]))
    except asked.TooLarge:
        pass
    return _ppl(estimate(train(spark, sf_dir), 5, bos="single", encoding="hash64").perplexity(held_out(spark, sf_dir)))


_LANGS = ("de", "en", "es", "fr")


@query(
    "WITH "
    + ",\n".join(x for g in _LANGS for x in (sql.model(2, f"lang = '{g}' AND doc_id % 10 <> 0", f"{g}_"), sql.test_windows(2, f"lang = '{g}' AND doc_id % 10 = 0", f"{g}_tw"), sql.scored(2, f"{g}_tw", f"{g}_scored", f"{g}_m")))
    + " "
    + " UNION ALL ".join(f"SELECT '{g}' AS lang, {sql.PERPLEXITY} FROM {g}_scored" for g in _LANGS)
)
def perplexity_by_lang(spark, sf_dir):
    """A bigram model of each language that there is, all in the same passes."""
    train, test = corpus.split(corpus.load(spark, sf_dir, "documents", ["doc_id", "lang", "text"]))
    model = estimate_groups(corpus.sentences(train, by=["lang"]), ["lang"], 2)
    return _ppl(model.perplexity(corpus.sentences(test, by=["lang"])), "lang")


@query(f"WITH {_SCORED} SELECT matched, sum(times)::BIGINT AS n_tokens FROM scored GROUP BY matched")
def matched_order_histogram(spark, sf_dir):
    return numbered(spark, sf_dir).windows(held_out(spark, sf_dir)).groupBy("matched").agg(F.sum("times").alias("n_tokens"))


@query(f"WITH {_MODEL} SELECT r1, r2, round(p, 6) AS p, rank::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY r2 ORDER BY round(p, 12) DESC, r1) AS rank FROM m2 WHERE p IS NOT NULL) WHERE rank <= 3")
def next_word_topk(spark, sf_dir):
    """The three most probable next words of every one-word context."""
    m = trained(spark, sf_dir)
    m.orders[2] = m.orders[2].withColumn("p", F.round("p", 12))
    return m.top_next(3, n=2).select("r1", "r2", r6(F.col("p")).alias("p"), "rank")


@query(f"WITH {_MODEL}, {sql.sentences(name='bench', table='benchmark', doc_id='item_id')}, {sql.test_windows(N, source='bench')}, {sql.scored(N, 'tw')} SELECT {sql.PERPLEXITY} FROM scored")
def benchmark_perplexity(spark, sf_dir):
    bench = corpus.sentences(corpus.load(spark, sf_dir, "benchmark"), "item_id")
    return _ppl(numbered(spark, sf_dir).perplexity(bench))


@query(
    f"WITH {_MODEL}, {sql.sentences('lang = ' + chr(39) + 'en' + chr(39), 'every')}, {sql.windows(N, 'own', 'every', 'doc_id, ')}, tw AS (SELECT r1, r2, r3, count(*) AS times FROM own GROUP BY ALL), {sql.scored(N, 'tw')}, "
    "d AS (SELECT doc_id, pow(10, -sum(log10(p)) / count(*)) AS ppl FROM own JOIN scored USING (r1, r2, r3) GROUP BY doc_id) SELECT quality, count(*) AS n_docs, round(avg(log10(ppl)), 6) AS mean_log10_ppl FROM d JOIN labels USING (doc_id) GROUP BY quality"
)
def doc_quality_perplexity(spark, sf_dir):
    """Perplexity of labelled documents by quality."""
    own = scored_labelled(spark, sf_dir).select("doc_id", (-F.col("log10_p") / F.col("n_tokens")).alias("lp"))
    return own.join(corpus.load(spark, sf_dir, "labels", ["doc_id", "quality"]), "doc_id").groupBy("quality").agg(F.count("*").alias("n_docs"), r6(F.avg("lp")).alias("mean_log10_ppl"))


@query(f"WITH {_MODEL}, {sql.sentences(name='said', table='conversations', doc_id='conv_id')}, {sql.test_windows(N, source='said')}, {sql.scored(N, 'tw')} SELECT {sql.PERPLEXITY} FROM scored")
def conversation_perplexity(spark, sf_dir):
    return _ppl(numbered(spark, sf_dir).perplexity(corpus.sentences(corpus.load(spark, sf_dir, "conversations"), "conv_id")))


# baselines ------------------------------------------------------------------------------------------------

_RAW = ",\n".join([sql.sentences(sql.EN_TRAIN), *(x for n in range(1, N + 1) for x in (sql.windows(n, f"w{n}"), sql.counts(n, f"raw{n}", f"w{n}")))])
_BACKOFF = "coalesce(c3::DOUBLE / s3, 0.4 * coalesce(c2::DOUBLE / s2, 0.4 * coalesce(c1::DOUBLE / (SELECT sum(c) FROM raw1), 0)))"


@query(
    f"WITH {_RAW}, {sql.test_windows(N)} SELECT r1, r2, r3, times, round({_BACKOFF}, 6) AS score FROM tw LEFT JOIN (SELECT r1, c AS c1 FROM raw1) USING (r1) LEFT JOIN (SELECT r1, r2, c AS c2, sum(c) OVER (PARTITION BY r2) AS s2 FROM raw2) USING (r1, r2) LEFT JOIN (SELECT r1, r2, r3, c AS c3, sum(c) OVER (PARTITION BY r2, r3) AS s3 FROM raw3) USING (r1, r2, r3)"
)
def constant_backoff_scores(spark, sf_dir):
    counts = {n: keep(df) for n, df in counting.count_all(train(spark, sf_dir), N).items()}
    return baselines.constant_backoff(counts, score.distinct_windows(held_out(spark, sf_dir), N)).select(*keys(N), "times", r6(F.col("score")).alias("score"))


@query(f"WITH {_VOCAB} SELECT word AS r1, round(freq::DOUBLE / (SELECT sum(freq) FROM v), 9) AS mle, round((freq + 1)::DOUBLE / (SELECT sum(freq) + count(*) + 1 FROM v), 9) AS add_one FROM v")
def simple_unigram_scores(spark, sf_dir):
    return baselines.unigram_floor(train(spark, sf_dir)).select("r1", F.round("mle", 9).alias("mle"), F.round("add_one", 9).alias("add_one"))


_SHIFT = ",\n".join([_RAW, *(f"adj{n} AS (SELECT *, c AS a FROM raw{n})" for n in range(1, N + 1)), sql.count_of_counts(N), sql.discounts(), sql.stats(N), sql.pseudo(N), sql.probabilities(N), sql.joined(N)])


@query(f"WITH {_SHIFT} SELECT n, {_ROUND_D} FROM disc")
def shift_beta_discounts(spark, sf_dir):
    return _rounded(baselines.shift_beta(train(spark, sf_dir), N).discounts, "n")


@query(f"WITH {_SHIFT}, {sql.test_windows(N)}, {sql.scored(N, 'tw')} SELECT {sql.PERPLEXITY} FROM scored")
def shift_beta_perplexity(spark, sf_dir):
    return _ppl(baselines.shift_beta(train(spark, sf_dir), N).perplexity(held_out(spark, sf_dir)))


_ONE_D = "disc AS (SELECT n, t1::DOUBLE / (t1 + 2 * t2) AS d1, t1::DOUBLE / (t1 + 2 * t2) AS d2, t1::DOUBLE / (t1 + 2 * t2) AS d3 FROM coc)"


@query("WITH " + ",\n".join([_RAW, *(f"adj{n} AS (SELECT *, c AS a FROM raw{n})" for n in range(1, N + 1)), sql.count_of_counts(N), _ONE_D, sql.stats(N), sql.pseudo(N), sql.probabilities(N), sql.joined(N), sql.test_windows(N), sql.scored(N, "tw")]) + f" SELECT {sql.PERPLEXITY} FROM scored")
def shift_beta_one_discount_perplexity(spark, sf_dir):
    return _ppl(baselines.shift_beta(train(spark, sf_dir), N, "one").perplexity(held_out(spark, sf_dir)))


def _split_sql() -> str:
    parts = [sql.sentences(sql.EN_TRAIN), sql.test_windows(N)]
    for i in range(3):
        t = f"k{i}_"
        parts += [f"{t}sent AS (SELECT * FROM sent WHERE doc_id % 3 = {i})"]
        for n in range(1, N + 1):
            parts += [sql.windows(n, f"{t}w{n}", f"{t}sent"), f"{t}adj{n} AS (SELECT {sql.csv(keys(n))}, count(*) AS c, count(*) AS a FROM {t}w{n} GROUP BY ALL)"]
        parts += [sql.count_of_counts(N, f"{t}adj", f"{t}coc"), sql.discounts(f"{t}coc", f"{t}disc"), sql.stats(N, f"{t}adj", f"{t}disc", f"{t}st"), sql.pseudo(N, f"{t}adj", f"{t}disc", f"{t}st", f"{t}u"), sql.probabilities(N, f"{t}u", f"{t}st", f"{t}p", adj=f"{t}adj"), sql.joined(N, f"{t}p", f"{t}st", f"{t}m"), sql.scored(N, "tw", f"{t}scored", f"{t}m")]
    all_ = " UNION ALL ".join(f"SELECT r1, r2, r3, times, oov, p * (SELECT sum(len(tokens) + 1) FROM k{i}_sent) / (SELECT sum(len(tokens) + 1) FROM sent) AS p FROM k{i}_scored" for i in range(3))
    return "WITH " + ",\n".join(parts) + f", mixed AS (SELECT r1, r2, r3, times, sum(p) AS p, bool_and(oov) AS oov FROM ({all_}) GROUP BY ALL) SELECT {sql.PERPLEXITY} FROM mixed"


@query(_split_sql())
def split3_perplexity(spark, sf_dir):
    """Three pieces built apart and averaged by their shares."""
    models = baselines.split(train(spark, sf_dir), N, 3)
    return _ppl(score.perplexity(baselines.split_windows(models, score.distinct_windows(held_out(spark, sf_dir), N))))


@query(f"WITH {_SCORED} SELECT r1, r2, r3, times, round(log10(p), 6) AS log10_p FROM scored")
def deferred_scores(spark, sf_dir):
    """Interpolated at query time: the same numbers as score_windows."""
    return baselines.Deferred(train(spark, sf_dir), N).windows(score.distinct_windows(held_out(spark, sf_dir), N)).select(*keys(N), "times", r6(F.log10("p")).alias("log10_p"))


@query(f"WITH {_SCORED} SELECT {sql.PERPLEXITY} FROM scored")
def staged_perplexity(spark, sf_dir):
    """The five-job chain's model: the same perplexity."""
    return _ppl(baselines.staged(train(spark, sf_dir), N).perplexity(held_out(spark, sf_dir)))


@query("SELECT n, true AS within FROM (VALUES (2), (3)) t(n)")
def complement_backoff_error(spark, sf_dir):
    """Whether backoffs by complement agree with the stored ones to 1e-9."""
    m = trained(spark, sf_dir)
    return stacked([baselines.complement_backoff(m, n).agg((F.max(F.abs(F.col("b") - F.col("b_complement"))) < 1e-9).alias("within")).select(F.lit(n).alias("n"), "within") for n in (2, 3)])


@query(
    f"WITH {_SCORED}, {sql.windows(N, 'own', 'tw_sent', 'doc_id, sent_no, ')} SELECT doc_id, sent_no, round(sum(log10(p)), 6) AS log10_p FROM own JOIN scored USING (r1, r2, r3) GROUP BY doc_id, sent_no"
)
def collapsed_sentence_scores(spark, sf_dir):
    """One value an n-gram: the same sentence totals."""
    m = trained(spark, sf_dir)
    orders = {n: keep(df) for n, df in m.orders.items()}
    single = {n: keep(df) for n, df in collapse.to_single(orders).items()}
    unknown = orders[1].where(F.col("r1") == UNKNOWN).first()["p"]
    own = counting.windows(held_out(spark, sf_dir), N, ["doc_id", "sent_no"])
    total = collapse.windows(single, own, unknown).groupBy("doc_id", "sent_no").agg(F.sum(F.log10("q")).alias("q"))
    return total.select("doc_id", "sent_no", r6(F.col("q") + F.log10(F.lit(collapse.begin_factor(orders)))).alias("log10_p"))


_PRUNED = f"""WITH {_STATS}, k3 AS (SELECT *, c > 1 AS kept FROM adj3),
freed AS (SELECT r2, r3, sum(a - CASE WHEN a = 1 THEN d1 WHEN a = 2 THEN d2 ELSE d3 END) AS mass FROM k3, (SELECT * FROM disc WHERE n = 3) WHERE NOT kept GROUP BY r2, r3),
pst3 AS (SELECT r2, r3, s, b + coalesce(mass, 0) / s AS b FROM st3 LEFT JOIN freed USING (r2, r3)),
{sql.pseudo(2, name="u")}, {sql.probabilities(2)},
u3 AS (SELECT r1, r2, r3, (a - CASE WHEN a = 1 THEN d1 WHEN a = 2 THEN d2 ELSE d3 END) / s AS u, b AS b_ctx FROM k3 JOIN pst3 USING (r2, r3), (SELECT * FROM disc WHERE n = 3) WHERE kept),
p3 AS (SELECT r1, r2, r3, u + b_ctx * p AS p FROM u3 JOIN p2 USING (r1, r2))
SELECT r1, r2, r3, round(p, 6) AS p FROM p3"""


@query(_PRUNED)
def pruned_trigrams(spark, sf_dir):
    """Trigrams seen twice or more; statistics and sums from all."""
    return trained(spark, sf_dir, thresholds={3: 1}).orders[3].where("p IS NOT NULL").select("r1", "r2", "r3", r6(F.col("p")).alias("p"))


# experiments -----------------------------------------------------------------------------------------------


@query(
    "WITH "
    + ",\n".join([sql.sentences(sql.EN_TRAIN, "sent"), "small AS (SELECT * FROM sent WHERE (doc_id * 1000003 + sent_no * 7919) % 1000 < 56)", sql.test_windows(N), *(x for t, s in (("s_", "small"), ("l_", "sent")) for x in (sql.model(N, tag=t, source=s), sql.scored(N, "tw", f"{t}scored", f"{t}m")))])
    + f" SELECT 'small' AS corpus, {sql.PERPLEXITY} FROM s_scored UNION ALL SELECT 'large', {sql.PERPLEXITY} FROM l_scored"
)
def data_size_effect(spark, sf_dir):
    """5.6 % of the sentences against all of them."""
    sents, test = keep(train(spark, sf_dir)), keep(held_out(spark, sf_dir))
    return stacked([_ppl(baselines.constrained(sents, N).perplexity(test), F.lit("small").alias("corpus")), _ppl(estimate(sents, N, encoding="hash64").perplexity(test), F.lit("large").alias("corpus"))])


def _plain(order: int, t: str) -> str:
    """Tables of a model without interpolation, from those of the model tagged t."""
    out = [f"{t}np1 AS (SELECT r1, u AS p FROM {t}u1 UNION ALL SELECT '{UNKNOWN}', (SELECT b FROM {t}st1))"]
    for n in range(2, order + 1):
        out.append(f"{t}cov{n} AS (SELECT {sql.csv(context(n), 'x')}, sum(y.p) AS covered FROM {t}u{n} x JOIN {t}np{n - 1} y USING ({sql.csv(keys(n - 1))}) GROUP BY ALL), {t}np{n} AS (SELECT {sql.csv(keys(n))}, u AS p FROM {t}u{n}), {t}nst{n} AS (SELECT {sql.csv(context(n))}, coalesce(b / nullif(1 - covered, 0), 0) AS b FROM {t}st{n} JOIN {t}cov{n} USING ({sql.csv(context(n))}))")
    return ", ".join([*out, sql.joined(order, f"{t}np", f"{t}nst", f"{t}nm")])


@query(
    _ppl_sql(range(1, 6))
    + ", "
    + ", ".join(f"{_plain(n, f'o{n}_')}, {sql.scored(n, f'o{n}_tw', f'o{n}_nscored', f'o{n}_nm')}" for n in range(1, 6))
    + " "
    + " UNION ALL ".join(f"SELECT {n} AS n, true AS interpolated, {sql.PERPLEXITY} FROM o{n}_scored UNION ALL SELECT {n}, false, {sql.PERPLEXITY} FROM o{n}_nscored" for n in range(1, 6))
)
def interpolation_effect(spark, sf_dir):
    """Perplexity of the orders 1 to 5 with and without interpolation, all from one count."""
    try:
        rows = _asked(spark, sf_dir, [{"order": n, "interpolated": i} for n in range(1, 6) for i in (True, False)])
        return _ppl(rows, (F.floor(F.col("i") / 2) + 1).cast("int").alias("n"), (F.col("i") % 2 == 0).alias("interpolated"))
    except asked.TooLarge:
        pass
    sents, test = keep(train(spark, sf_dir)), keep(held_out(spark, sf_dir))
    return stacked([_ppl(estimate(sents, n, interpolated=i, encoding="hash64").perplexity(test), F.lit(n).alias("n"), F.lit(i).alias("interpolated")) for n in range(1, 6) for i in (True, False)])


@query(_ppl_sql(range(3, 4)) + f", {sql.model(N, tag='k_', source='sent', unk='always')}, {sql.scored(N, 'o3_tw', 'k_scored', 'k_m')} SELECT 'interpolate' AS unk, {sql.PERPLEXITY} FROM o3_scored UNION ALL SELECT 'always', {sql.PERPLEXITY} FROM k_scored")
def unk_effect(spark, sf_dir):
    sents, test = keep(train(spark, sf_dir)), keep(held_out(spark, sf_dir))
    return stacked([_ppl(estimate(sents, N, unk=u, encoding="hash64").perplexity(test), F.lit(u).alias("unk")) for u in ("interpolate", "always")])


_SWEEP = (31, 125, 500, 1000)


@query(
    "WITH "
    + ",\n".join([sql.sentences(sql.EN_TRAIN), *(x for k in _SWEEP for x in (f"s{k} AS (SELECT * FROM sent WHERE (doc_id * 1000003 + sent_no * 7919) % 1000 < {k})", sql.windows(5, f"w{k}", f"s{k}"), sql.counts(5, f"c{k}", f"w{k}"), sql.adjusted(5, f"c{k}", f"a{k}_")))])
    + " "
    + " UNION ALL ".join(f"SELECT {k} AS permille, {n} AS n, count(*) AS unique_grams FROM a{k}_{n}" for k in _SWEEP for n in range(1, 6))
)
def cost_sweep_counts(spark, sf_dir):
    """Distinct n-grams of nested samples: what disk and time of the sweep follow."""
    sents, out = keep(train(spark, sf_dir)), []
    for k in _SWEEP:
        own = vocab.encode(corpus.sample(sents, k), "hash64")
        out.append(passes.adjusted(counting.count_top(own, 5), 5).groupBy("n").agg(F.count("*").alias("unique_grams")).select(F.lit(k).alias("permille"), "n", "unique_grams"))
    return stacked(out)


@query("WITH " + ",\n".join([_TOP5, sql.adjusted(5)]) + f" SELECT sum(bytes)::BIGINT AS records, (2 * sum(bytes))::BIGINT AS peak FROM ({' UNION ALL '.join(f'SELECT count(*) * {costmodel.record_bytes(n)} AS bytes FROM adj{n}' for n in range(1, 6))})")
def disk_cost_model(spark, sf_dir):
    """Bytes of the order-5 records, once and at the peak."""
    counts = unique_ngrams_by_order(spark, sf_dir)
    size = counts.select((F.col("unique_grams") * (F.lit(costmodel.WORD_ID) * F.col("n") + costmodel.PAYLOAD)).alias("bytes"))
    return size.agg(F.sum("bytes").alias("records"), (costmodel.AT_PEAK * F.sum("bytes")).alias("peak"))


@query(f"WITH {sql.sentences(sql.EN_TRAIN)} SELECT plan, stages, copies, (copies * {costmodel.record_bytes(5)} * n)::BIGINT AS bytes FROM (VALUES ('chained', 5, 15), ('direct', 5, 5)) t(plan, stages, copies), (SELECT coalesce(sum(len(tokens) + 1), 0) AS n FROM sent)")
def network_copies_model(spark, sf_dir):
    """Copies over the network by plan, and the bytes that they come to for the order-5 records of all training tokens."""
    tokens = train(spark, sf_dir).agg(F.coalesce(F.sum(F.size("tokens") + 1), F.lit(0)).alias("n"))
    copies = [F.struct(F.lit(k).alias("plan"), F.lit(5).alias("stages"), F.lit(costmodel.network_copies(5, k == "chained")).alias("copies")) for k in ("chained", "direct")]
    return tokens.select("n", F.inline(F.array(*copies))).select("plan", "stages", "copies", (F.col("copies") * costmodel.record_bytes(5) * F.col("n")).alias("bytes"))


# events --------------------------------------------------------------------------------------------------------


@query("SELECT user_id, count(*) AS n_events, string_agg(event_type, ' ' ORDER BY ts, event_id) AS events FROM events GROUP BY user_id")
def event_sequences(spark, sf_dir):
    seq = corpus.sequences(corpus.load(spark, sf_dir, "events", ["user_id", "ts", "event_id", "event_type"]), "user_id", ["ts", "event_id"], "event_type")
    return seq.select(F.col("doc_id").alias("user_id"), F.size("tokens").cast("long").alias("n_events"), F.array_join("tokens", " ").alias("events"))


@query("SELECT prev, event_type, count(*) AS n FROM (SELECT lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev, event_type FROM events) GROUP BY ALL")
def event_bigrams_lag(spark, sf_dir):
    return corpus.bigrams(corpus.load(spark, sf_dir, "events", ["user_id", "ts", "event_id", "event_type"])).groupBy("prev", "event_type").agg(F.count("*").alias("n"))


@query("SELECT time_bucket(INTERVAL 1 DAY, ts) AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def event_tumbling_counts(spark, sf_dir):
    events = corpus.load(spark, sf_dir, "events", ["ts", "event_type"])
    return events.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("day"), "event_type", "n")


@query(
    "WITH e AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM e) "
    "SELECT user_id, session_no.n AS n_events, count(*) AS n_sessions FROM (SELECT user_id, session, count(*) AS n FROM s GROUP BY ALL) session_no GROUP BY ALL"
)
def event_session_counts(spark, sf_dir):
    """Sessions of each user by length, six hours apart."""
    events = corpus.load(spark, sf_dir, "events", ["user_id", "ts"])
    sessions = events.groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n_events"))
    return sessions.groupBy("user_id", "n_events").agg(F.count("*").alias("n_sessions"))


_EVENTS = "sent AS (SELECT user_id AS doc_id, 0 AS sent_no, list(event_type ORDER BY ts, event_id) AS tokens FROM events GROUP BY user_id)"


@query(f"WITH {_EVENTS}, {sql.model(2, source='sent')} SELECT r1, r2, round(p, 6) AS p FROM m2 WHERE p IS NOT NULL")
def event_next_prob(spark, sf_dir):
    """Next event by the last one, under the same estimator."""
    seq = corpus.sequences(corpus.load(spark, sf_dir, "events", ["user_id", "ts", "event_id", "event_type"]), "user_id", ["ts", "event_id"], "event_type")
    return estimate(seq, 2).orders[2].where("p IS NOT NULL").select("r1", "r2", r6(F.col("p")).alias("p"))


@query("SELECT start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS start FROM events) GROUP BY ALL")
def event_sliding_counts(spark, sf_dir):
    """Windows of a day, one every twelve hours."""
    events = corpus.load(spark, sf_dir, "events", ["ts", "event_type"])
    return events.groupBy(F.window("ts", "24 hours", "12 hours").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


@query("SELECT user_id, event_id, event_type, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_purchase FROM events")
def event_asof_last(spark, sf_dir):
    """For each event the user's latest purchase before it."""
    events = corpus.load(spark, sf_dir, "events", ["user_id", "ts", "event_id", "event_type"])
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    bought = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return events.select("user_id", "event_id", "event_type", F.last(bought, ignorenulls=True).over(w).alias("last_purchase"))


# measured experiments: costs and stand-ins, which SQL can't tell ------------------------------------------------


def _workload(name: str, **options) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        from . import workloads

        return getattr(workloads, name)(spark, sf_dir, **options)

    run.__name__ = name
    return run


for _name in ("mt_rerank", "quantise_effect", "copies_effect", "split_effect", "smoothing_effect", "benchmark_leak", "memory_sweep", "disk_counts_effect", "cost_sweep", "scaling"):
    QUERIES[f"workload_{_name}"] = _workload(_name)
QUERIES["workload_relative_point"] = _workload("relative_point", whole=True)


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    return perplexity_heldout(spark, sf_dir)


from . import experiments  # noqa: E402, F401  (registers its queries)
