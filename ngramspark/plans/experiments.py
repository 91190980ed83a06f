"""More registered queries: variants of the estimator, storage forms, measures and small operators, each with its SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import adjust, corpus, counting, orders, quantize, score, trie, vocab
from ..schemas import UNKNOWN, context, keys
from ..sources import arpa
from . import asked, baselines, costmodel, measure, passes, sql
from .estimate import estimate
from .queries import _ADJ, _MODEL, _SCORED, _STRIP, _TOP, N, _plain, _ppl, english, held_out, numbered, query, r6, scored_labelled, stacked, train, trained
from .staging import keep, release, shared_folder

_EN = "lang = 'en'"


# corpus --------------------------------------------------------------------------------


@query(f"WITH {sql.sentences(sql.EN_TRAIN)} SELECT doc_id, sent_no, (j - 1)::INT AS pos, tokens[j] AS word FROM (SELECT *, unnest(range(1, len(tokens) + 1)) AS j FROM sent)")
def corpus_tokens(spark, sf_dir):
    """One row for each token."""
    return corpus.words(train(spark, sf_dir))


_FORMS = (
    "w AS (SELECT unnest(tokens[2:]) AS form FROM {s}), n AS (SELECT lower(form) AS lower, form, count(*) AS n FROM w GROUP BY ALL), "
    "forms AS (SELECT lower, form FROM (SELECT *, row_number() OVER (PARTITION BY lower ORDER BY n DESC, form DESC) AS i FROM n) WHERE i = 1)"
)


@query(f"WITH {sql.sentences(sql.EN_TRAIN, lower=False)}, {_FORMS.format(s='sent')} SELECT doc_id, sent_no, array_to_string(list_concat([coalesce(form, tokens[1])], tokens[2:]), ' ') AS text FROM sent LEFT JOIN forms ON lower(tokens[1]) = forms.lower")
def corpus_truecased(spark, sf_dir):
    """Sentences with their first word in its usual form."""
    sents = keep(corpus.sentences(corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], sql.EN_TRAIN), lower=False))
    return corpus.truecase(sents, corpus.truecase_fit(sents)).select("doc_id", "sent_no", F.array_join("tokens", " ").alias("text"))


@query(
    f"WITH good AS (SELECT * FROM documents d WHERE lang = 'en' AND NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND quality = 0)), {sql.sentences(table='good', lower=False)}, "
    f"one AS (SELECT doc_id, sent_no, tokens FROM (SELECT *, row_number() OVER (PARTITION BY tokens ORDER BY doc_id, sent_no) AS i FROM sent) WHERE i = 1), {_FORMS.format(s='one')} "
    "SELECT doc_id, count(*) AS n_sentences, sum(len(tokens))::BIGINT AS n_tokens, count(*) FILTER (form <> tokens[1]) AS n_recased FROM one LEFT JOIN forms ON lower(tokens[1]) = forms.lower GROUP BY doc_id"
)
def corpus_prepared(spark, sf_dir):
    """The whole preparation of the documents: quality, language, sentences, duplicates, true case."""
    from . import workloads

    cased = keep(workloads.prepare(spark, sf_dir)).select("doc_id", "sent_no", F.element_at("tokens", 1).alias("now"), F.size("tokens").alias("n"))
    plain = workloads.prepare(spark, sf_dir, truecased=False, lower=False).select("doc_id", "sent_no", F.element_at("tokens", 1).alias("was"))
    return cased.join(plain, ["doc_id", "sent_no"]).groupBy("doc_id").agg(F.count("*").alias("n_sentences"), F.sum("n").alias("n_tokens"), F.count_if(F.col("now") != F.col("was")).alias("n_recased"))


_PLAIN = rf"plain AS (SELECT page_id, trim(regexp_replace({_STRIP}, '[ \t\r\n\f]+', ' ', 'g')) AS text FROM pages)"


@query(f"WITH {_PLAIN}, {sql.sentences(table='plain', doc_id='page_id')} SELECT doc_id, count(*) AS n_sentences, sum(len(tokens))::BIGINT AS n_tokens FROM sent GROUP BY doc_id")
def pages_prepared(spark, sf_dir):
    """Raw pages without their markup, as sentences."""
    pages = corpus.load(spark, sf_dir, "pages", ["page_id", "html"]).select("page_id", corpus.strip_html(F.col("html")).alias("text"))
    return corpus.sentences(pages, "page_id").groupBy("doc_id").agg(F.count("*").alias("n_sentences"), F.sum(F.size("tokens")).alias("n_tokens"))


# vocabulary ------------------------------------------------------------------------------

_FREQ = f"{sql.sentences(sql.EN_TRAIN)}, {sql.windows(1)}, v AS (SELECT r1 AS word, count(*) AS freq FROM win GROUP BY r1)"


@query(f"WITH {_FREQ} SELECT word, rank() OVER (ORDER BY freq DESC)::INT AS rank, round(percent_rank() OVER (ORDER BY freq DESC), 6) AS percent_rank, round(cume_dist() OVER (ORDER BY freq DESC), 6) AS cume_dist FROM v")
def vocab_ranks(spark, sf_dir):
    """Where each word stands by frequency."""
    return vocab.ranks(vocab.build(train(spark, sf_dir))).select("word", "rank", F.round("percent_rank", 6).alias("percent_rank"), F.round("cume_dist", 6).alias("cume_dist"))


@query(f"WITH {_FREQ} SELECT freq, types, sum(types * freq) OVER (ORDER BY freq DESC)::BIGINT AS covered, sum(types) OVER (ORDER BY freq DESC)::BIGINT AS words FROM (SELECT freq, count(*) AS types FROM v GROUP BY freq)")
def vocab_cumulative(spark, sf_dir):
    """How many tokens the words of each frequency and above cover, by running totals."""
    return vocab.cumulative(vocab.build(train(spark, sf_dir)))


@query(f"WITH {_FREQ} SELECT types, (types * 8 * 1.5)::DOUBLE AS hash_bytes, round(types * (bytes::DOUBLE / types + 1), 3) AS text_bytes, types * 8 * 1.5 > 100000 AS over FROM (SELECT count(*) AS types, sum(strlen(word))::BIGINT AS bytes FROM v)")
def vocab_budget(spark, sf_dir):
    """Bytes of the vocabulary as hashes and as text, and whether the hashes exceed a budget of 100,000."""
    seen = vocab.build(train(spark, sf_dir)).agg(F.count("*").alias("types"), F.sum(F.octet_length("word")).alias("bytes"))
    row = seen.first()
    budget = vocab.budget(row["types"], row["bytes"] / max(1, row["types"]), most=100_000)
    return spark.createDataFrame([(row["types"], budget["hash_bytes"], round(budget["text_bytes"], 3), budget["over"])], "types long, hash_bytes double, text_bytes double, over boolean")


@query(f"WITH {_FREQ} SELECT true AS close FROM v LIMIT 1")
def vocab_estimated_size(spark, sf_dir):
    """Whether the estimated number of words lies within a tenth of the true one."""
    words = vocab.build(train(spark, sf_dir))
    return words.agg((F.abs(F.approx_count_distinct("word", 0.02) - F.count("*")) <= 0.1 * F.count("*")).alias("close"))


@query(f"WITH {sql.sentences(sql.EN_TRAIN)}, w AS (SELECT unnest(list_append(tokens, '</s>')) AS word FROM sent), v AS (SELECT word, count(*) AS freq FROM w GROUP BY word) SELECT word, freq, (row_number() OVER (ORDER BY freq DESC, word) - 1)::INT AS id FROM v")
def vocab_local_merged(spark, sf_dir):
    """Vocabularies that three pieces of the corpus made on their own, as one and numbered anew."""
    sents = train(spark, sf_dir)
    return vocab.merge_local([vocab.build(sents.where(F.pmod("doc_id", F.lit(3)) == i)) for i in range(3)])


@query(
    f"WITH {sql.sentences(sql.EN_TRAIN)}, piece AS (SELECT doc_id % 3 AS piece, unnest(tokens) AS word FROM sent), local_ids AS (SELECT piece, word, row_number() OVER (PARTITION BY piece ORDER BY count(*) DESC, word) - 1 AS local_id FROM piece GROUP BY piece, word), "
    "whole AS (SELECT word, row_number() OVER (ORDER BY count(*) DESC, word) - 1 AS id FROM piece GROUP BY word) SELECT piece::INT AS piece, local_id::INT AS local_id, id::INT AS id FROM local_ids JOIN whole USING (word)"
)
def vocab_renumbered(spark, sf_dir):
    """For each local number of three pieces the number in the whole vocabulary."""
    sents = train(spark, sf_dir)
    parts = [sents.where(F.pmod("doc_id", F.lit(3)) == i).select(F.explode("tokens").alias("word")).groupBy("word").agg(F.count("*").alias("freq")) for i in range(3)]
    return vocab.renumbered(parts)


@query(f"WITH {_SCORED} SELECT e AS encoding, {sql.PERPLEXITY} FROM scored, (VALUES ('text'), ('hash64'), ('dense32')) t(e) GROUP BY e")
def perplexity_by_encoding(spark, sf_dir):
    """Words as text, as 64-bit hashes and as dense numbers give the same model: one over each is counted, dealt and asked on its own, one on disk at a time."""
    sents, test, encodings, out, blobs = train(spark, sf_dir), held_out(spark, sf_dir), ("text", "hash64", "dense32"), [], None
    try:
        blobs = asked.TextBlobs({0: sents}, {1: test})
        for e in encodings:
            models = asked.Models(spark, {0: sents}, {1: test}, N, encoding=e, blobs=blobs)
            out.append(_ppl(models.perplexities([models.ask(0)], 1), F.lit(e).alias("encoding")))
            models.released()
            del models
        release(spark, blobs.kept)
    except asked.TooLarge:
        release(spark, blobs.kept)
        sents, test, out = keep(sents), keep(test), []
        for e in encodings:
            model = estimate(sents, N, encoding=e)
            out.append(keep(_ppl(model.perplexity(test), F.lit(e).alias("encoding"))))
            model.released()
    return stacked(out)


@query(f"WITH {_MODEL} " + " UNION ALL ".join(f"SELECT {n} AS n, {sql.gram(n)} AS gram, round(p, 6) AS p, round(b, 6) AS b FROM m{n}" for n in range(1, N + 1)))
def model_decoded(spark, sf_dir):
    """The entries of the model over hashes, with text put back."""
    m = numbered(spark, sf_dir).decoded()
    return stacked([df.select(F.lit(n).alias("n"), F.concat_ws(" ", *reversed(keys(n))).alias("gram"), r6(F.col("p")).alias("p"), r6(F.col("b")).alias("b")) for n, df in m.orders.items()])


# counts -----------------------------------------------------------------------------------


@query(f"WITH {_ADJ} SELECT r1, r2, r3, a, c FROM adj3")
def adjusted_trigrams(spark, sf_dir):
    return passes.one(passes.adjusted(counting.count_top(train(spark, sf_dir), N), N), 3, ["a", "c"])


@query(f"WITH {_ADJ} SELECT 1 AS n, count(*) AS n_rows, sum(a)::BIGINT AS total FROM adj1 UNION ALL SELECT 2, count(*), sum(a)::BIGINT FROM adj2 UNION ALL SELECT 3, count(*), sum(a)::BIGINT FROM adj3")
def adjusted_by_scan(spark, sf_dir):
    """All orders by comparing neighbours in suffix order."""
    tables = adjust.adjusted_counts(keep(counting.count_top(train(spark, sf_dir), N)), N, "scan")
    return stacked([df.agg(F.count("*").alias("n_rows"), F.sum("a").alias("total")).select(F.lit(n).alias("n"), "n_rows", "total") for n, df in tables.items()])


@query(f"WITH {_ADJ}, {sql.count_of_counts(N)} SELECT n, t1 AS \"1\", t2 AS \"2\", t3 AS \"3\", t4 AS \"4\" FROM coc")
def count_of_counts_pivot(spark, sf_dir):
    """Counts of counts as a matrix."""
    rows = passes.adjusted(counting.count_top(vocab.encode(train(spark, sf_dir)), N), N)
    return rows.where("a <= 4").groupBy("n").pivot("a", [1, 2, 3, 4]).count().na.fill(0)


@query(f"WITH {_TOP} SELECT r1, r2, r3, c, row_number() OVER (ORDER BY r1, r2, r3)::INT AS place FROM c ORDER BY place LIMIT 100")
def suffix_order_head(spark, sf_dir):
    """A report of the first 100 rows in suffix order."""
    return _head(orders.suffix_order(counting.count_top(train(spark, sf_dir), N), N), keys(N))


@query(f"WITH {_TOP} SELECT r1, r2, r3, c, row_number() OVER (ORDER BY r2, r3, r1)::INT AS place FROM c ORDER BY place LIMIT 100")
def context_order_head(spark, sf_dir):
    """A report of the first 100 rows in context order."""
    return _head(orders.context_order(counting.count_top(train(spark, sf_dir), N), N), [*context(N), "r1"])


def _head(rows: DataFrame, by: list[str]) -> DataFrame:
    first = rows.orderBy(*by).limit(100)
    return first.withColumn("place", F.row_number().over(Window.orderBy(*by)))


@query("SELECT x AS ordering, true AS sorted FROM (VALUES ('context'), ('suffix')) t(x)")
def orders_are_sorted(spark, sf_dir):
    """Whether each range of rows comes in the order asked for."""
    top = keep(counting.count_top(train(spark, sf_dir), N))
    rows = [("suffix", orders.is_sorted(orders.suffix_order(top, N, 4), keys(N))), ("context", orders.is_sorted(orders.context_order(top, N, 4), [*context(N), "r1"]))]
    return spark.createDataFrame(rows, "ordering string, sorted boolean")


@query(f"WITH {_TOP} SELECT r1, count(*) AS n_rows, sum(c)::BIGINT AS total, max(running)::BIGINT AS last FROM (SELECT r1, c, sum(c) OVER (PARTITION BY r1 ORDER BY r2, r3 ROWS UNBOUNDED PRECEDING) AS running FROM c) GROUP BY r1")
def running_totals(spark, sf_dir):
    """Running totals of counts in suffix order, by last word: the last one is the total."""
    w = Window.partitionBy("r1").orderBy("r2", "r3").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rows = counting.count_top(train(spark, sf_dir), N).withColumn("running", F.sum("c").over(w))
    return rows.groupBy("r1").agg(F.count("*").alias("n_rows"), F.sum("c").alias("total"), F.max("running").alias("last"))


# model ---------------------------------------------------------------------------------------

_THRESHOLDS = (3e-6, 1e-4)


def _gathered(threshold: float, t: str) -> str:
    """Probabilities of words where the unknown one takes all if its share is under a threshold."""
    share = "(SELECT b FROM st1) / (SELECT count(*) + 1 FROM adj1)"
    return f"{t} AS (SELECT r1, u + CASE WHEN {share} < {threshold} THEN 0 ELSE {share} END AS p FROM u1 UNION ALL SELECT '{UNKNOWN}', CASE WHEN {share} < {threshold} THEN (SELECT b FROM st1) ELSE {share} END)"


@query(f"WITH {_MODEL}, " + ", ".join(_gathered(x, f"g{i}") for i, x in enumerate(_THRESHOLDS)) + " " + " UNION ALL ".join(f"SELECT '{x}' AS threshold, round(sum(p), 9) AS total, round(max(p) FILTER (r1 = '{UNKNOWN}'), 12) AS p_unknown FROM g{i}" for i, x in enumerate(_THRESHOLDS)))
def prob_unk_concentrate(spark, sf_dir):
    """The unknown word takes the empty context's mass where its share would lie under a threshold."""
    rows = [(x, estimate(train(spark, sf_dir), N, unk="concentrate", unk_threshold=x).orders[1].where("p IS NOT NULL")) for x in _THRESHOLDS]
    return stacked([df.agg(F.round(F.sum("p"), 9).alias("total"), F.round(F.max(F.when(F.col("r1") == UNKNOWN, F.col("p"))), 12).alias("p_unknown")).select(F.lit(str(x)).alias("threshold"), "total", "p_unknown") for x, df in rows])


@query(f"WITH {_MODEL}, {_plain(N, '')} SELECT {sql.gram(3)} AS gram, round(p, 6) AS p FROM np3")
def prob_no_interpolation(spark, sf_dir):
    """Trigram probabilities of the model without interpolation."""
    return trained(spark, sf_dir, interpolated=False).orders[3].where("p IS NOT NULL").select(F.concat_ws(" ", "r3", "r2", "r1").alias("gram"), r6(F.col("p")).alias("p"))


@query(f"WITH {_MODEL} SELECT {sql.gram(3)} AS gram, round(p, 6) AS p FROM p3")
def prob_by_joins(spark, sf_dir):
    """The same probabilities, order by order with joins in place of the passes."""
    return trained(spark, sf_dir, normalize_method="join").orders[3].where("p IS NOT NULL").select(F.concat_ws(" ", "r3", "r2", "r1").alias("gram"), r6(F.col("p")).alias("p"))


@query(f"WITH {_MODEL} " + " UNION ALL ".join(f"SELECT {n} AS n, count(*) AS rows_in_file FROM m{n}" for n in range(1, N + 1)))
def model_arpa_header(spark, sf_dir):
    """The counts in the head of the model's text file."""
    path = f"{shared_folder(spark)}/{uuid.uuid4().hex}"
    arpa.write(trained(spark, sf_dir), path)
    found = F.regexp_extract("value", r"^ngram (\d+)=(\d+)$", 1), F.regexp_extract("value", r"^ngram (\d+)=(\d+)$", 2)
    return spark.read.text(path).where("value LIKE 'ngram %'").select(found[0].cast("int").alias("n"), found[1].cast("long").alias("rows_in_file"))


@query(f"WITH {_MODEL} " + " UNION ALL ".join(f"SELECT {n} AS n, {sql.gram(n)} AS gram, round(coalesce(log10(p), -99), 4) AS log10_p, round(log10(b), 4) AS log10_b FROM m{n}" for n in range(1, N + 1)))
def arpa_roundtrip(spark, sf_dir):
    """The entries as read back from the text file."""
    path = f"{shared_folder(spark)}/{uuid.uuid4().hex}"
    arpa.write(trained(spark, sf_dir), path, digits=12)
    return arpa.read(spark, path).long().select("n", "gram", F.round("log10_p", 4).alias("log10_p"), F.round("log10_b", 4).alias("log10_b"))


def _trie_sql() -> str:
    node = ", ".join(f"node{n} AS (SELECT *, row_number() OVER (ORDER BY {', '.join(f'r{k}' for k in range(1, n + 1))}) - 1 AS node FROM m{n})" for n in range(1, N + 1))
    rows = []
    for n in range(1, N + 1):
        parent = f"LEFT JOIN (SELECT {sql.csv(keys(n - 1))}, node AS parent FROM node{n - 1}) q USING ({sql.csv(keys(n - 1))})" if n > 1 else ""
        child = f"LEFT JOIN (SELECT {sql.csv(keys(n))}, min(node) AS first_child, max(node) AS last_child FROM node{n + 1} GROUP BY ALL) c USING ({sql.csv(keys(n))})" if n < N else ""
        rows.append(f"SELECT {n} AS n, node::BIGINT AS node, {'parent::BIGINT' if n > 1 else 'NULL::BIGINT'} AS parent, r{n} AS word, {'first_child::BIGINT' if n < N else 'NULL::BIGINT'} AS first_child, {'last_child::BIGINT' if n < N else 'NULL::BIGINT'} AS last_child FROM node{n} {parent} {child}")
    return f"WITH {_MODEL}, {node} " + " UNION ALL ".join(rows)


@query(_trie_sql())
def trie_nodes(spark, sf_dir):
    """The reversed trie: numbered nodes with parents and ranges of children."""
    built = trie.build(trained(spark, sf_dir).orders)
    return stacked([df.select(F.lit(n).alias("n"), "node", "parent", "word", "first_child", "last_child") for n, df in built.items()])


_BITS = (4, 8, 10)


def _quantised(bits: int, t: str) -> str:
    """Tables <t>m1 .. <t>mN of the quantised model, and its codebook <t>book."""
    out, book = [], []
    for n in range(1, N + 1):
        alone = f"r1 = '{UNKNOWN}'" if n == 1 else "false"
        bin_ = lambda k: f"greatest(0, least({2**bits - 1}, CASE WHEN w{k} = 0 THEN 0 ELSE floor(({k} - low_{k}) / w{k}) END))::INT"
        out.append(f"{t}l{n} AS (SELECT {sql.csv(keys(n))}, log10(p) AS lp, log10(b) AS lb FROM m{n})")
        out.append(f"{t}e{n} AS (SELECT min(lp) AS low_lp, (max(lp) - min(lp)) / {2**bits} AS wlp, min(lb) AS low_lb, (max(lb) - min(lb)) / {2**bits} AS wlb FROM {t}l{n})")
        out.append(f"{t}c{n} AS (SELECT q.*, CASE WHEN lp IS NULL THEN NULL WHEN {alone} THEN -1 ELSE {bin_('lp')} END AS p_code, CASE WHEN lb IS NULL THEN NULL ELSE {bin_('lb')} END AS b_code FROM {t}l{n} q, {t}e{n})")
        for kind, value in (("p", "lp"), ("b", "lb")):
            book.append(f"SELECT {n} AS n, '{kind}' AS kind, {kind}_code AS code, avg({value}) AS centre, count(*) AS n_values FROM {t}c{n} WHERE {value} IS NOT NULL GROUP BY ALL")
    out.append(f"{t}book AS (SELECT * FROM ({' UNION ALL '.join(book)}))")
    for n in range(1, N + 1):
        look = lambda k: f"(SELECT code, pow(10, centre) AS v FROM {t}book WHERE n = {n} AND kind = '{k}')"
        out.append(f"{t}m{n} AS (SELECT {sql.csv(keys(n), 'c')}, x.v AS p, y.v AS b FROM {t}c{n} c LEFT JOIN {look('p')} x ON p_code = x.code LEFT JOIN {look('b')} y ON b_code = y.code)")
    return ", ".join(out)


@query(f"WITH {_MODEL}, {_quantised(8, 'q8_')} SELECT n, kind, code, round(centre, 6) AS centre, n_values FROM q8_book")
def quantized_codebook(spark, sf_dir):
    """The codebook of the model in 8 bits."""
    m = trained(spark, sf_dir)
    return quantize.apply(m.orders, quantize.train(m.orders, 8))[1].withColumn("centre", r6(F.col("centre")))


@query(f"WITH {_SCORED}, " + ", ".join(f"{_quantised(b, f'q{b}_')}, {sql.scored(N, 'tw', f'q{b}_scored', f'q{b}_m')}" for b in _BITS) + f" SELECT 64 AS bits, {sql.PERPLEXITY} FROM scored UNION ALL " + " UNION ALL ".join(f"SELECT {b}, {sql.PERPLEXITY} FROM q{b}_scored" for b in _BITS))
def quantized_perplexity(spark, sf_dir):
    """Perplexity of the model as it is and in 4, 8 and 10 bits."""
    m = numbered(spark, sf_dir)
    rows = keep(score.distinct_windows(m.own(held_out(spark, sf_dir)), N))
    out = [_ppl(score.perplexity(score.windows(m.orders, rows)), F.lit(64).alias("bits"))]
    for b in _BITS:
        coded, book = quantize.apply(m.orders, quantize.train(m.orders, b))
        out.append(_ppl(score.perplexity(score.windows(quantize.decode(coded, keep(book)), rows)), F.lit(b).alias("bits")))
    return stacked(out)


@query(f"WITH {_MODEL} SELECT r1, r2, tile::INT AS tile FROM (SELECT r1, r2, ntile(16) OVER (ORDER BY round(p, 9), r1, r2) AS tile FROM p2)")
def prob_tiles(spark, sf_dir):
    """Sixteen bins of equal mass of the bigram probabilities."""
    rows = trained(spark, sf_dir).orders[2].where("p IS NOT NULL").select("r1", "r2", F.round("p", 9).alias("p"))
    return quantize.tiles(rows, 16, ["p", "r1", "r2"]).select("r1", "r2", "tile")


@query(f"WITH {_MODEL}, {_gathered(1, 'g')} SELECT 1 AS n, r1 AS gram, round(m1.p, 9) AS p, round(g.p, 9) AS p_other FROM m1 JOIN g USING (r1) WHERE abs(m1.p - g.p) > 1e-9")
def model_diff_unk(spark, sf_dir):
    """Words whose probability the unknown word's convention changes by more than 1e-9, among entries of order 1."""
    a, b = trained(spark, sf_dir), trained(spark, sf_dir, unk="always")
    return a.diff(b).where("n = 1").select("n", "gram", F.round("p", 9).alias("p"), F.round("p_other", 9).alias("p_other"))


@query(f"WITH {_MODEL} SELECT r1, r2, round(p, 6) AS p FROM m2 ORDER BY r1, r2 LIMIT 50 OFFSET 1000")
def model_page(spark, sf_dir):
    """A page of bigrams: the limit is the feature."""
    return trained(spark, sf_dir).page(2, 1000, 50).select("r1", "r2", r6(F.col("p")).alias("p"))


@query(f"WITH {_MODEL} SELECT r1, round(p, 9) AS p FROM m2 WHERE r2 = 'the' AND p IS NOT NULL")
def words_following(spark, sf_dir):
    """What may follow one word."""
    return trained(spark, sf_dir).following(["the"]).select("r1", F.round("p", 9).alias("p"))


@query(f"WITH {_MODEL} SELECT r1, r2, r3, round(p, 6) AS p FROM m3 WHERE r1 = 'the' AND r2 = 'of'")
def grams_ending_with(spark, sf_dir):
    """Trigrams with two given last words."""
    return trained(spark, sf_dir).ending_with(["of", "the"], 3).select(*keys(3), r6(F.col("p")).alias("p"))


@query(f"WITH {_SCORED} SELECT round(count(*) FILTER (oov) * 1.0 / count(*), 9) AS types_rate, round(sum(times) FILTER (oov)::DOUBLE / sum(times), 9) AS oov_rate FROM scored")
def oov_rate(spark, sf_dir):
    """The share of unknown words, of tokens and of distinct windows."""
    rows = keep(numbered(spark, sf_dir).windows(held_out(spark, sf_dir)))
    of_types = rows.agg(F.round(F.count_if("oov") / F.count("*"), 9).alias("types_rate"))
    return of_types.crossJoin(F.broadcast(measure.oov_rate(score.perplexity(rows)).select(F.round("oov_rate", 9).alias("oov_rate"))))  # one row each


@query(f"WITH {_MODEL} " + " UNION ALL ".join(f"SELECT {n} AS n, count(p) AS entries, count(b) AS contexts, count(p) + count(b) AS n_values FROM m{n}" for n in range(1, N + 1)))
def model_values(spark, sf_dir):
    """Numbers stored for each order: probabilities and backoffs."""
    return numbered(spark, sf_dir).describe()


_SMALL = "sent AS (SELECT p_partkey AS doc_id, 0 AS sent_no, string_split(lower(p_name), ' ') AS tokens FROM part)"


@query(f"WITH {_SMALL}, {sql.model(2, source='sent')} " + " UNION ALL ".join(f"SELECT {n} AS n, {sql.gram(n)} AS gram, round(p, 9) AS p, round(b, 9) AS b FROM m{n}" for n in (1, 2)))
def resident_model(spark, sf_dir):
    """The model of all part names, made in memory; its SQL is that of the estimator."""
    return _told(spark, baselines.resident((r["tokens"] for r in _parts(spark, sf_dir).toLocalIterator()), 2))


@query(f"WITH {_SMALL}, {sql.model(2, source='sent')} " + " UNION ALL ".join(f"SELECT {n} AS n, {sql.gram(n)} AS gram, round(p, 9) AS p, round(b, 9) AS b FROM m{n}" for n in (1, 2)))
def resident_model_disk_counts(spark, sf_dir):
    """The same with counting on disk."""
    return _told(spark, baselines.resident_disk_counts(_parts(spark, sf_dir), 2))


def _parts(spark, sf_dir) -> DataFrame:
    parts = corpus.load(spark, sf_dir, "part", ["p_partkey", "p_name"])
    return parts.select(F.col("p_partkey").alias("doc_id"), F.lit(0).alias("sent_no"), F.split(F.lower("p_name"), " ").alias("tokens"))


def _told(spark, model) -> DataFrame:
    rows = [(n, " ".join(g), None if p is None else round(p, 9), None if b is None else round(b, 9)) for n, entries in model.items() for g, (p, b) in entries.items()]
    return spark.createDataFrame(rows, "n int, gram string, p double, b double")


# measures -------------------------------------------------------------------------------------


@query(
    f"WITH {_SCORED}, {sql.sentences(_EN, 'every')}, {sql.windows(N, 'own', 'every', 'doc_id, ')}, ew AS (SELECT r1, r2, r3, count(*) AS times FROM own GROUP BY ALL), {sql.scored(N, 'ew', 'es')}, "
    "d AS (SELECT doc_id, round(-sum(log10(p)) / count(*), 9) AS lp FROM own JOIN es USING (r1, r2, r3) GROUP BY doc_id), r AS (SELECT quality, lp, rank() OVER (ORDER BY lp) + (count(*) OVER (PARTITION BY lp) - 1) / 2.0 AS rank FROM d JOIN labels USING (doc_id)) "
    "SELECT round((sum(rank) FILTER (quality = 0) - count(*) FILTER (quality = 0) * (count(*) FILTER (quality = 0) + 1) / 2.0) / (count(*) FILTER (quality = 0) * count(*) FILTER (quality = 1)), 6) AS auc, round(corr(lp, quality), 6) AS corr, count(*) AS n_docs FROM r"
)
def quality_auc(spark, sf_dir):
    """How well perplexity tells documents labelled as bad from good ones: area under the curve, and correlation."""
    lp = scored_labelled(spark, sf_dir).select("doc_id", F.round(-F.col("log10_p") / F.col("n_tokens"), 9).alias("lp"))
    return measure.auc(lp.join(corpus.load(spark, sf_dir, "labels", ["doc_id", "quality"]), "doc_id"), "lp", F.col("quality") == 0, "quality")


def _bleu_sql() -> str:
    """Hypotheses without their last word against whole sentences, by language."""
    grams = " UNION ALL ".join(f"SELECT lang, id, {n} AS n, {side} AS h, array_to_string({col}[i:i + {n - 1}], ' ') AS gram FROM (SELECT *, unnest(range(1, len({col}) - {n - 2})) AS i FROM pairs WHERE len({col}) >= {n})" for n in range(1, 5) for side, col in ((1, "hyp"), (0, "ref")))
    logs = " + ".join(f"ln(m{n}::DOUBLE / c{n})" for n in range(1, 5))
    return (
        "WITH en AS (SELECT * FROM documents WHERE doc_id % 10 = 0), "
        + sql.sentences(table="en").replace("SELECT doc_id, (i - 1)", "SELECT doc_id, lang, (i - 1)").replace("SELECT doc_id AS doc_id, string_split", "SELECT doc_id AS doc_id, lang, string_split").replace("FROM (SELECT doc_id, parts", "FROM (SELECT doc_id, lang, parts")
        + f", pairs AS (SELECT lang, doc_id || '-' || sent_no AS id, tokens[:-2] AS hyp, tokens AS ref FROM sent WHERE len(tokens) >= 2), g AS (SELECT lang, id, n, gram, sum(h) AS h, sum(1 - h) AS r FROM ({grams}) GROUP BY ALL), "
        "s AS (SELECT lang, " + ", ".join(f"sum(least(h, r)) FILTER (n = {n}) AS m{n}, sum(h) FILTER (n = {n}) AS c{n}" for n in range(1, 5)) + " FROM g GROUP BY lang), l AS (SELECT lang, sum(len(hyp)) AS hl, sum(len(ref)) AS rl FROM pairs GROUP BY lang) "
        f"SELECT lang, round(100 * exp(({logs}) / 4 + least(0, 1 - rl::DOUBLE / hl)), 6) AS bleu FROM s JOIN l USING (lang)"
    )


@query(_bleu_sql())
def bleu_demo(spark, sf_dir):
    """BLEU of held-out sentences without their last word against the whole ones, by language."""
    sents = corpus.sentences(corpus.load(spark, sf_dir, "documents", ["doc_id", "lang", "text"], "doc_id % 10 = 0"), by=["lang"])
    pairs = sents.where(F.size("tokens") >= 2).select("lang", F.concat_ws("-", "doc_id", "sent_no").alias("id"), F.slice("tokens", F.lit(1), F.size("tokens") - 1).alias("hyp"), F.col("tokens").alias("ref"))
    return measure.bleu(keep(pairs), ["lang"]).withColumn("bleu", r6(F.col("bleu")))


_RAMS = (1 << 20, 16 << 20, 256 << 20)


@query(
    "SELECT lang, size::BIGINT AS size, ram::BIGINT AS ram, runs::BIGINT AS runs, arity::BIGINT AS arity, passes::BIGINT AS passes, (passes * ceil(size / 67108864.0))::BIGINT AS reads FROM (SELECT *, CASE WHEN runs = 1 THEN 0 ELSE ceil(ln(runs) / ln(arity) - 1e-12) END AS passes FROM (SELECT lang, size, ram, greatest(1, ceil(size::DOUBLE / ram)) AS runs, greatest(2, ram // 67108864) AS arity "
    f"FROM (SELECT lang, coalesce(sum(strlen(text)), 0)::BIGINT AS size FROM documents GROUP BY lang) a, (SELECT unnest({list(_RAMS)}::BIGINT[]) AS ram) b))"
)
def merge_cost_model(spark, sf_dir):
    """Runs, arity, passes and buffers read of external merge sorts of each language's texts."""
    docs = corpus.load(spark, sf_dir, "documents", ["lang", "text"])
    sizes = docs.groupBy("lang").agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).alias("size")).collect()
    rows = [(x["lang"], x["size"], r, *(costmodel.merge_sort(x["size"], r)[k] for k in ("runs", "arity", "passes", "reads"))) for x in sizes for r in _RAMS]
    return spark.createDataFrame(rows, "lang string, size long, ram long, runs long, arity long, passes long, reads long")


@query(
    "WITH " + ",\n".join([sql.sentences(_EN), sql.windows(5), sql.counts(5), sql.adjusted(5)]) + f", contexts AS (SELECT count(*) AS n FROM ({' UNION ALL '.join(f'SELECT DISTINCT {n} AS n, {sql.csv(context(n))}{", NULL" * (5 - n)} FROM adj{n}' for n in range(2, 6))})), v AS (SELECT count(*) AS types, sum(strlen(r1) + 1) AS text FROM adj1) "
    f"SELECT (SELECT sum(bytes) FROM ({' UNION ALL '.join(f'SELECT count(*) * {costmodel.record_bytes(n)} AS bytes FROM adj{n}' for n in range(1, 6))}))::BIGINT AS records, (4 * contexts.n + v.text)::BIGINT AS side, (types * 12)::BIGINT AS vocabulary_ram FROM contexts, v"
)
def disk_and_memory_model(spark, sf_dir):
    """Bytes of records, of saved backoffs with the vocabulary, and of the vocabulary's hashes in memory, of the order-5 model."""
    sents = keep(english(spark, sf_dir))
    rows = keep(passes.adjusted(counting.count_top(sents, 5), 5), "files", "n")
    unique = {r["n"]: r["k"] for r in rows.groupBy("n").agg(F.count("*").alias("k")).collect()}
    contexts = rows.where("n > 1").select("n", *keys(5)[1:]).distinct().count()
    text = rows.where("n = 1").agg(F.sum(F.octet_length("r1") + 1)).first()[0]
    found = costmodel.disk_bytes(unique, contexts, text)
    return spark.createDataFrame([(found["records"], found["side"], int(costmodel.vocabulary_ram(unique[1])))], "records long, side long, vocabulary_ram long")


# events -------------------------------------------------------------------------------------------


@query("SELECT event_type, json_extract(props, '$.k')::INT % 10 AS last_digit, count(*) AS n FROM events GROUP BY ALL")
def event_props(spark, sf_dir):
    """Events by a field of their JSON properties."""
    events = corpus.load(spark, sf_dir, "events", ["event_type", "props"])
    return events.select("event_type", (F.get_json_object("props", "$.k").cast("int") % 10).alias("last_digit")).groupBy("event_type", "last_digit").agg(F.count("*").alias("n"))


@query("SELECT user_id, event_id, count(*) OVER w AS n_before, round(sum(value) OVER w, 6) AS total FROM events WINDOW w AS (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW)")
def event_recent(spark, sf_dir):
    """For each event the user's events of the hour before."""
    from ..streaming.events import recent

    rows = recent(corpus.load(spark, sf_dir, "events", ["user_id", "ts", "event_id", "value"]), 3600)
    return rows.select("user_id", "event_id", "n_before", r6(F.col("total")).alias("total"))


@query(
    "WITH e AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM e) "
    "SELECT user_id, event_id, first_value(event_type) OVER w AS first_type, nth_value(event_type, 2) OVER w AS second_type, last_value(event_type) OVER w AS last_type FROM s WINDOW w AS (PARTITION BY user_id, session ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"
)
def event_session_edges(spark, sf_dir):
    """The first, second and last event of the session that each event belongs to."""
    from ..streaming.events import session_edges

    return session_edges(corpus.load(spark, sf_dir, "events", ["user_id", "ts", "event_id", "event_type"]), "6 hours")


@query("WITH n AS (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) SELECT user_id, max(n) FILTER (event_type = 'click') AS clicks, count(*) FILTER (n > 1) AS kinds_repeated, round(max(n)::DOUBLE / sum(n), 6) AS top_share FROM n GROUP BY user_id")
def event_profiles(spark, sf_dir):
    """A map of each user's events by type, and what is read from it."""
    counts = corpus.load(spark, sf_dir, "events", ["user_id", "event_type"]).groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    profile = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("profile"))
    total = F.aggregate(F.map_values("profile"), F.lit(0).cast("long"), lambda a, x: a + x)
    shares = F.transform_values("profile", lambda k, v: v / total)
    return profile.select("user_id", F.try_element_at("profile", F.lit("click")).alias("clicks"), F.size(F.map_filter("profile", lambda k, v: v > 1)).cast("long").alias("kinds_repeated"), r6(F.array_max(F.map_values(shares))).alias("top_share"))
