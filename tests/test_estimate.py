"""The estimator against worked numbers, a resident oracle, and its own variants."""

import pytest
from pyspark.sql import functions as F

from ngramspark.operators import adjust, corpus, counting, discounts, normalize, orders, vocab
from ngramspark.plans import baselines, measure, passes
from ngramspark.plans.estimate import estimate, estimate_groups, prepared
from ngramspark.plans.staging import keep, keep_dealt
from ngramspark.schemas import keys

TOY = ["the cat sat", "the cat ran", "a cat sat", "the dog sat", "a dog ran home"]


def sents(spark, lines):
    return spark.createDataFrame([(i, 0, x.split()) for i, x in enumerate(lines)], "doc_id long, sent_no int, tokens array<string>")


@pytest.fixture(scope="module")
def toy(spark):
    return estimate(sents(spark, TOY), 2)


@pytest.fixture(scope="module")
def english(spark, sf_dir):
    docs = corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], "lang = 'en'")
    train, test = corpus.split(docs)
    return corpus.sentences(train).cache(), corpus.sentences(test).cache()


def as_dict(model):
    return {tuple(reversed([r[k] for k in keys(n)])): (r["p"], r["b"]) for n, df in model.orders.items() for r in df.collect()}


def test_worked_example(toy):
    assert [tuple(r) for r in toy.counts_of_counts.orderBy("n").collect()] == [(1, 3, 4, 1, 0), (2, 9, 3, 2, 0)]
    d = [tuple(r)[1:4] for r in toy.discounts.orderBy("n").collect()]
    assert d[0] == pytest.approx((3 / 11, 79 / 44, 3)) and d[1] == pytest.approx((0.6, 0.8, 3))
    got = as_dict(toy)
    assert toy.b_empty == pytest.approx(0.785714285714) and toy.vocab_size == 9
    for g, p in ((("<unk>",), 0.087301587302), (("a",), 0.139249639250), (("<s>", "the"), 0.105829725830), (("the", "dog"), 0.180892255892), (("home", "</s>"), 0.452380952381)):
        assert got[g][0] == pytest.approx(p)
    assert got[("<s>",)] == (None, pytest.approx(0.76)) and got[("sat",)][1] == pytest.approx(1.0)


def test_sort_orders(spark):
    rows = spark.createDataFrame([tuple(reversed(x)) for x in ("ZBA", "ZAB", "BBB")], "r1 string, r2 string, r3 string")
    read = lambda df: ["".join(reversed(r)) for r in df.collect()]
    assert read(orders.suffix_order(rows, 3, 1)) == ["ZBA", "ZAB", "BBB"]
    assert read(orders.context_order(rows, 3, 1)) == ["ZAB", "BBB", "ZBA"]
    assert orders.is_sorted(orders.suffix_order(rows, 3, 1), ["r1", "r2", "r3"])


@pytest.mark.parametrize("order", [1, 2, 3])
def test_against_resident_oracle(spark, english, order):
    lines = [r["tokens"] for r in english[0].where("doc_id < 60").collect()]
    want = baselines.resident(lines, order)
    got = as_dict(estimate(english[0].where("doc_id < 60"), order))
    flat = {g: v for n in want for g, v in want[n].items()}
    assert set(got) == set(flat)
    for g, (p, b) in flat.items():
        assert got[g][0] == (None if p is None else pytest.approx(p, rel=1e-12))
        assert got[g][1] == (None if b is None else pytest.approx(b, rel=1e-12))


def test_variants_agree(spark, english):
    top = counting.count_top(english[0], 3).cache()
    tables = {m: adjust.adjusted_counts(top, 3, m) for m in ("cascade", "distinct", "scan")}
    for n in (1, 2):
        for m in ("distinct", "scan"):
            assert tables["cascade"][n].exceptAll(tables[m][n]).isEmpty() and tables[m][n].exceptAll(tables["cascade"][n]).isEmpty()
    assert counting.count_top(english[0], 3, "suffix").exceptAll(top).isEmpty()
    d = (0.7, 1.0, 1.4)
    joined, window = (normalize.pseudo(tables["cascade"][2], 2, d, method=m).select("r1", "r2", F.round("u", 9), F.round("b_ctx", 9)) for m in ("join", "window"))
    assert joined.exceptAll(window).isEmpty()


def test_sums(spark, english):
    model = estimate(english[0], 3)
    assert measure.mass_error(model).agg(F.max("worst")).first()[0] < 1e-9
    for options in ({"bos": "single"}, {"interpolated": False}, {"thresholds": {3: 1}}, {"unk": "always"}):
        assert measure.mass_error(estimate(english[0], 3, **options)).agg(F.max("worst")).first()[0] < 1e-9, options
    top = counting.count_top(english[0], 3)
    assert top.agg(F.sum("c")).first()[0] == english[0].agg(F.sum(F.size("tokens") + 1)).first()[0]
    tables = adjust.adjusted_counts(top, 3)
    assert tables[1].agg(F.sum("a")).first()[0] == tables[2].count()


def test_literal_top_bucket_would_lose_mass(spark, english):
    """With 3 counted as exactly 3, contexts of frequent words lose mass."""
    table = adjust.adjusted_counts(counting.count_top(english[0], 2), 2)[2]
    d = (0.7, 1.1, 1.4)
    good = normalize.pseudo(table, 2, d).groupBy("r2").agg((F.sum("u") + F.first("b_ctx")).alias("x"))
    assert good.where(F.abs(F.col("x") - 1) > 1e-9).isEmpty()
    bad = table.groupBy("r2").agg((d[0] * F.count_if(F.col("a") == 1) + d[1] * F.count_if(F.col("a") == 2) + d[2] * F.count_if(F.col("a") == 3)).alias("m"), F.sum(discounts.discount(F.col("a"), d)).alias("freed"))
    assert not bad.where("freed - m > 1e-9").isEmpty()


def test_degenerate(spark):
    same = sents(spark, ["x y"] * 3)
    model = estimate(same, 2)
    assert all(r["used_fallback"] for r in model.discounts.collect())
    with pytest.raises(Exception, match="no discounts"):
        estimate(same, 2, degenerate="error")


def test_empty_corpus(spark):
    assert estimate(sents(spark, []), 2).orders[2].count() == 0


def test_exchanges(spark, english):
    """What ``estimate`` runs: the top counts are dealt once, and all orders from 3 on follow without an exchange; normalisation has one for them all."""
    counted = counting.count_top(english[0], 5)
    assert measure.exchanges(counted)["exchange"] == 1
    stacked = passes.adjusted(counted, 5)
    parts = {n: measure.exchanges(df)["exchange"] for n, df in adjust.adjusted_counts(keep_dealt(counted.repartition("r1", "r2", "r3")), 5).items()}
    assert parts == {5: 0, 4: 0, 3: 0, 2: 1, 1: 2}
    assert measure.exchanges(stacked)["exchange"] == 3
    kept = keep(stacked, "files", "n")
    _, table = passes.discounts_of(kept, "fallback", discounts.FALLBACK)
    norm = passes.normalised(kept.where("n >= 3"), table, 5)
    assert "hashpartitioning(n" in norm._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("order", [2, 3, 5])
def test_passes_and_joins_agree(spark, english, order):
    some = keep(english[0].where("doc_id < 90"))
    a, b = estimate(some, order), estimate(some, order, normalize_method="join")
    assert a.diff(b, 1e-12).isEmpty() and b.diff(a, 1e-12).isEmpty()
    assert estimate(some, order, layout="suffix").diff(a, 1e-12).isEmpty()


def test_encodings_agree(spark, english):
    some, test = keep(english[0].where("doc_id < 60")), english[1].where("doc_id < 60")
    text = estimate(some, 3)
    for encoding in ("hash64", "dense32"):
        coded = estimate(some, 3, encoding=encoding)
        assert coded.orders[1].schema["r1"].dataType.simpleString() == {"hash64": "bigint", "dense32": "int"}[encoding]
        assert coded.diff(text, 1e-12).isEmpty()
        assert tuple(coded.perplexity(test).first()) == pytest.approx(tuple(text.perplexity(test).first()))
    assert text.equals(text) and not text.equals(estimate(some, 3, unk="always"))


def test_groups_are_models_of_their_own(spark, sf_dir):
    docs = corpus.load(spark, sf_dir, "documents", ["doc_id", "lang", "text"], "doc_id < 120 AND lang IN ('en', 'fr')")
    sents = keep(corpus.sentences(docs, by=["lang"]))
    both = estimate_groups(sents, ["lang"], 4)
    for lang in ("en", "fr"):
        alone = estimate(sents.where(F.col("lang") == lang).drop("lang"), 4)
        for n, df in alone.orders.items():
            own = both.orders[n].where(F.col("lang") == lang).drop("lang")
            rows = df.join(own.withColumnsRenamed({"p": "q", "b": "c"}), keys(n), "full_outer")
            assert rows.where("abs(p - q) > 1e-12 OR abs(b - c) > 1e-12 OR (p IS NULL) <> (q IS NULL) OR (b IS NULL) <> (c IS NULL)").isEmpty()


def test_reserved_tokens_and_empty_sentences(spark):
    told = sents(spark, ["the <s> cat", "the </s> dog", ""])
    told = told.withColumn("tokens", F.filter("tokens", lambda t: t != ""))
    model = estimate(told, 2)
    words = {r["r1"] for r in model.orders[1].where("p IS NOT NULL").collect()}
    assert {"\\<s>", "\\</s>"} <= words and "<s>" not in words
    with pytest.raises(Exception, match="like a marker"):
        estimate(told, 2, reserved="error")
    ends = lambda **o: estimate(told, 1, **o).orders[1].where("r1 = '</s>'").count()
    assert ends() == ends(keep_empty=False) == 1
    top = lambda **o: counting.count_top(prepared(told, **o), 1).where("r1 = '</s>'").first()["c"]
    assert (top(), top(keep_empty=False)) == (3, 2)


def test_unknown_word_under_a_threshold(spark):
    toy = sents(spark, TOY)
    share = estimate(toy, 2)
    for threshold, gathered in ((0.05, False), (0.5, True)):
        m = estimate(toy, 2, unk="concentrate", unk_threshold=threshold)
        p = m.orders[1].where("r1 = '<unk>'").first()["p"]
        assert p == pytest.approx(m.b_empty if gathered else share.b_empty / share.vocab_size)
        assert m.mass(1).first()["total"] == pytest.approx(1)


def test_staging_modes(spark, english):
    some = keep(english[0].where("doc_id < 20"))
    models = [estimate(some, 2, checkpoint=mode) for mode in ("files", "checkpoint", "none")]
    assert all(models[0].diff(m, 1e-12).isEmpty() for m in models[1:])


def test_order5_summary_equals_the_tables(spark, english):
    """Sums of a model that is asked and not kept: parts of few rows, so that frequent words are dealt to several; in the tasks' files a window takes less than 20 bytes."""
    from ngramspark.plans import asked

    some = keep(english[0].where("doc_id < 60"))
    models = asked.Models(spark, {0: some}, rows=500)
    assert models.words.hot.any() and models.words.parts > 3
    size = sum(len(r["rows"]) for r in models.parts.collect())
    assert size < 20 * some.agg(F.sum(F.size("tokens") + 1)).first()[0]
    table = estimate(some, 5, encoding="hash64")
    for n, entries, contexts, lp in models.summary(models.ask(0)):
        want = table.orders[n].agg(F.count("p"), F.count("b"), F.sum(F.log10("p"))).first()
        assert (entries, contexts, lp) == (want[0], want[1], pytest.approx(want[2]))
    models.released()
    nothing = asked.Models(spark, {0: some.limit(0)})
    assert [r[1] for r in nothing.summary(nothing.ask(0))] == [1, 0, 0, 0, 0]
    nothing.released()


@pytest.fixture
def asked_models(spark, english):
    from ngramspark.plans import asked

    some, test = keep(english[0].where("doc_id < 60")), keep(english[1].where("doc_id < 80"))
    models = asked.Models(spark, {0: some}, {1: test}, rows=500)
    yield some, test, models
    models.released()


def _no_tables(monkeypatch):
    """From now on the queries can't make a model as tables."""
    from ngramspark.plans import queries

    monkeypatch.setattr(queries, "estimate", None)
    return queries


def test_single_marker_is_asked(spark, asked_models, monkeypatch, sf_dir):
    some, test, models = asked_models
    got = models.perplexities([models.ask(0, single=True)], 1).drop("i").first()
    assert tuple(got) == pytest.approx(tuple(estimate(some, 5, bos="single", encoding="hash64").perplexity(test).first()))
    assert _no_tables(monkeypatch).perplexity_single_bos(spark, sf_dir).count() == 1


def test_models_with_and_without_interpolation_are_asked(spark, asked_models, monkeypatch, sf_dir):
    some, test, models = asked_models
    options = [{"order": n, "interpolated": i} for n in (1, 3, 5) for i in (True, False)]
    got = models.perplexities([models.ask(0, **o) for o in options], 1).orderBy("i").collect()
    for o, row in zip(options, got, strict=True):
        assert tuple(row)[1:] == pytest.approx(tuple(estimate(some, encoding="hash64", **o).perplexity(test).first())), o
    rows = _no_tables(monkeypatch).interpolation_effect(spark, sf_dir).select("n", "interpolated").collect()
    assert sorted(map(tuple, rows)) == [(n, i) for n in range(1, 6) for i in (False, True)]


def test_orders_are_asked_of_one_count(spark, asked_models, monkeypatch, sf_dir):
    some, test, models = asked_models
    got = models.perplexities([models.ask(0, n) for n in (2, 4)], 1).orderBy("i").collect()
    for n, row in zip((2, 4), got, strict=True):
        assert tuple(row)[1:] == pytest.approx(tuple(estimate(some, n, encoding="hash64").perplexity(test).first())), n
    assert sorted(r["n"] for r in _no_tables(monkeypatch).perplexity_by_order(spark, sf_dir).select("n").collect()) == [1, 2, 3, 4, 5]


def test_encodings_are_asked(spark, english, monkeypatch, sf_dir):
    """Each encoding's own model, with the perplexities of its tables, which are not made; parts of few rows, so that frequent words lie in several."""
    from ngramspark.plans import asked, experiments

    some, test = keep(english[0].where("doc_id < 60")), keep(english[1].where("doc_id < 80"))
    blobs, named = asked.TextBlobs({0: some}, {1: test}), {}
    for e in ("text", "hash64", "dense32"):
        models = asked.Models(spark, {0: some}, {1: test}, 3, rows=500, encoding=e, blobs=blobs)
        assert models.words.hot.any() and models.words.parts > 3
        named[e] = models.words
        got = models.perplexities([models.ask(0)], 1).drop("i").first()
        assert tuple(got) == pytest.approx(tuple(estimate(some, 3, encoding=e).perplexity(test).first())), e
        models.released()
    words = {r[0] for r in some.select(F.explode("tokens")).distinct().collect()}
    both = words | {r[0] for r in test.select(F.explode("tokens")).distinct().collect()}
    assert named["text"].texts.to_pylist() == sorted(both, key=str.encode)
    hashes = spark.createDataFrame([(w,) for w in both], "w string").select(F.xxhash64("w")).collect()
    assert sorted(named["hash64"].hashes.tolist()) == sorted(h[0] % 2**64 for h in hashes)
    assert named["dense32"].hashes.tolist() == list(range(len(words) + 1)) == named["dense32"].ids.tolist()  # the last: all that training lacks
    number = dict(zip(blobs.words[0].to_pylist(), blobs.dense()[0].tolist(), strict=True))
    assert {w: number.pop(w) for w in words} == {r["word"]: r["id"] for r in vocab.words(some, "dense32").collect()} and set(number.values()) == {len(words)}
    monkeypatch.setattr(experiments, "estimate", None)
    rows = experiments.perplexity_by_encoding(spark, sf_dir).collect()
    assert sorted(r["encoding"] for r in rows) == ["dense32", "hash64", "text"] and len({tuple(r)[1:] for r in rows}) == 1
