"""Workloads over the whole of their tables."""

from pathlib import Path

import pytest
from pyspark.sql import functions as F

from ngramspark.operators import rerank, score
from ngramspark.plans import baselines, queries, workloads
from ngramspark.plans.estimate import estimate
from ngramspark.plans.staging import keep, shared_folder


def test_sentences_of_any_length_are_candidates(spark):
    sents = spark.createDataFrame([(1, n, [f"w{i}" for i in range(n)]) for n in (1, 2, 3, 31, 90)], "doc_id long, sent_no int, tokens array<string>")
    got = rerank.candidates(sents, 2).collect()
    assert sorted((len(r["hyp"]), r["k"]) for r in got) == [(n, k) for n in (2, 3, 31, 90) for k in (0, 1)]
    assert all(sorted(r["hyp"]) == sorted(r["ref"]) and (r["hyp"] == r["ref"]) == (r["k"] == 0) for r in got)


def test_a_method_that_stops_is_reported(spark, sf_dir, monkeypatch):
    def stop(sents, order):
        raise MemoryError("too many tokens")

    monkeypatch.setattr(workloads, "METHODS", {k: stop if k == "resident" else lambda s, n: s.count() for k in workloads.METHODS})
    rows = {r["method"]: r for r in workloads.relative_point(spark, sf_dir).collect()}
    assert set(rows) == {"approximate", "resident"} and rows["approximate"]["reason"] is None
    assert (rows["resident"]["wall_percent"], rows["resident"]["reason"]) == (None, "too many tokens")


def test_methods_read_what_the_session_has_read(spark, sf_dir, monkeypatch):
    """The session's own tasks read the table and write the sentences; the methods' processes get that folder."""
    given = []
    monkeypatch.setattr(workloads.runner, "run", lambda method, function, sentences, *a, **k: given.append(sentences) or [{"method": method, "permille": 1000, "wall_s": 1.0, "cpu_s": 1.0, "n_tokens": 1, "cpus": 1}])
    want = workloads.english(spark, sf_dir)[0]
    for f in (workloads.copies_effect, workloads.disk_counts_effect, workloads.memory_sweep, workloads.scaling):
        given.clear()
        f(spark, sf_dir).count()
        assert len(set(given)) == 1 and given[0] != sf_dir
        got = spark.read.parquet(given[0])
        assert got.exceptAll(want).isEmpty() and got.count() == want.count()


def test_resident_holds_distinct_ngrams_only():
    """Its bound is on what it holds, not on what passes by."""
    model = baselines.resident((["red", "hat"] for _ in range(1_000_000)), 2)
    assert len(model[2]) == 3
    with pytest.raises(MemoryError):
        baselines.resident(([str(i)] for i in range(100)), 2, most_grams=50)


def test_cost_models_read_their_table(spark, sf_dir, tmp_path):
    """Twice the documents, twice the bytes."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    docs.unionByName(docs.withColumn("doc_id", F.col("doc_id") + 1_000_000)).write.parquet(f"{tmp_path}/documents.parquet")
    for name, column, key in (("merge_cost_model", "size", ("lang", "ram")), ("network_copies_model", "bytes", ("plan",))):
        one, two = ({tuple(r[k] for k in key): r[column] for r in queries.QUERIES[name](spark, str(d)).collect()} for d in (sf_dir, tmp_path))
        assert one and all(v > 0 for v in one.values()) and two == {k: 2 * v for k, v in one.items()}


def test_unknown_word_needs_no_model(spark, sf_dir, monkeypatch):
    want = {u: queries.trained(spark, sf_dir, unk=u).orders[1].where("r1 = '<unk>'").first()["p"] for u in ("interpolate", "always")}
    monkeypatch.setattr(queries, "estimate", None)
    got = {r["unk"]: r["p"] for r in queries.prob_unk(spark, sf_dir).collect()}
    assert got == {u: pytest.approx(p, abs=1e-12) for u, p in want.items()}


def test_files_between_passes_go(spark):
    """A model leaves its own entries in the shared folder, and nothing when it is released."""
    folder = Path(shared_folder(spark))
    was = {p for p in folder.glob("*") if any(p.rglob("*.parquet"))}
    new = lambda: len({p for p in folder.glob("*") if any(p.rglob("*.parquet"))} - was)
    sents = spark.createDataFrame([(1, 0, ["a", "b", "a"]), (2, 0, ["b", "a"])], "doc_id long, sent_no int, tokens array<string>")
    model = estimate(sents, 3)
    assert new() == 1
    want = {r["doc_id"]: (pytest.approx(r["log10_p"]), r["n_tokens"]) for r in model.score(sents).collect()}
    got = keep(score.documents(model.orders, sents))
    assert {r["doc_id"]: (r["log10_p"], r["n_tokens"]) for r in got.collect()} == want
    model.released()
    assert not any(Path(model.entries.kept_at.removeprefix("file:")).glob("*"))


def test_split_models_are_asked(spark, sf_dir, monkeypatch):
    """The same perplexities as of the pieces' tables, none of which is made; one process for each method, over all sentences."""
    train, test = workloads.english(spark, sf_dir)
    train, test = keep(train.where("doc_id < 60")), keep(test.where("doc_id < 80"))
    rows = keep(score.distinct_windows(test, 3))
    want = {k: score.perplexity(baselines.split_windows(baselines.split(train, 3, k), rows)).first()["ppl_known"] for k in (1, 3)}
    assert workloads._split_perplexities(train, test, 3) == {k: pytest.approx(v) for k, v in want.items()}
    monkeypatch.setattr(workloads, "english", lambda *_: (train, test))
    monkeypatch.setattr(workloads.baselines, "shift_beta", None)
    monkeypatch.setattr(workloads.runner, "run", lambda method, function, sentences, permille, order, **k: function(spark.read.parquet(sentences), order) or [{"wall_s": 1.0, "n_tokens": 1}])
    got = {r["k"]: r for r in workloads.split_effect(spark, sf_dir).collect()}
    assert {k: r["ppl_known"] for k, r in got.items()} == {k: pytest.approx(v) for k, v in want.items()}
    assert all(r["reason"] is None for r in got.values())


def test_reranking_asks_its_models(spark, sf_dir, monkeypatch):
    """Scores and BLEU of choices as by tables of models and by the pairs' n-grams; afterwards no table is made."""
    from ngramspark.plans import measure

    train, test = (keep(x.where("doc_id < 80")) for x in workloads.english(spark, sf_dir))
    rows = keep(rerank.candidates(test.limit(200), 3).where("size(hyp) < 40"))
    want = rerank.features(rows, {"small": estimate(workloads.corpus.sample(train, 56), 3).orders, "large": estimate(train, 3).orders})
    got = keep(rerank.with_stats(workloads._features(train, rows, 3, 56)))
    both = want.join(got.select("id", "k", F.col("small").alias("s"), F.col("large").alias("l")), ["id", "k"])
    assert both.count() == rows.count() == both.where("abs(small - s) < 1e-9 AND abs(large - l) < 1e-9").count()
    bleu = rerank.bleu_of_choices(got, {"x": rerank.weighted({"small": 1.0})})["x"]
    assert bleu == pytest.approx(measure.bleu(rerank.best(got, {"small": 1.0})).first()["bleu"])
    monkeypatch.setattr(workloads, "estimate", None)
    told = workloads.mt_rerank(spark, sf_dir, ("es",)).collect()
    assert [r["lang"] for r in told] == ["es"] and told[0]["gain"] == told[0]["large"] - told[0]["small"]


def test_quantised_sizes_are_of_whole_files(spark, sf_dir, monkeypatch, tmp_path):
    """Every storage's files hold the model's entries in suffix order, with the same numbers or codes; sizes are theirs and perplexities those of the loaded model. The query makes no table of a model."""
    from ngramspark.operators import quantize
    from ngramspark.plans import asked, quantised

    train, test = workloads.english(spark, sf_dir)
    train, test = keep(train.where("doc_id < 60")), keep(test.where("doc_id < 80"))
    want = workloads._saved(spark, train, test, (2, 8), 3)
    m = estimate(train, 3)

    def save(data, bits, n, stretch):
        to = tmp_path / str(bits) / f"n={n}"
        to.mkdir(parents=True, exist_ok=True)
        return (to / f"{stretch:04}.parquet").write_bytes(data)

    monkeypatch.setattr(quantised, "STRETCH", 1 << 9)
    got = quantised.sizes_and_perplexities(asked.Models(spark, {0: train}, {1: test}, 3, rows=2000, texts=True), 0, 1, (2, 8), save)
    total = sum(df.count() for df in m.orders.values())
    for (bits, size, ppl), (other, tables, ppl_of_tables) in zip(got, want, strict=True):
        assert bits == other and ppl == pytest.approx(ppl_of_tables) and size == pytest.approx(tables, rel=1)
        assert size == sum(p.stat().st_size for p in (tmp_path / str(bits)).rglob("*.parquet")) / total
        orders = m.orders if bits == 64 else quantize.apply(m.orders, quantize.train(m.orders, bits))[0]
        for n, df in orders.items():
            folder, on = tmp_path / str(bits) / f"n={n}", [f"r{k}" for k in range(1, n + 1)]
            mine = spark.read.parquet(str(folder))
            assert mine.columns == df.columns and mine.count() == df.count()
            p, b = df.columns[-2:]
            far = lambda c: f"NOT coalesce(abs(x.{c} - y.{c}) < 1e-12, x.{c} IS NULL AND y.{c} IS NULL)"
            both = mine.alias("x").join(df.alias("y"), on)
            assert both.count() == df.count() and both.where(f"{far(p)} OR {far(b)}").count() <= (0 if bits == 64 else 2)  # a value at a bin's very edge
            rows = [tuple(r) for f in sorted(folder.glob("*")) for r in spark.read.parquet(str(f)).coalesce(1).select(*on).collect()]
            assert rows == sorted(rows, key=lambda r: [x.encode() for x in r])
            assert n < 3 or len(list(folder.glob("*"))) > 3
    monkeypatch.setattr(workloads, "estimate", None)
    monkeypatch.setattr(workloads.files, "save_model", None)
    rows = workloads.quantise_effect(spark, sf_dir).collect()
    assert [r["bits"] for r in rows] == [64, 4, 8, 10, 12] and all(0 < r["bytes_per_gram"] < 20 and r["ppl_known"] > 1 for r in rows)


def test_resident_has_no_bound_of_its_own(spark, sf_dir, monkeypatch):
    """In arrays: the same entries as in dictionaries, from sentences and from counts on disk, with words that fit into one number and not; more n-grams than the two million that it once stopped at."""
    import numpy as np

    from ngramspark.plans import resident

    train = keep(workloads.english(spark, sf_dir)[0].where("doc_id < 60"))
    near = lambda x: None if x is None else pytest.approx(x, rel=1e-12)
    for order in (1, 2, 3, 5):
        want = baselines.resident((r["tokens"] for r in train.collect()), order)
        for held in (1 << 10, 1 << 23):
            monkeypatch.setattr(resident, "HELD", held)
            for model in (resident.of_sentences(train, order), resident.of_disk_counts(train, order)):
                got = model.entries()
                assert {n: set(x) for n, x in got.items()} == {n: set(x) for n, x in want.items()}
                assert all(got[n][g] == (near(p), near(b)) for n, x in want.items() for g, (p, b) in x.items())
    many = resident.Resident(2)
    number = many.numbers([str(i) for i in range(2_000_001)])
    many.counts([number, np.roll(number, 1)], np.ones(len(number), np.int64))
    assert len(many.estimated().p[2]) == 2_000_001
    assert "most_grams" not in resident.Resident.__init__.__code__.co_varnames and baselines.resident.__defaults__ == (None,)


def test_disk_counts_effect_ends_if_a_method_stops(spark, sf_dir, monkeypatch):
    """A failure is no row of nulls."""
    stopped = {"permille": 1000, "reason": "out of memory"}
    monkeypatch.setattr(workloads.runner, "run", lambda method, *a, **k: [{"method": method, **stopped}])
    with pytest.raises(RuntimeError, match="resident: out of memory; resident_disk_counts: out of memory"):
        workloads.disk_counts_effect(spark, sf_dir)


def test_relative_point_ends_if_a_method_stops(spark, sf_dir, monkeypatch):
    """The query, whose result would otherwise be nulls."""
    costs = {"permille": 1000, "reason": None, "wall_s": 1.0, "cpu_s": 2.0, "rss_mb": 3.0}
    monkeypatch.setattr(workloads.runner, "run", lambda method, *a, **k: [{"method": method} | (costs if method != "approximate" else {"permille": 1000, "reason": "no space left"})])
    with pytest.raises(RuntimeError, match="approximate: no space left"):
        queries.QUERIES["workload_relative_point"](spark, sf_dir)
    monkeypatch.setattr(workloads.runner, "run", lambda method, *a, **k: [{"method": method} | costs])
    assert {(r["method"], r["wall_percent"], r["reason"]) for r in queries.QUERIES["workload_relative_point"](spark, sf_dir).collect()} == {(m, 100.0, None) for m in ("approximate", "resident")}
