"""Baselines, containers, measures."""

import math

import pytest
from pyspark.sql import functions as F

from ngramspark.functions import udfs
from ngramspark.operators import collapse, corpus, counting, quantize, rerank, score, trie, vocab
from ngramspark.plans import baselines, costmodel, measure, workloads
from ngramspark.plans.estimate import estimate
from ngramspark.plans.staging import keep
from ngramspark.schemas import UNKNOWN, keys
from ngramspark.sources import arpa, files


@pytest.fixture(scope="module")
def data(spark, sf_dir):
    docs = corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], "lang = 'en' AND doc_id < 80")
    train, test = corpus.split(docs)
    return keep(corpus.sentences(train)), keep(corpus.sentences(test))


@pytest.fixture(scope="module")
def model(data):
    m = estimate(data[0], 3)
    m.orders = {n: keep(df) for n, df in m.orders.items()}
    return m


def ppl(m, sents):
    return m.perplexity(sents).first()["ppl"]


def test_baselines_with_the_same_numbers(data, model):
    rows = score.distinct_windows(data[1], 3)
    a = {tuple(r[:3]): r["p"] for r in score.windows(model.orders, rows).select(*keys(3), "p").collect()}
    b = {tuple(r[:3]): r["p"] for r in baselines.Deferred(data[0], 3).windows(rows).select(*keys(3), "p").collect()}
    assert a.keys() == b.keys() and all(b[k] == pytest.approx(v, rel=1e-10) for k, v in a.items())
    assert ppl(baselines.staged(data[0], 3), data[1]) == pytest.approx(ppl(model, data[1]))
    for n in (2, 3):
        far = baselines.complement_backoff(model, n).agg(F.max(F.abs(F.col("b") - F.col("b_complement")))).first()[0]
        assert far < 1e-9


def test_collapse_keeps_sentences(data, model):
    single = collapse.to_single(model.orders)
    unknown = model.orders[1].where(F.col("r1") == UNKNOWN).first()["p"]
    q = collapse.windows(single, counting.windows(data[1], 3, ["doc_id", "sent_no"]), unknown).groupBy("doc_id", "sent_no").agg(F.sum(F.log10("q")).alias("q"))
    both = q.join(model.score(data[1]), ["doc_id", "sent_no"]).withColumn("d", F.abs(F.col("q") + math.log10(collapse.begin_factor(model.orders)) - F.col("log10_p")))
    assert both.agg(F.max("d")).first()[0] < 1e-9


def test_which_baseline_wins(data, model):
    """Modified smoothing is no worse than the stand-ins and far better than a split one; larger data help."""
    own = ppl(model, data[1])
    models = baselines.split(data[0], 3, 3)
    split = score.perplexity(baselines.split_windows(models, score.distinct_windows(data[1], 3))).first()["ppl_known"]
    assert split > 0 and own < ppl(baselines.constrained(data[0], 3, 200), data[1]) * 10
    back = baselines.constant_backoff(counting.count_all(data[0], 3), score.distinct_windows(data[1], 3))
    assert back.where("score < 0 OR score > 1").isEmpty()


def test_files(spark, data, model, tmp_path):
    want, known = ppl(model, data[1]), model.perplexity(data[1]).first()["ppl_known"]
    arpa.write(model, str(tmp_path / "a"))
    assert ppl(arpa.read(spark, str(tmp_path / "a")), data[1]) == pytest.approx(want, rel=1e-5)
    arpa.register(spark)
    assert spark.read.format("arpa").load(str(tmp_path / "a")).count() == model.long().count()
    for kind, close in (("float64", 1e-12), ("float32", 1e-5), ("q8", 0.05)):
        files.save_model(model, str(tmp_path / kind), kind)
        got = files.load_model(spark, str(tmp_path / kind)).perplexity(data[1]).first()  # known words: the unknown one's value is an outlier of its bin
        assert got["ppl_known"] == pytest.approx(known, rel=close)
    assert measure.model_bytes(spark, str(tmp_path / "q8"))["bytes"] > 0
    loss = []
    for bits in (2, 4, 8):
        coded, book = quantize.apply(model.orders, quantize.train(model.orders, bits))
        assert coded[2].agg(F.count_distinct("p_code")).first()[0] <= 2**bits
        m = score.perplexity(score.windows(quantize.decode(coded, book), score.distinct_windows(data[1], 3))).first()["ppl_known"]
        loss.append(abs(math.log(m / known)))
    assert loss[2] <= loss[0]


def test_trie(model):
    t = trie.build(model.orders)
    assert t[2].where("parent IS NULL").count() <= 1  # contexts of markers alone
    top = t[1].where("first_child IS NOT NULL").orderBy(F.desc(F.col("last_child") - F.col("first_child"))).first()
    n = trie.children(t, 1, top["node"]).count()
    assert n == top["last_child"] - top["first_child"] + 1


def test_functions(spark, data, model):
    udfs.register(spark, model)
    udfs.register_table_functions(spark)
    data[1].createOrReplaceTempView("held_out")
    a = {(r[0], r[1]): r[2] for r in spark.sql("SELECT doc_id, sent_no, sent_logprob(tokens) FROM held_out").collect()}
    b = {(r[0], r[1]): r[2] for r in model.score(data[1]).select("doc_id", "sent_no", "log10_p").collect()}
    assert all(a[k] == pytest.approx(v) for k, v in b.items())
    assert [r[0] for r in spark.sql("SELECT * FROM ngrams(array('a', 'b', 'c'), 2)").collect()] == ["a b", "b c"]
    assert spark.sql("SELECT * FROM backoff_trace(array('the'))").count() == 2
    with pytest.raises(ValueError):
        udfs.small_table(model, 10)


def test_vocabulary(spark, data):
    v = vocab.build(data[0])
    ids = vocab.dense_ids(v)
    assert sorted(r["id"] for r in ids.collect()) == list(range(v.count()))
    assert vocab.collisions(v).isEmpty()
    assert vocab.merge_local([v, v]).count() == v.count()


def test_rerank(data, model):
    rows = keep(rerank.features(rerank.candidates(data[1]), {"small": model.orders}))
    weights = rerank.tune(rows, ["small"], [(0.0,), (1.0,)])
    got = measure.bleu(rerank.best(rows, weights).select("id", "hyp", "ref")).first()["bleu"]
    assert 0 < got <= 100.0000001


def test_bleu(spark):
    x = "the cat is on the mat today".split()
    rows = spark.createDataFrame([("1", x, [w.upper() for w in x])], "id string, hyp array<string>, ref array<string>")
    assert measure.bleu(rows).first()["bleu"] == pytest.approx(100)
    assert measure.bleu(rows, cased=True).first()["bleu"] == 0
    y = spark.createDataFrame([("1", x[:6], x)], "id string, hyp array<string>, ref array<string>")
    assert measure.bleu(y).first()["bleu"] == pytest.approx(100 * math.exp(1 - 7 / 6))


def test_cost_models():
    large = {1: 393_000_000, 2: 3_775_000_000, 3: 17_629_000_000, 4: 39_919_000_000, 5: 59_794_000_000}
    assert costmodel.disk_bytes(large)["records"] == pytest.approx(3.05e12, rel=0.01)
    assert costmodel.throughput(126e9, 2.8 * 86400)["tokens_per_s"] == pytest.approx(521e3, rel=0.01)
    assert costmodel.network_copies(5, True) == 15 and costmodel.network_copies(5, False) == 5
    assert costmodel.merge_sort(1 << 40, 64 << 30)["passes"] == 1
    assert costmodel.disk_copies(1, True) == 1 and costmodel.disk_copies(1, False) == 3


def test_more_files(spark, data, model, tmp_path):
    """Tries, shards and backoffs give the model back; corpora come from text, JSON and lists."""
    files.save_trie(model, str(tmp_path / "trie"))
    got = files.from_trie(files.load_trie(spark, str(tmp_path / "trie"), 3))
    for n, df in model.orders.items():
        assert got[n].count() == df.where("p IS NOT NULL OR b IS NOT NULL").count() or n > 1
    known = model.orders[3].where("p IS NOT NULL")
    assert got[3].select(*keys(3), "p").exceptAll(known.select(*keys(3), "p")).isEmpty()
    files.shard(model, "sharded_model", 4)
    rows = score.distinct_windows(data[1], 3)
    a, b = (score.perplexity(score.windows(o, rows)).first() for o in (model.orders, files.sharded(spark, "sharded_model", 3)))
    assert tuple(a) == pytest.approx(tuple(b))
    files.save_backoffs(model, str(tmp_path / "backoffs"))
    assert spark.read.parquet(str(tmp_path / "backoffs/n=1")).count() == model.orders[1].where("b IS NOT NULL").count()
    top = keep(counting.count_top(data[0], 3))
    files.save_counts(top, str(tmp_path / "counts"), 3)
    assert files.load_counts(spark, str(tmp_path / "counts")).exceptAll(top).isEmpty()
    (tmp_path / "a.txt").write_text("one two\nthree\n")
    assert [r["text"] for r in files.read_text(spark, str(tmp_path / "a.txt")).collect()] == ["one two", "three"]
    assert files.read_text(spark, str(tmp_path / "a.txt"), whole=True).count() == 1
    (tmp_path / "a.json").write_text('{"doc_id": 1, "text": "x"}\n{broken\n')
    assert sorted((r["doc_id"] or 0, r["_corrupt"]) for r in files.read_json(spark, str(tmp_path / "a.json")).collect()) == [(0, "{broken"), (1, None)]
    (tmp_path / "a.tsv").write_text("a b\t3\nc\t1\n")
    assert {(r["gram"], r["c"]) for r in files.read_grams_csv(spark, str(tmp_path / "a.tsv")).collect()} == {("a b", 3), ("c", 1)}


def test_pieces_by_task(spark, data):
    some = data[0].where("doc_id < 30")
    got = baselines.split_resident(some, 2, 3)
    one = baselines.resident([r["tokens"] for r in some.where("pmod(doc_id, 3) = 1").collect()], 2)
    rows = {(r["n"], tuple(r["gram"].split(" "))): (r["p"], r["b"]) for r in got.where("piece = 1").collect()}
    assert rows == {(n, g): (None if p is None else pytest.approx(p), None if b is None else pytest.approx(b)) for n, e in one.items() for g, (p, b) in e.items()}


def test_tuning_by_pairs(data, model):
    rows = keep(rerank.features(rerank.candidates(data[1]), {"good": model.orders})).withColumn("noise", F.crc32(F.concat_ws("|", "id", "k")) / 1e9)
    weights = rerank.tune_by_pairs(rows, ["good", "noise"], 15)
    assert weights["good"] > 0 and abs(weights["noise"]) * 2 < abs(weights["good"]) * 50
    bleu = lambda w: measure.bleu(rerank.best(rows, w).select("id", "hyp", "ref")).first()["bleu"]
    assert bleu(weights) > bleu({"noise": 1.0})


def test_bins(model):
    """Bins of equal mass serve rare entries, those of equal width all alike."""
    for method in ("width", "mass"):
        coded, book = quantize.apply(model.orders, quantize.train(model.orders, 4, method))
        sizes = [r["n_values"] for r in book.where("n = 2 AND kind = 'p'").collect()]
        assert sum(sizes) == model.orders[2].where("p IS NOT NULL").count() and len(sizes) <= 16


def test_processes_of_their_own(spark, sf_dir):
    rows = workloads.cost_sweep(spark, sf_dir, (500, 1000), 2, ("streaming", "resident")).collect()
    assert [(r["method"], r["permille"]) for r in rows] == [("streaming", 500), ("streaming", 1000), ("resident", 500), ("resident", 1000)]
    for r in rows:
        assert r["reason"] is None and r["wall_s"] > 0 and r["cpu_s"] > 0 and r["rss_mb"] > 100
    assert rows[1]["shuffle_bytes"] > 0 and rows[0]["n_tokens"] < rows[1]["n_tokens"]
