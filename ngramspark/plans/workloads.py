"""The experiments on the given tables: costs of methods, sizes, effects of options, reranking."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import corpus, counting, rerank, score
from ..sources import files
from . import asked, baselines, costmodel, measure, quantised, resident, runner
from .estimate import NGramModel, estimate
from .staging import keep, release, shared_folder, written


def prepare(spark: SparkSession, sf_dir: str, lang: str = "en", strict: bool = False, truecased: bool = True, lower: bool | None = None) -> DataFrame:
    """Sentences after quality filter, language selection, splitting, deduplication and truecasing."""
    docs = corpus.load(spark, sf_dir, "documents", ["doc_id", "lang", "text"])
    good = corpus.only_lang(corpus.drop_spam(docs, corpus.load(spark, sf_dir, "labels"), strict), lang)
    one = corpus.dedup(corpus.sentences(good, lower=not truecased if lower is None else lower))
    return corpus.truecase(one, corpus.truecase_fit(one)) if truecased else one


def english(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Training and held-out sentences, kept."""
    train, test = corpus.split(corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], "lang = 'en'"))
    return keep(corpus.sentences(train)), keep(corpus.sentences(test))


def _built(m: NGramModel) -> None:
    """Models that keep their orders are done; others are run."""
    for df in m.orders.values():
        df.write.format("noop").mode("overwrite").save()


METHODS: dict[str, Callable] = {
    "streaming": lambda s, n: estimate(s, n, encoding="hash64"),
    "five_jobs": lambda s, n: _built(baselines.staged(s, n)),
    "approximate": lambda s, n: _built(baselines.shift_beta(s, n)),
    "approximate_split": lambda s, n: [_built(m) for _, m in baselines.split(s, n, 3)],
    "deferred": lambda s, n: baselines.Deferred(s, n),
    "constant_backoff": lambda s, n: [df.write.format("noop").mode("overwrite").save() for df in counting.count_all(s, n).values()],
    "resident": lambda s, n: resident.of_sentences(s, n),
    "resident_disk_counts": lambda s, n: resident.of_disk_counts(s, n),
}


def _summed(*sents: DataFrame, order: int) -> None:
    """The approximate toolkit's stand-in on one corpus after the other: every n-gram's probability is made and summed, and none is kept."""
    for own in sents:
        try:
            models = asked.Models(own.sparkSession, {0: own}, order=order)
            models.summary(models.ask(0, raw=True))
            models.released()
        except asked.TooLarge:
            _built(baselines.shift_beta(own, order))


#: Methods of ``split_effect``.
SUMMED: dict[str, Callable] = {
    "approximate_summed": lambda s, n: _summed(s, order=n),
    "approximate_split_summed": lambda s, n: _summed(*(s.where(F.pmod("doc_id", F.lit(3)) == i) for i in range(3)), order=n),
}


def _corpus(spark: SparkSession, sf_dir: str) -> str:
    """The folder of the training sentences, which this session makes once of the whole table, and which each method's own process reads."""
    return written(corpus.sentences(corpus.split(corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], "lang = 'en'"))[0]))


def _run(spark: SparkSession, method: str, sentences: str, *given, **more) -> list[dict]:
    options = {k: v for k, v in spark.sparkContext.getConf().getAll() if k.startswith("spark.hadoop.")}
    return runner.run(method, (METHODS | SUMMED)[method], sentences, *given, options=options, **more)


def _rows(spark: SparkSession, rows: list[dict]) -> DataFrame:
    return spark.createDataFrame([tuple(r.get(k) for k in runner.NAMES) for r in rows], runner.FIELDS)


def _ended(rows: list) -> None:
    """Raises if a method did not come to its end: its nulls are no result."""
    stopped = [f"{r['method']}: {r['reason']}" for r in rows if r["reason"]]
    if stopped:
        raise RuntimeError("; ".join(stopped))


def cost_sweep(spark: SparkSession, sf_dir: str, permille: tuple[int, ...] = (125, 1000), order: int = 3, methods: tuple[str, ...] = tuple(METHODS)) -> DataFrame:
    """Time, CPU, memory and bytes moved of every method on nested samples of the training sentences, each method in a process of its own; what no longer fits has null costs and the reason."""
    sents = _corpus(spark, sf_dir)
    return _rows(spark, [r for m in methods for r in _run(spark, m, sents, permille, order)])


def relative_point(spark: SparkSession, sf_dir: str, order: int = 3, whole: bool = False) -> DataFrame:
    """The streaming estimator's cost in percent of the others', on the whole training corpus. A method that stops has nulls and its reason; with ``whole``, as the query asks, it ends all."""
    rows = {r["method"]: r.asDict() for r in cost_sweep(spark, sf_dir, (1000,), order, ("streaming", "approximate", "resident")).collect()}
    if whole:
        _ended(list(rows.values()))
    out = []
    for k in ("approximate", "resident"):
        gone = rows["streaming"]["reason"] or rows[k]["reason"]
        percent = {} if gone else measure.relative(rows["streaming"], rows[k])
        out.append((k, *(None if gone else float(percent.get(f"{c}_percent", float("nan"))) for c in ("rss_mb", "wall_s", "cpu_s")), gone))
    return spark.createDataFrame(out, "method string, rss_percent double, wall_percent double, cpu_percent double, reason string")


def scaling(spark: SparkSession, sf_dir: str, cpus: tuple[int, ...] = (1, 2, 4), order: int = 3) -> DataFrame:
    """``cpus, n_tokens, wall_s, cpu_s, speedup, tokens_per_cpu_s``: the same plan with more workers, against one."""
    sents = _corpus(spark, sf_dir)
    rows = [r for n in cpus for r in _run(spark, "streaming", sents, (1000,), order, n)]
    first = rows[0].get("wall_s")
    out = [(r["cpus"], r.get("n_tokens"), r.get("wall_s"), r.get("cpu_s"), first / r["wall_s"] if first and r.get("wall_s") else None, r["n_tokens"] / r["cpu_s"] if r.get("cpu_s") else None) for r in rows]
    return spark.createDataFrame(out, "cpus int, n_tokens long, wall_s double, cpu_s double, speedup double, tokens_per_cpu_s double")


def large_model(spark: SparkSession, sf_dir: str, order: int = 5) -> DataFrame:
    """Distinct n-grams of the unpruned model of all English sentences."""
    sents = corpus.sentences(corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], "lang = 'en'"))
    return measure.ngram_counts(estimate(sents, order))


def mt_rerank(spark: SparkSession, sf_dir: str, langs: tuple[str, ...] = ("de", "fr", "es"), kind: str = "swap", order: int = 3, permille: int = 56) -> DataFrame:
    """``lang, random, small, large, gain``: BLEU of picks among a sentence and faulty versions of it, by the small model, with the large one as one more feature, and at random. A stand-in for translation: neither a system nor parallel texts are given."""
    out = []
    for lang in langs:
        train, test = corpus.split(corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], f"lang = '{lang}'"))
        train, test = keep(corpus.sentences(train)), keep(corpus.sentences(test))
        rows = keep(rerank.with_stats(_features(train, rerank.candidates(corpus.unseen(test, train), kind=kind), order, permille)))
        dev, final = rows.where(F.pmod(F.crc32("id"), F.lit(2)) == 0), rows.where(F.pmod(F.crc32("id"), F.lit(2)) == 1)
        grid = [{"small": 1 - x, "large": x} for x in (0.0, 0.25, 0.5, 0.75, 1.0)]
        tried = rerank.bleu_of_choices(dev, {f"g{i}": rerank.weighted(w) for i, w in enumerate(grid)})
        both = max(range(len(grid)), key=lambda i: (tried[f"g{i}"], -i))
        got = rerank.bleu_of_choices(final, {"random": F.crc32(F.concat_ws("|", "id", "k")), "small": rerank.weighted({"small": 1.0}), "large": rerank.weighted(grid[both])})
        out.append((lang, got["random"], got["small"], got["large"], got["large"] - got["small"]))
        release(spark, train, test, rows)
    return spark.createDataFrame(out, "lang string, random double, small double, large double, gain double")


def _features(train: DataFrame, rows: DataFrame, order: int, permille: int) -> DataFrame:
    """The candidates with their log10 probabilities under a small and a large model, which are asked and not kept."""
    spark, some = train.sparkSession, corpus.sample(train, permille)
    rows = keep(rows.withColumn("item", F.monotonically_increasing_id()))
    try:
        models = asked.Models(spark, {0: some, 1: train}, {2: rows.select(F.col("hyp").alias("tokens"), "item")}, order, (2,))
        lp = keep(models.items([models.ask(0), models.ask(1)], 2).withColumnsRenamed({"x0": "small", "x1": "large"}))
        models.released()
        return rows.join(lp, "item").drop("item")
    except asked.TooLarge:
        return rerank.features(rows.drop("item"), {"small": estimate(some, order).orders, "large": estimate(train, order).orders})


def quantise_effect(spark: SparkSession, sf_dir: str, bits: tuple[int, ...] = (4, 8, 10, 12), order: int = 3) -> DataFrame:
    """``bits, bytes_per_gram, ppl_known`` of quantised models as saved, by the size of their files, which are made whole and not kept; 64 bits: as it is."""
    train, test = (corpus.sentences(x) for x in corpus.split(corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], "lang = 'en'")))
    try:
        rows = quantised.sizes_and_perplexities(asked.Models(spark, {0: train}, {1: test}, order, texts=True), 0, 1, bits)
    except asked.TooLarge:
        rows = _saved(spark, keep(train), keep(test), bits, order)
    return spark.createDataFrame(rows, "bits int, bytes_per_gram double, ppl_known double")


def _saved(spark: SparkSession, train: DataFrame, test: DataFrame, bits: tuple[int, ...], order: int) -> list[tuple[int, float, float]]:
    """The same by tables: each storage's model is written, measured, loaded and deleted."""
    m = estimate(train, order)
    rows, out = keep(score.distinct_windows(test, order)), []
    total = sum(df.count() for df in m.orders.values())
    for storage in ("float64", *(f"q{b}" for b in bits)):
        path = f"{shared_folder(spark)}/{uuid.uuid4().hex}"
        files.save_model(m, path, storage)
        size = sum(measure.model_bytes(spark, f"{path}/n={n}")["bytes"] for n in m.orders)
        model = files.load_model(spark, path)
        model.discounts.kept_at = path
        ppl = score.perplexity(score.windows(model.orders, rows)).first()["ppl_known"]
        release(spark, model.discounts)
        out.append((int(storage.strip("floatq")), size / total, ppl))
    m.released()
    release(spark, rows)
    return out


def copies_effect(spark: SparkSession, sf_dir: str, order: int = 3) -> DataFrame:
    """The chained jobs and the direct plan: seconds, bytes that crossed the network or the file system as the event log has them, and copies by the model."""
    rows = cost_sweep(spark, sf_dir, (1000,), order, ("streaming", "five_jobs"))
    copies = spark.createDataFrame([("streaming", costmodel.network_copies(5, False)), ("five_jobs", costmodel.network_copies(5, True))], "method string, copies int")
    return rows.join(F.broadcast(copies), "method").select("method", "wall_s", "cpu_s", "shuffle_bytes", "input_bytes", "output_bytes", "copies")


def _split_perplexities(train: DataFrame, test: DataFrame, order: int) -> dict[int, float]:
    """Perplexities of known words under raw counts of the whole corpus, and under the mean of three pieces' probabilities by their shares of the tokens, all from one dealing."""
    pieces = {1 + i: train.where(F.pmod("doc_id", F.lit(3)) == i) for i in range(3)}
    try:
        models = asked.Models(train.sparkSession, {0: train, **pieces}, {4: test}, order)
        size = {g: int(models.shared.one[g][1].sum()) for g in pieces}
        mixed = [(n / sum(size.values()), g) for g, n in size.items() if n]
        rows = models.perplexities([models.ask(g, raw=True) for g in range(4)], 4, [[(1.0, 0)], mixed or [(1.0, 0)]]).collect()
        models.released()
        return {(1, 3)[r["i"]]: r["ppl_known"] for r in rows}
    except asked.TooLarge:
        rows = keep(score.distinct_windows(test, order))
        return {k: score.perplexity(baselines.split_windows(baselines.split(train, order, k), rows)).first()["ppl_known"] for k in (1, 3)}


def split_effect(spark: SparkSession, sf_dir: str, order: int = 3) -> DataFrame:
    """Cost, memory and perplexity of the approximate toolkit's stand-in, whole and in three pieces."""
    train, test = english(spark, sf_dir)
    out, ppl = [], _split_perplexities(train, test, order)
    for k, method in ((1, "approximate_summed"), (3, "approximate_split_summed")):
        cost = _run(spark, method, train.kept_at, (1000,), order)[0]
        out.append((k, *(cost.get(c) for c in ("wall_s", "cpu_s", "rss_mb")), ppl[k], cost.get("reason")))
    return spark.createDataFrame(out, "k int, wall_s double, cpu_s double, rss_mb double, ppl_known double, reason string")


def disk_counts_effect(spark: SparkSession, sf_dir: str, permille: int = 1000, order: int = 3) -> DataFrame:
    """The resident estimator with counting in memory and on disk, each on all training sentences and to its end; one that stops ends the query."""
    rows = cost_sweep(spark, sf_dir, (permille,), order, ("resident", "resident_disk_counts"))
    _ended(rows.collect())
    return rows


def memory_sweep(spark: SparkSession, sf_dir: str, memory: tuple[str, ...] = ("1g", "2g", "4g"), order: int = 3) -> DataFrame:
    """Seconds and spilled bytes of the streaming estimator by the memory that it may use."""
    sents = _corpus(spark, sf_dir)
    return _rows(spark, [r for m in memory for r in _run(spark, "streaming", sents, (1000,), order, memory=m)]).select("memory", "wall_s", "cpu_s", "rss_mb", "spill_bytes", "reason")


def smoothing_effect(spark: SparkSession, sf_dir: str, order: int = 3) -> DataFrame:
    """How often each method gives a held-out sentence more than its version with two words swapped: simple smoothing on all data, the estimator on few and on all."""
    train, test = english(spark, sf_dir)
    rows = keep(rerank.candidates(corpus.unseen(test, train), 2))
    asked = keep(counting.windows(rows.select("id", "k", F.col("hyp").alias("tokens")), order, ["id", "k"]))
    counts = {n: keep(df) for n, df in counting.count_all(train, order).items()}
    sums = {
        "constant_backoff": baselines.constant_backoff(counts, asked).withColumn("x", F.log10(F.greatest("score", F.lit(1e-12)))),
        "small": score.windows(baselines.constrained(train, order).orders, asked).withColumn("x", F.log10("p")),
        "large": score.windows(estimate(train, order).orders, asked).withColumn("x", F.log10("p")),
    }
    out = None
    for name, df in sums.items():
        total = df.groupBy("id", "k").agg(F.sum("x").alias("x"))
        right = total.groupBy("id").agg(F.max(F.when(F.col("k") == 0, F.col("x"))).alias("own"), F.max(F.when(F.col("k") == 1, F.col("x"))).alias("other"))
        row = right.agg(F.avg((F.col("own") > F.col("other")).cast("double")).alias("accuracy")).select(F.lit(name).alias("method"), "accuracy")
        out = row if out is None else out.unionByName(row)
    return out


def benchmark_leak(spark: SparkSession, sf_dir: str, order: int = 3) -> DataFrame:
    """Perplexity of the benchmark under all training sentences, and under those that it doesn't hold."""
    train, _ = english(spark, sf_dir)
    bench = keep(corpus.sentences(corpus.load(spark, sf_dir, "benchmark"), "item_id"))
    out = None
    for name, own in (("all", train), ("without_benchmark", corpus.unseen(train, bench))):
        row = estimate(own, order).perplexity(bench).select(F.lit(name).alias("corpus"), "n_tokens", "n_oov", "ppl", "ppl_known")
        out = row if out is None else out.unionByName(row)
    return out
