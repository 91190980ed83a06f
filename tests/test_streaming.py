"""Streams give at their end what batches give."""

from pyspark.sql import functions as F

from ngramspark.operators import adjust, corpus, counting
from ngramspark.plans.estimate import estimate
from ngramspark.streaming import counts, events


def test_counts_follow(spark, sf_dir, tmp_path):
    docs = corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], "lang = 'en' AND doc_id < 60")
    docs.repartition(3, "doc_id").write.parquet(str(tmp_path / "in"))
    stream = corpus.sentences(counts.source(spark, str(tmp_path / "in"), "doc_id long, text string"))
    tables = counts.CountTables(str(tmp_path / "state"), 3)
    tables.follow(stream, str(tmp_path / "checkpoint")).awaitTermination()
    want = adjust.adjusted_counts(counting.count_top(corpus.sentences(docs), 3), 3)
    for n, df in tables.adjusted(spark).items():
        assert df.count() == want[n].count() and df.exceptAll(want[n].select(*df.columns)).isEmpty()
    assert tables.refresh(spark).orders[3].count() == want[3].count()


def test_running_counts(spark, sf_dir, tmp_path):
    docs = corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], "doc_id < 20")
    docs.write.parquet(str(tmp_path / "in"))
    stream = corpus.sentences(counts.source(spark, str(tmp_path / "in"), "doc_id long, text string"))
    counts.counts(stream, 2).writeStream.format("memory").queryName("bigrams").outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    want = counting.count_top(corpus.sentences(docs), 2)
    assert spark.table("bigrams").exceptAll(want).isEmpty()


def test_event_windows(spark, sf_dir, tmp_path):
    rows = corpus.load(spark, sf_dir, "events")
    rows.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in"))
    q = events.windowed_counts(events.once(stream, "60 days"), "1 day", late="60 days")
    q.writeStream.format("memory").queryName("daily").outputMode("update").trigger(availableNow=True).start().awaitTermination()
    assert spark.table("daily").agg(F.sum("n")).first()[0] == rows.count()
    batch = events.sessions(rows, "6 hours")
    assert batch.agg(F.sum(F.size("tokens"))).first()[0] == rows.count()


def stream_of(spark, rows, folder, parts=1):
    """The rows as a stream of files, one a batch, in order of time."""
    for i in range(parts):
        rows.where(f"part = {i}").drop("part").coalesce(1).write.mode("append").parquet(folder)
    return spark.readStream.schema(rows.drop("part").schema).option("maxFilesPerTrigger", 1).parquet(folder)


def run(spark, df, name, mode="append"):
    df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def timeline(spark):
    rows = [(0, "2024-01-01 00:00:00", 1, "click", 0), (1, "2024-01-01 00:10:00", 1, "purchase", 0), (2, "2024-01-01 05:00:00", 2, "click", 0), (2, "2024-01-01 05:00:00", 2, "click", 0), (3, "2024-01-02 12:00:00", 1, "view", 1), (4, "2024-01-01 00:20:00", 1, "click", 2), (5, "2024-01-04 00:00:00", 9, "end", 2), (6, "2024-01-06 00:00:00", 9, "end", 3)]
    return spark.createDataFrame(rows, "event_id long, t string, user_id long, event_type string, part int").selectExpr("event_id", "cast(t as timestamp) AS ts", "user_id", "event_type", "part")


def test_late_rows_and_repeats(spark, tmp_path):
    stream = stream_of(spark, timeline(spark), str(tmp_path / "in"), 4)
    got = {(str(r["start"])[:10], r["event_type"]): r["n"] for r in run(spark, events.windowed_counts(events.once(stream, "1 hour"), "1 day", late="1 hour"), "late_days").collect()}
    # event 2 counts once, and event 4 came a day after its window was final
    assert got[("2024-01-01", "click")] == 2 and got[("2024-01-01", "purchase")] == 1 and got[("2024-01-02", "view")] == 1


def test_sessions_follow(spark, tmp_path):
    rows = timeline(spark).where("event_id NOT IN (2, 4)")
    got = run(spark, events.sessions(stream_of(spark, rows, str(tmp_path / "in"), 4), "1 hour"), "streamed_sessions").collect()
    assert {(r["doc_id"], tuple(r["tokens"])) for r in got} == {(1, ("click", "purchase")), (1, ("view",)), (9, ("end",))}


def test_followed_in_time(spark, tmp_path):
    stream = stream_of(spark, timeline(spark), str(tmp_path / "in"), 4)
    got = run(spark, events.followed(events.once(stream), "click", "purchase", "1 HOUR"), "followed_rows").collect()
    assert [(r["user_id"], r["id_a"], r["id_b"]) for r in got] == [(1, 0, 1)]


def test_state_of_each_user(spark, tmp_path):
    rows = timeline(spark).where("part < 2").dropDuplicates(["event_id"])
    name = "spark.sql.streaming.stateStore.providerClass"
    was = spark.conf.get(name, None)
    spark.conf.set(name, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        got = run(spark, events.windows_by_user(stream_of(spark, rows, str(tmp_path / "in"), 2), 3), "user_windows").collect()
    finally:
        spark.conf.set(name, was) if was else spark.conf.unset(name)
    assert sorted((r["user_id"], r["gram"]) for r in got) == [(1, "<s> <s> click"), (1, "<s> click purchase"), (1, "click purchase view"), (2, "<s> <s> click")]


def test_streams_are_scored(spark, sf_dir, tmp_path):
    docs = corpus.load(spark, sf_dir, "documents", ["doc_id", "text"], "lang = 'en' AND doc_id < 40")
    model = estimate(corpus.sentences(docs.where("doc_id >= 10")), 2)
    docs.where("doc_id < 10").write.parquet(str(tmp_path / "in"))
    stream = corpus.sentences(counts.source(spark, str(tmp_path / "in"), "doc_id long, text string"))
    counts.to_files(counts.scored(stream, model), str(tmp_path / "out"), str(tmp_path / "checkpoint")).awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out")).groupBy("doc_id", "sent_no").agg(F.sum(F.log10("p")).alias("lp"))
    both = got.join(model.score(corpus.sentences(docs.where("doc_id < 10"))), ["doc_id", "sent_no"], "full_outer")
    assert both.where("lp IS NULL OR log10_p IS NULL OR abs(lp - log10_p) > 1e-9").isEmpty() and not both.isEmpty()


def test_ticks(spark):
    q = counts.ticking(spark, 50).writeStream.format("memory").queryName("ticks").start()
    try:
        q.processAllAvailable()
        assert set(spark.table("ticks").columns) == {"doc_id", "sent_no", "tokens"}
    finally:
        q.stop()
