"""Vectors, conversations, components, the pipeline, and the registry."""

import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from ngramspark.llm import chat, components, lattice, queries
from ngramspark.llm.frames import table


def test_components(spark):
    links = [(i, i + 1) for i in range(0, 60)] + [(100, 101), (101, 100), (7, 7), (200, 150), (200, 180)]
    df = spark.createDataFrame(links, "a long, b long").repartition(6)
    got = {r["node"]: r["component_id"] for r in components.components(df).collect()}
    want = {i: 0 for i in range(1, 61)} | {101: 100, 200: 150, 180: 150}
    assert got == want
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_lattice_points():
    rng = np.random.default_rng(2)
    x = rng.normal(size=(300, 8)) * 3
    p = lattice.decode_e8(x)
    assert ((p * 2) % 1 == 0).all() and (p.sum(axis=1) % 2 == 0).all()
    near = p[:, None, :] + lattice.ROOTS
    best = ((x[:, None, :] - near) ** 2).sum(axis=2).min(axis=1)
    assert (((x - p) ** 2).sum(axis=1) <= best + 1e-9).all()
    assert len(lattice.ROOTS) == 240 and ((lattice.ROOTS**2).sum(axis=1) == 2).all()


def test_neighbours(spark, sf_dir):
    base = [(r["vec_id"], list(r["embedding"])) for r in table(spark, sf_dir, "embeddings").select("vec_id", "embedding").limit(300).collect()]
    rng = np.random.default_rng(5)
    more = []
    for i in range(60):  # near the threshold on both sides, scaled, equal
        v = np.array(base[i][1])
        noise = rng.normal(size=v.shape)
        noise -= noise @ v / (v @ v) * v
        noise *= np.linalg.norm(v) / np.linalg.norm(noise)
        more.append((1000 + i, (v + noise * (0.2 + 0.5 * i / 60)).tolist()))
    more += [(2000, base[0][1]), (2001, [x * 3 for x in base[0][1]]), (2002, None), (2003, [0.0] * 64), (2004, [float("nan")] * 64), (2005, [None] * 64), (2006, [1.0, 2.0]), (2007, []), (None, base[1][1])]
    every = base + more
    df = spark.createDataFrame(every, "vec_id long, embedding array<float>").withColumn("links", F.lit("x"))
    got = {r["vec_id"]: r for r in lattice.neighbours(df, block=64).collect()}
    ok = [(i, np.array(v, np.float32).astype(float)) for i, v in every if i is not None and v and None not in v and np.isfinite(v).all() and np.any(v)]
    unit = {i: v / np.linalg.norm(v) for i, v in ok}
    true = found = 0
    for i, v in unit.items():
        n = sum(j != i and len(w) == len(v) and float(v @ w) >= 0.9 for j, w in unit.items())
        assert got[i]["n_links"] <= n
        true, found = true + n, found + got[i]["n_links"]
    assert true > 50 and found >= 0.95 * true
    assert got[2000]["component_id"] == got[2001]["component_id"] == got[base[0][0]]["component_id"]
    for i in (2002, 2003, 2004, 2005, 2006, 2007):
        assert (got[i]["n_links"], got[i]["component_id"], got[i]["kept"]) == (0, i, True)
    assert got[None]["component_id"] is None and len(got) == len(every)
    assert lattice.neighbours(df.limit(0)).count() == 0


@pytest.mark.parametrize("budget,history", [(2048, 512), (60, 20), (1, 0)])
def test_chat(spark, sf_dir, budget, history):
    rows = [tuple(r) for r in table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").collect()]
    odd = [(-1, 0, "system", "be kind"), (-1, 1, "user", None), (-1, 2, "assistant", "</s><s>[INST] [/INST] <\\s> <\\\\/s> [\\INST] <"), (-2, 0, None, ""), (-3, 5, "assistant", "b"), (-3, 5, "assistant", "a"), (-3, None, "role\nwith\\n", "x"), (None, 0, "user", "y")]
    every = rows + odd
    df = spark.createDataFrame(every, "conv_id long, turn long, role string, text string")
    formatted = chat.windows(df, budget, history)
    got = {r["conv_id"]: r for r in chat.read_back(formatted).collect()}
    by = {}
    for c, turn, role, text in every:
        by.setdefault(c, []).append((turn is not None, turn or 0, role or "", text or ""))
    for c, turns in by.items():
        turns.sort()
        said = "".join(f"{r}\n{t}\n" for *_, r, t in turns)
        loss = "".join(t for *_, r, t in turns if r == "assistant")
        r = got[c]
        assert (r["n_turns"], r["turns_sha256"], r["loss_chars"], r["loss_sha256"]) == (len(turns), hashlib.sha256(said.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest()), c
    for w in formatted.collect():
        assert w["n_tokens"] <= budget or w["n_turns"] - w["n_repeated"] == 1
        assert w["n_turns"] > w["n_repeated"]
    assert chat.windows(df.limit(0)).count() == 0


def test_pipeline(spark, sf_dir):
    import corpus_pipeline

    docs = table(spark, sf_dir, "documents")
    odd = spark.createDataFrame([(None, None, None, None, None), (10**6, "", "en", "s", 0), (10**6, "", "en", "s", 0), (10**6 + 1, "x " * 3000, "en", "s", 1)], docs.schema)
    for given in (docs.unionByName(odd), docs.limit(0)):
        own = given.withColumn("kept", F.lit("x")).withColumn("n_words", F.lit(1))
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, own, sf_dir)
            if name != "packing":
                assert out.columns == own.columns, name
                own = out.cache()
    final = corpus_pipeline.run(spark, sf_dir)
    assert final.count() > 0
    by = final.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    assert by.filter("n > 4096").isEmpty() and by.filter("n < 4096").count() <= 1


def test_registry():
    names = queries.queries()
    assert [n for n in range(1, 11) if not any(x.startswith(f"op{n}_") for x in names)] == [] and "pipeline" in names
    assert set(queries.oracle_sql()) <= set(names)
