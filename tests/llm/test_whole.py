"""Cases in which an operator did less than the whole job."""

import random
import string

import numpy as np
import pytest
from pyspark.sql import functions as F

from ngramspark.llm import components, frames, jaccard, lattice, pii, quality, secret_scan, substrings
from ngramspark.llm.frames import table

PASSAGE = " ".join(f"shared{i}" for i in range(60))


def test_substrings_keep_rows_of_one_id_apart(spark):
    # the first two texts have equal 32-bit hashes
    texts = [PASSAGE + " end16921", "clean words of note 142616", "other " + PASSAGE]
    for doc_id in (None, 7):
        df = spark.createDataFrame([(doc_id, t) for t in texts], "doc_id long, text string")
        assert df.select(F.hash("text")).distinct().count() == 2
        assert sorted(r["text"].strip() for r in substrings.remove(df).collect()) == ["clean words of note 142616", "end16921", "other"]
        assert sorted(r["n_removed"] for r in substrings.report(df).collect()) == [0, 60, 60]


def test_one_row_of_each_group_goes_on(spark):
    once, near, other = (" ".join(f"{k}{i}" for i in range(200)) for k in ("once", "near", "other"))
    rows = [(5, once), (5, once), (None, once), (None, "null " + near), (None, "null " + near), (3, near), (9, near + " end"), (9, other), (None, None), (4, ""), (4, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    kept = jaccard.keep_one(df)
    assert sorted(map(repr, ((r["doc_id"], r["text"]) for r in kept.collect()))) == sorted(map(repr, [(5, once), (3, near), (9, other), (None, None), (4, ""), (4, "")]))
    # and the next stage has nothing to cut
    assert sorted(r["text"] for r in substrings.remove(kept).collect() if r["text"]) == sorted([once, near, other])


def test_random_strings_of_every_make(spark):
    rng, path = random.Random(4), secret_scan.vocabulary_path()
    found = lambda t: [t[a:b] for a, k, b in secret_scan.scan(t, path) if k == 3]
    letters = string.ascii_letters
    for front in ("", "webhook/integrations/production/services/", "/download/attachments/documents/", "service_account_name="):
        for chars, n in ((letters, 20), (letters, 40), (letters + string.digits, 24), (letters + string.digits, 16), (string.ascii_lowercase, 24)):
            keys = ["".join(rng.choices(chars, k=n)) for _ in range(50)]
            assert sum(any(k in x for x in found(f"see {front}{k} .")) for k in keys) >= 48, (front, n)
    plain = "d41d8cd98f00b204e9800998ecf8427e item-2024-01-15-0001 webhook/integrations/production/services 4379362835490466 getElementsByTagNameNS internationalization Rechtsschutzversicherung -------------------- SPARK_SQL_SHUFFLE_PARTITIONS /2024/11/26/d41d8cd98f00b204e9800998ecf8427e"
    assert found(plain) == []


def spans(spark, text, kind):
    found = pii.find(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()[kind]
    assert all(text[s["start"] : s["stop"]] == s["value"] for s in found)
    return [s["value"] for s in found]


def test_account_numbers_before_a_word(spark):
    accounts = ["BE68 5390 0754 7034", "AT61 1904 3002 3457 3201", "ES9121000418450200051332", "GB82 WEST 1234 5698 7654 32", "NO93 8601 1117 947", "MT84 MALT 0110 0001 2345 MTLC AST0 01S"]
    assert spans(spark, " ".join(f"{a} BIC CODE" for a in accounts), "iban") == accounts
    assert spans(spark, "BE68 5390 0754 7035 BIC", "iban") == []


def redacted(spark, *texts):
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, row string")
    out = pii.redact(df)
    assert out.columns == df.columns
    return [r["text"] for r in out.orderBy("doc_id").collect()]


def test_context_lies_around_a_span(spark):
    two, behind, far = "SSN 123-45-6789 and 234-56-7890", "123-45-6789 (SSN)", "SSN " + "漢" * 50 + " 123-45-6789"
    after = "x" * 5000 + " SSN 000-45-6789, 234-56-7890"  # behind one that is invalid
    assert [spans(spark, t, "national_id") for t in (two, behind, far, after)] == [["123-45-6789", "234-56-7890"], ["123-45-6789"], [], ["234-56-7890"]]
    assert redacted(spark, two, behind, far, after, None) == ["SSN [NATIONAL_ID] and [NATIONAL_ID]", "[NATIONAL_ID] (SSN)", far, "x" * 5000 + " SSN 000-45-6789, [NATIONAL_ID]", None]


def test_spans_that_overlap_are_replaced_as_one(spark):
    texts = ["tel +33.1.42.68.53.00 now", "a@b.com, c@d.org and 1.2.3.4", ("漢" * 300 + " a@b.com ") * 200 + "end", "none", ""]
    assert redacted(spark, *texts) == ["tel [PHONE] now", "[EMAIL], [EMAIL] and [IP]", ("漢" * 300 + " [EMAIL] ") * 200 + "end", "none", ""]


def test_keep_goes_by_the_ledger(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").withColumn("n_words", F.lit("x")).withColumn("quality_bits", F.lit(-1))
    for policy in quality.POLICIES:
        kept = quality.keep(docs, policy)
        assert "&" in kept._jdf.queryExecution().optimizedPlan().toString() and kept.columns == docs.columns
        want = quality.apply_policy(quality.ledger(docs), policy).filter("kept")
        assert sorted(r[0] for r in kept.select("doc_id").collect()) == sorted(r[0] for r in want.select("doc_id").collect())


def test_crowds_are_split_and_whole(spark, monkeypatch):
    """Groups cut into parts and blocks give the components of whole ones."""
    rng = random.Random(9)
    rows = []
    for g in range(3):  # near copies, and texts that share their rare words without being near
        words = [f"g{g}w{i}" for i in range(120)]
        for k in range(40):
            own = list(words)
            for j in rng.sample(range(120), rng.randrange(0, 4) if k % 2 else 30):
                own[j] = f"x{g}_{k}_{j}"
            rows.append((g * 100 + k, " ".join(own)))
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    want = {tuple(r) for r in jaccard.groups(df).collect()}
    assert 3 < len({c for *_, c in want}) < len(rows)
    monkeypatch.setattr(jaccard, "PART", 2)
    assert {tuple(r) for r in jaccard.groups(df, block=4).collect()} == want
    monkeypatch.setattr(jaccard, "STAR", 3)
    assert {tuple(r) for r in jaccard.groups(df, block=1).collect()} == want


def test_long_chains_and_hot_roots(spark):
    """Components of a chain, of a star with many ends, and of nulls."""
    links = [(i, i + 1) for i in range(300)] + [(1000, 1000 + i) for i in range(1, 500)] + [(2000, 1400), (None, 5), (6, None)]
    df = spark.createDataFrame(links, "a long, b long").repartition(7)
    for most in (1 << 18, 700, 0):
        got = {r["node"]: r["component_id"] for r in components.components(df, most=most).collect()}
        assert got == {i: 0 for i in range(1, 301)} | {1000 + i: 1000 for i in range(1, 500)} | {2000: 1000}


@pytest.mark.parametrize("share", [1000, 8, 0])
def test_hot_cells_and_vectors_are_whole(spark, monkeypatch, share):
    """A third of all rows in one cell, a third with one vector and one id: links as by brute force, whichever keys are hot."""
    monkeypatch.setattr(frames, "SHARE", share)
    rng = np.random.default_rng(3)
    crowd = rng.normal(size=16) + rng.normal(size=(150, 16)) * 0.05
    same = np.repeat(rng.normal(size=(1, 16)), 150, axis=0)
    same[::2, 3], same[1::2, 3] = 0.0, -0.0  # equal, and so one vector
    every = np.concatenate([crowd, same, rng.normal(size=(150, 16))]).astype(np.float32)
    ids = [*range(150), *[500] * 100, *range(501, 551), *range(1000, 1150)]
    df = spark.createDataFrame([(i, v.tolist()) for i, v in zip(ids, every, strict=True)], "vec_id long, embedding array<float>").repartition(5)
    unit = every.astype(float) / np.linalg.norm(every.astype(float), axis=1, keepdims=True)
    near = unit @ unit.T >= 0.9
    least = np.array(ids)
    for _ in range(len(ids)):
        least = np.where(near, least, 1 << 40).min(axis=1)
    want = sorted((i, int(n) - 1, int(c), i == c) for i, n, c in zip(ids, near.sum(axis=1), least, strict=True))
    assert sorted(tuple(r) for r in lattice.neighbours(df, tables=8, block=16).select("vec_id", "n_links", "component_id", "kept").collect()) == want
