import zlib

import numpy as np
import pytest

from abbrjoin.llm import compression_quality as Q
from abbrjoin.llm import toxicity as T
from abbrjoin.llm.queries import op6_toxicity, op9_compression_quality

SF = "/root/testdata/sf0.1"


def accuracy(rows, labels):
    """(accuracy, share of the commonest label) on the held-out labelled rows."""
    held = [(r.predicted, labels[r.doc_id]) for r in rows if r.held_out and r.doc_id in labels]
    truth = [t for _, t in held]
    return sum(p == t for p, t in held) / len(held), max(np.mean(truth), 1 - np.mean(truth))


@pytest.mark.parametrize(("query", "label", "modulus", "rest", "least"), [(op6_toxicity, "toxic", 5, 0, 0.965), (op9_compression_quality, "quality", 3, 1, 0.965)])
def test_held_out_accuracy(spark, query, label, modulus, rest, least):
    labels = {r.doc_id: r[label] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    rows = query(spark, SF).collect()
    assert len(rows) == spark.read.parquet(f"{SF}/documents.parquet").count()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % modulus == rest) for r in rows)
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in rows)
    got, common = accuracy(rows, labels)
    assert got >= least > common


def frames(spark):
    rows = [(None, "x", "a"), (1, None, "a"), (2, "", "a"), (3, "idiot " * 30000, "b"), *[(10 + i, ("you idiot fool" if i % 4 == 0 else "a fine calm day") + f" w{i}", "c") for i in range(80)], (11, "again", "c")]
    labels = [(10 + i, int(i % 4 == 0), int(i % 4 != 0)) for i in range(80)] + [(10, 1, 0), (None, 1, 1), (2, None, None), (3, 7, 7)]
    return spark.createDataFrame(rows, "doc_id long, text string, score string"), spark.createDataFrame(labels, "doc_id long, toxic int, quality int"), len(rows)


def test_toxicity_edges(spark):
    docs, labels, n = frames(spark)
    model = T.fit(docs, labels)
    got = T.score(docs, model).collect()
    assert len(got) == n and all(0 <= r.score <= 1 for r in got)
    assert {r.doc_id for r in got if r.score >= 0.5} >= {3} | {10 + i for i in range(0, 80, 4)}
    assert all(r.score < 0.5 for r in got if r.doc_id in (1, 2, 12, 13))
    assert T.score(docs.limit(0), model).count() == 0
    none = T.fit(docs, labels.limit(0))
    assert all(r.score < 1e-9 for r in T.score(docs, none).collect())


def test_risk_is_corrected_by_the_prior():
    """Positives among the unlabelled texts do not pull the classifier towards negative."""
    rng = np.random.default_rng(2)
    def texts(n, toxic):
        return [np.unique(np.append(rng.integers(100, 200, 8), 7 if toxic else 8)).astype(np.int32) for _ in range(n)]
    model = T.train(texts(60, True), texts(60, True) + texts(140, False), 0.3, bits=10)
    score = lambda x: T._sigmoid(model.weights[x].sum() + model.intercept)
    assert np.mean([score(x) >= 0.5 for x in texts(100, True)]) == 1
    assert np.mean([score(x) >= 0.5 for x in texts(100, False)]) == 0


def test_quality_edges(spark):
    docs, labels, n = frames(spark)
    model = Q.fit(docs, labels)
    got = Q.score(docs, model).collect()
    assert len(got) == n and all(0 <= r.score <= 1 for r in got)
    assert Q.score(docs.limit(0), model).count() == 0
    one = Q.score(docs, Q.fit(docs, labels.filter("quality = 1"))).collect()
    assert len({r.score for r in one}) == 1 and one[0].score > 0.9
    assert len(Q.score(docs, Q.fit(docs.limit(0), labels.limit(0))).collect()) == n


def test_margin_is_the_size_difference():
    import zstandard

    tools = Q._tools(b"alpha beta gamma " * 20, b"### *** !!! " * 20)
    text = b"alpha beta gamma delta " * 400
    sizes = [sum(len(t.compress(text[i : i + Q.BLOCK])) for i in range(0, len(text), Q.BLOCK)) for t in tools]
    margin, good, bad = Q.features(text, tools)
    assert margin == (sizes[1] - sizes[0]) / sum(sizes) > 0
    assert (good, bad) == (sizes[0] / len(text), sizes[1] / len(text))
    assert isinstance(tools[0], zstandard.ZstdCompressor)


def test_words_of_a_small_language_have_weights():
    """What decides is how clearly a word sets positives apart, not the share of all positives that have it."""
    rng = np.random.default_rng(4)
    def texts(n, word):
        return [np.unique(np.append(rng.integers(100, 200, 8), word)).astype(np.int32) for _ in range(n)]
    model = T.train(texts(985, 7) + texts(15, 9), texts(100, 7) + texts(1900, 8), 0.05, bits=10)
    assert model.weights[7] > 0 and model.weights[9] > 0 and model.weights[8] == 0
    assert all(T._sigmoid(model.weights[x].sum() + model.intercept) >= 0.5 for x in texts(20, 9))


def test_quality_scores_by_brute_force(spark, sf):
    """Every score of a table again, text by text, with the library's plain compressor and the calibration's formula."""
    import zstandard

    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = Q.fit(docs, labels, ~Q.held_out(3, 1))
    tools = [zstandard.ZstdCompressor(level=Q.LEVEL, dict_data=zstandard.ZstdCompressionDict(d), write_content_size=False, write_dict_id=False) for d in (model.good, model.bad)]
    want = {}
    for r in docs.collect():
        raw = (r.text or "").encode()
        good, bad = (sum(len(t.compress(raw[i : i + 4096])) for i in range(0, len(raw), 4096)) for t in tools)
        m = (bad - good) / (bad + good) if raw else 0.0
        x = [1, 20 * m, 100 * m * abs(m), good / len(raw) if raw else 0.0, bad / len(raw) if raw else 0.0]
        want[r.doc_id] = 1 / (1 + np.exp(-np.clip(np.dot(x, model.weights), -30, 30)))
    got = {r.doc_id: r.score for r in op9_compression_quality(spark, sf).collect()}
    assert got == pytest.approx(want, abs=1e-9)


def test_quality_learns_from_the_teaching_rows_only(spark):
    """Other labels of the held-out rows change nothing."""
    from pyspark.sql import functions as F

    docs, labels, _ = frames(spark)
    out = Q.held_out(3, 1)
    other = labels.withColumn("quality", F.when(out, 1 - F.col("quality")).otherwise(F.col("quality")))
    for fit in (Q.fit, lambda d, x, t: T.fit(d, x.withColumn("toxic", F.col("quality")), t)):
        one, two = fit(docs, labels, ~out), fit(docs, other, ~out)
        assert np.array_equal(one.weights, two.weights)


def test_toxicity_scores_by_brute_force(spark, sf):
    """Every score of a table again, from plain sets of words."""
    import re

    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = T.fit(docs, labels, ~Q.held_out(5, 0))

    def place(word):
        b = np.frombuffer(word, np.uint8)
        return int(T.K.span_hash(T.K.prefix_hash(b), np.array([0]), np.array([len(b)]))[0] >> np.uint64(64 - T.BITS))

    want = {}
    for r in docs.collect():
        raw = bytes(c + 32 if 65 <= c <= 90 else c for c in (r.text or "").encode())
        words = set(re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", raw))
        z = model.intercept + sum(float(model.weights[p]) for p in {place(w) for w in words})
        want[r.doc_id] = 1 / (1 + np.exp(-z))
    got = {r.doc_id: r.score for r in op6_toxicity(spark, sf).collect()}
    assert got == pytest.approx(want, abs=1e-6)
