"""Each stage of the pipeline against a brute-force version, on the stage's own input."""

import pytest

import corpus_pipeline as P
from tests.llm import test_decontaminate, test_ngram_join
from tests.llm.test_tokens import check_packed


def brute_repeats(rows, match=50):
    first, out = {}, []
    for i, t in rows:
        b = t.encode()
        for p in range(len(b) - match + 1):
            w = b[p : p + match]
            first[w] = min(first.get(w, i), i)
    for i, t in rows:
        b = t.encode()
        gone = bytearray(len(b))
        for p in range(len(b) - match + 1):
            if first[b[p : p + match]] < i:
                gone[p : p + match] = b"\1" * match
        out.append((i, bytes(x for x, g in zip(b, gone, strict=True) if not g).decode("utf-8", "ignore")))
    return sorted(out)


@pytest.fixture(scope="module")
def stages(spark, sf, tmp_path_factory):
    """The frames before and after each stage, written and read again."""
    folder = tmp_path_factory.mktemp("stages")
    docs, out = spark.read.parquet(f"{sf}/documents.parquet"), {}
    for name, stage in P.STAGES:
        stage(spark, docs, sf).write.parquet(f"{folder}/{name}")
        after = spark.read.parquet(f"{folder}/{name}")
        out[name] = (docs, after)
        docs = after
    return out


def pairs(df):
    return [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]


def test_columns(stages, spark, sf):
    want = spark.read.parquet(f"{sf}/documents.parquet").dtypes
    for name, _ in P.STAGES[:-1]:
        assert stages[name][1].dtypes == want
        assert all(r.n_chars == len(r.text) for r in stages[name][1].collect())


def test_quality(stages, spark, sf):
    before, after = stages["quality"]
    kept = {r.doc_id for r in after.collect()}
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    seen = [(r.doc_id in kept, labels[r.doc_id]) for r in before.collect() if r.doc_id in labels]
    assert sum(k == bool(q) for k, q in seen) / len(seen) > 0.9
    assert dict(pairs(after)).items() <= dict(pairs(before)).items()


def test_near_duplicates(stages):
    before, after = stages["near_duplicates"]
    keep = {i for i, _, c in test_ngram_join.brute(pairs(before)) if i == c}
    assert sorted(pairs(after)) == sorted(p for p in pairs(before) if p[0] in keep)


def test_repeats(stages):
    before, after = stages["repeated_passages"]
    assert sorted(pairs(after)) == brute_repeats(pairs(before))


def test_decontamination(stages, spark, sf):
    before, after = stages["decontamination"]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    bad = {r[0] for r in test_decontaminate.brute(pairs(before), items) if r[5]}
    assert sorted(pairs(after)) == sorted(p for p in pairs(before) if p[0] not in bad)


def test_packing(stages):
    from abbrjoin.llm.tokenids import Encoder, default_path

    before, after = stages["packing"]
    check_packed(after.collect(), pairs(before), Encoder(default_path()))


def test_run(spark, sf, stages):
    assert P.run(spark, sf).drop("sequence_id", "offset").exceptAll(stages["packing"][1].drop("sequence_id", "offset")).count() == 0
