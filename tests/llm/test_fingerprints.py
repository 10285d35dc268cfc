import hashlib

import pytest
from pyspark.sql import functions as F

from abbrjoin.llm import fingerprints as P
from abbrjoin.llm.queries import op7_fingerprints


def shingles(text):
    w = text.lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def like(a, b):
    x, y = shingles(a), shingles(b)
    return len(x & y) / len(x | y) if x | y else 1.0


def chain(rows):
    """(id, text, next text) in descending id order, round about; rows of one id by text."""
    rows = sorted(((i, t or "") for i, t in rows), key=lambda r: r[1])
    rows.sort(key=lambda r: -(r[0] if r[0] is not None else -(2**63)))
    return [(*r, rows[(k + 1) % len(rows)][1]) for k, r in enumerate(rows)]


def edit(text, other):
    k = len(text) // 3
    return text[: len(text) - k] + other[:k]


def check(got, rows):
    want = sorted(((i, len(t), hashlib.sha256(edit(t, n).encode()).hexdigest()) for i, t, n in chain(rows)), key=repr)
    assert sorted(((r.doc_id, r.n_chars, r.edited_sha256) for r in got), key=repr) == want


def digest(df):
    return df.select("*", F.sha2("edited", 256).alias("edited_sha256")).collect()


def test_edges(spark):
    rows = [(5, "a b c"), (5, "a b c"), (None, "ö" * 10), (3, None), (9, ""), (1, "one two three four five six seven"), (-4, "é " * 50), (2**40, "x y")]
    df = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, range int")
    check(digest(P.fingerprints(df)), rows)
    check(digest(P.fingerprints(df.limit(1))), [rows[0]])
    assert P.fingerprints(df.limit(0)).count() == 0


def test_whole_table(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    got = op7_fingerprints(spark, sf).collect()
    check(got, rows)
    truth = {i: (like(t, edit(t, n)), like(t, n)) for i, t, n in chain(rows)}
    assert sum(abs(r.near_edited - truth[r.doc_id][0]) for r in got) / len(got) < 0.06
    assert sum(abs(r.near_next - truth[r.doc_id][1]) for r in got) / len(got) < 0.03
    same = {}
    text = dict(rows)
    for r in got:
        assert same.setdefault(text[r.doc_id], r.fingerprint) == r.fingerprint


def test_merge_and_containment(spark):
    a, b = " ".join(f"w{i}" for i in range(900)), " ".join(f"w{i}" for i in range(700, 3000))
    df = spark.createDataFrame([(a, b, a + " " + b)], "a string, b string, c string")
    s = {c: P.sketch(F.col(c)) for c in "abc"}
    r = df.select(P.containment(s["a"], s["b"]).alias("share"), F.size(F.array_except(P.merged(s["a"], s["b"]), s["c"])).alias("extra"), P.resemblance(s["a"], s["a"]).alias("one")).first()
    assert r.extra == 0 and r.one == 1.0
    assert r.share == pytest.approx(196 / 896, abs=0.08)


def test_merge_of_short_texts(spark):
    """The merge equals the sketch of both texts' shingles, and one of stand-ins alone keeps the smallest."""
    texts = ["a b c d e f", "g h i j k l", "", "one two", "x y z p q r s", "m n o p q", "the cat sat on the mat again"]
    rows = [(a, b) for a in texts for b in texts]
    df = spark.createDataFrame(rows, "a string, b string")
    both = P._sketched(F.concat(P.shingle_hashes(F.col("a")), P.shingle_hashes(F.col("b"))), P.SCALE_BITS)
    s, t = P.sketch(F.col("a")), P.sketch(F.col("b"))
    got = df.select("a", "b", P.merged(s, t).alias("m"), both.alias("want"), P.containment(s, t).alias("c"), s.alias("s"), t.alias("t")).collect()
    real = lambda h: h >= 0 and h >> (64 - P.SCALE_BITS) == 0
    for r in got:
        assert r.m == r.want
        assert any(map(real, r.m)) or len(r.m) <= 1
        if any(map(real, r.t)) and r.s and not any(map(real, r.s)):
            assert r.c is None
    assert any(r.c is None for r in got) and any(len(r.s) == 1 and not real(r.s[0]) for r in got)


def test_no_python_in_plan(spark, sf):
    plan = op7_fingerprints(spark, sf)._jdf.queryExecution().toString()
    assert not any(w in plan for w in ("Python", "Pandas", "Arrow"))
