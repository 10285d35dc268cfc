import hashlib
import random

import numpy as np

from abbrjoin.llm import suffix_dedup as S

SCHEMA = "doc_id long, text string, shard string, n_bytes int"


def brute(rows, match=50):
    """{(id, text): (n_bytes, n_removed, n_spans, sha256)} by a dictionary of all windows."""
    rows = [(2**63 - 1 if i is None else i, (t or "").encode()) for i, t in rows]
    first = {}
    for i, b in rows:
        for p in range(len(b) - match + 1):
            w = b[p : p + match]
            first[w] = min(first.get(w, i), i)
    out = []
    for i, b in rows:
        gone = np.zeros(len(b) + 1, bool)
        for p in range(len(b) - match + 1):
            if first[b[p : p + match]] < i:
                gone[p : p + match] = True
        gone = gone[: len(b)]
        spans = int(np.sum(np.diff(np.concatenate(([0], gone.astype(int)))) == 1))
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        out.append((i, len(b), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def run(spark, rows):
    df = spark.createDataFrame([(i, t, "x", 1) for i, t in rows], SCHEMA)
    got = S.dedup(df).collect()
    return sorted((2**63 - 1 if r.doc_id is None else r.doc_id, r.n_bytes, r.n_removed, len(r.spans), hashlib.sha256(r.kept).hexdigest()) for r in got)


def test_random_texts(spark):
    rng = random.Random(5)
    base = ["".join(rng.choice("ab é") for _ in range(rng.randint(60, 400))) for _ in range(6)]
    rows = []
    for i in range(60):
        parts = []
        for _ in range(rng.randint(0, 4)):
            b = rng.choice(base)
            x = rng.randrange(len(b))
            parts.append(b[x : x + rng.randint(20, 200)] + rng.choice(["", "q", "zz"]))
        rows.append((i * 3 % 61, "".join(parts)))
    assert run(spark, rows) == brute(rows)


def test_edges(spark):
    long = "".join(chr(97 + (i * i // 7) % 26) for i in range(3000))
    rows = [(1, None), (2, ""), (3, "x" * 49), (4, "x" * 50), (5, "x" * 51), (None, long), (7, long), (7, long), (8, long[:60]), (8, "y" + long), (9, "a" * 5000), (10, "a" * 120)]
    assert run(spark, rows) == brute(rows)


def test_empty_table(spark):
    assert run(spark, []) == []


def test_long_text_in_pieces(monkeypatch):
    rng = np.random.default_rng(1)
    data = rng.integers(97, 100, 5000).astype(np.uint8)
    offsets = np.array([0, 5000])
    whole = S.window_anchors(data, offsets)
    monkeypatch.setattr(S.K, "CHUNK_BYTES", 700)
    seen = set()
    for a, b, lo, hi in S._pieces(offsets, 50):
        row, first, n, h, _ = S.window_anchors(data[lo:hi], np.array([0, hi - lo]))
        seen |= {(int(f) + lo + k, int(x)) for f, m, x in zip(first, n, h, strict=True) for k in range(m)}
    assert seen == {(int(f) + k, int(x)) for f, m, x in zip(whole[1], whole[2], whole[3], strict=True) for k in range(m)}


def test_previous_smaller():
    v = np.array([3, 1, 4, 1, 5, 9, 2, 6, 2])
    want = [max([j for j in range(i) if v[j] < v[i]], default=-1) for i in range(len(v))]
    assert S.previous_smaller(v).tolist() == want


def test_longest_previous_factors():
    rng = random.Random(3)
    for _ in range(40):
        texts = [bytes(rng.choice(b"ab") for _ in range(rng.randint(12, 40))) for _ in range(6)]
        docs = np.array([rng.randrange(4) for _ in texts])
        data = np.frombuffer(b"".join(texts), np.uint8)
        n = np.array([len(t) - 11 for t in texts])
        begin = np.cumsum([0, *map(len, texts)])[:-1]
        got = S.longest_previous_factors(data, begin, n, docs, 12)
        windows = [(d, t[p : p + 12]) for d, t, m in zip(docs, texts, n, strict=True) for p in range(m)]
        shared = lambda a, b: next((k for k in range(12) if a[k] != b[k]), 12)
        want = [max((shared(a, b) for e, b in windows if e < d), default=0) for d, a in windows]
        assert got.tolist() == want


def test_surroundings_in_parts(spark, monkeypatch):
    """Anchors are compared apart, however few bytes are ordered at once."""
    place = np.zeros(4, S.PLACE)
    place["key"], place["doc"], place["n"] = [7, 9, 7, 9], [1, 1, 2, 2], [3, 2, 3, 2]
    text = lambda n, c: bytes([c] * (n + 49))
    data = text(3, 97) + text(2, 98) + text(3, 97) + text(2, 98)
    batch = S.pa.RecordBatch.from_pydict({"shard": [0], "head": [S.K.pack(place)], "payload": [data]})
    found = []
    for most in (1, 1 << 19):
        monkeypatch.setattr(S, "ORDERED_BYTES", most)
        marks = S.K.gather([b.select([0, 2]) for b in S._factored(iter([batch]), 50)], S.MARK)
        found.append(sorted((int(m["doc"]), int(m["at"]), int(m["n"])) for m in marks))
    assert found[0] == found[1] == [(2, 0, 2), (2, 0, 3)]


def test_whole_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    from abbrjoin.llm.queries import op1_suffix_dedup

    assert sorted(tuple(r) for r in op1_suffix_dedup(spark, sf).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256").collect()) == brute(rows)
