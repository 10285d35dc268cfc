import random

import numpy as np
import pytest

from abbrjoin.llm import ngram_join as J
from abbrjoin.llm.queries import op3_ngram_join


def words(text):
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    for c in "\t\n\x0b\x0c\r":
        low = low.replace(c, " ")
    return [w for w in low.split(" ") if w]


def brute(rows):
    sets = []
    for _, t in rows:
        w = words(t)
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    up = list(range(len(rows)))

    def find(i):
        while up[i] != i:
            i = up[i]
        return i

    holders = {}
    for i, s in enumerate(sets):
        for g in s:
            holders.setdefault(g, []).append(i)
    seen = {(a, b) for h in holders.values() for a in h for b in h if a < b}
    for a, b in seen:
        common = len(sets[a] & sets[b])
        if 100 * common >= 75 * (len(sets[a]) + len(sets[b]) - common):
            up[max(find(a), find(b))] = min(find(a), find(b))
    least = {}
    for i, (d, _) in enumerate(rows):
        if sets[i]:
            least[find(i)] = min(least.get(find(i), d), d)
    return sorted((d, len(sets[i]), least[find(i)] if sets[i] else d) for i, (d, _) in enumerate(rows))


def run(spark, rows):
    df = spark.createDataFrame([(*r, 3) for r in rows], "doc_id long, text string, n int")
    return sorted(map(tuple, J.near_duplicates(df).collect()))


def corpus(rng, n=120):
    vocabulary = [f"w{i}" for i in range(40)]
    passage = [rng.choice(vocabulary) for _ in range(30)]
    rows, bases = [], []
    for i in range(n):
        kind = rng.random()
        if kind < 0.3 or not bases:
            text = [rng.choice(vocabulary) for _ in range(rng.randint(0, 60))]
            bases.append(text)
        else:
            text = list(rng.choice(bases))
            for _ in range(rng.randint(0, 3)):
                if text:
                    text[rng.randrange(len(text))] = rng.choice(vocabulary)
        if rng.random() < 0.3:
            text = passage + text[: rng.randint(0, 6)]
        rows.append((i * 7 % 1009, " ".join(text)))
    return rows


@pytest.mark.parametrize("frequent", [256, 3])
def test_random_sets(spark, monkeypatch, frequent):
    monkeypatch.setattr(J, "FREQUENT", frequent)
    monkeypatch.setattr(J, "LOCAL_HOT", min(8, frequent))
    rows = corpus(random.Random(frequent))
    assert run(spark, rows) == brute(rows)


def test_edges(spark):
    rows = [(1, None), (2, ""), (3, " \n"), (4, "a b"), (5, "A\tB"), (6, "a b c"), (9, "É x"), (10, "é x"), (7, "one two three four five six"), (7, "other words here"), (8, "other  WORDS here")]
    assert run(spark, rows) == brute(rows)
    assert run(spark, []) == []


def test_similar_sets_share_a_key():
    """Any two similar sets share an index key, whichever tokens are frequent."""
    rng = np.random.default_rng(11)
    for _ in range(3000):
        n = int(rng.integers(3, 80)) if rng.random() < 0.9 else int(rng.integers(900, 1500))
        base = rng.permutation(3000)[: n + 40].astype(np.int64)
        a = np.sort(base[:n])
        drop, extra = int(rng.integers(0, max(1, n // 5) + 1)), int(rng.integers(0, max(1, n // 5) + 1))
        b = np.sort(np.concatenate([rng.permutation(a)[drop:], base[n : n + extra]]))
        common = len(np.intersect1d(a, b))
        if not len(b) or 4 * common < 3 * (len(a) + len(b) - common) or np.array_equal(a, b):
            continue
        heavy = np.sort(rng.permutation(3000)[: int(rng.choice([0, 50, 1500, 3000]))]).astype(np.int64)
        held = (heavy, rng.permutation(len(heavy)) + 1)
        ka, kb = J.index_keys(a, len(a), held)[0], J.index_keys(b, len(b), held)[0]
        assert len(np.intersect1d(ka, kb))


def test_frequent_tokens_are_counted_over_all_sets(spark):
    """A token that no batch holds often is frequent all the same."""
    import pandas as pd

    sets = spark.createDataFrame(pd.DataFrame({"toks": [[5, 7 + i] for i in range(6)]})).repartition(6)
    block = "shard int, payload binary"
    found = J.K.to_shards(sets.mapInArrow(J._counts(3), block), 3).mapInArrow(J._frequent(6), "tok long, count long").collect()
    assert [tuple(r) for r in found] == [(5, 6)]


def test_whole_table(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    assert sorted(map(tuple, op3_ngram_join(spark, sf).select("doc_id", "n_shingles", "component_id").collect())) == brute(rows)


@pytest.mark.parametrize("tokens", [1 << 20, 900])
def test_group_of_near_copies_around_the_threshold(spark, monkeypatch, tokens):
    """Many copies of one text, each edited apart, so that some link to it, some only to others, and some to none; the second time in parts."""
    monkeypatch.setattr(J, "TOKENS_A_PART", tokens)
    rng = random.Random(8)
    base = [f"b{i}" for i in range(70)]
    rows = []
    for i in range(150):
        text = list(base)
        for _ in range(rng.choice([0, 1, 1, 2, 2, 3])):
            text[rng.randrange(70)] = rng.choice([f"x{i}", "same"])
        rows.append((i, " ".join(text[: rng.choice([70, 70, 64, 55])])))
    assert run(spark, rows) == brute(rows)


def test_links_of_group():
    rng = np.random.default_rng(6)
    for _ in range(60):
        hub = np.arange(40, dtype=np.int64)
        sets = [np.union1d(rng.permutation(hub)[: int(rng.integers(28, 41))], rng.integers(100, 112, int(rng.integers(0, 6)))) for _ in range(30)]
        n = np.array([len(s) + int(rng.integers(0, 3)) for s in sets])
        alike = lambda a, b, x, y: 4 * len(np.intersect1d(a, b)) >= 3 * (x + y - len(np.intersect1d(a, b)))  # noqa: B023, E731
        labels = np.array([1000 if alike(s, hub, k, 40) else i for i, (s, k) in enumerate(zip(sets, n, strict=True))])
        got = J.links_of_group(np.arange(30), n, labels, 40, [np.setdiff1d(hub, s) for s in sets], [np.setdiff1d(s, hub) for s in sets], np.flatnonzero(labels != 1000), np.arange(30))
        assert all(alike(sets[a], sets[b], n[a], n[b]) for a, b in got)

        def joined(pairs):
            up = {int(v): int(v) for v in labels}  # noqa: B023
            def find(v):
                while up[v] != v:
                    v = up[v]
                return v
            for a, b in pairs:
                up[find(int(labels[a]))] = find(int(labels[b]))  # noqa: B023
            return {(a, b) for a in range(30) for b in range(30) if find(int(labels[a])) == find(int(labels[b]))}  # noqa: B023

        every = [(a, b) for a in range(30) for b in range(a) if alike(sets[a], sets[b], n[a], n[b])]
        assert joined(got) == joined(every)


def test_a_group_is_compared_in_bounded_memory():
    import tracemalloc

    own = [np.array([i], np.int64) for i in range(3000)]
    which = np.arange(3000)
    tracemalloc.start()
    got = J.links_of_group(which, np.full(3000, 10), which.copy(), 10, own, own, which[:1500], which)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert not got  # 8 of 12 tokens are shared
    assert most < 60e6
