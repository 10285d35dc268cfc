import numpy as np
import pytest

from abbrjoin.llm import pseudo_likelihood as L
from abbrjoin.llm.decontaminate import normalised
from abbrjoin.llm.queries import op4_pseudo_likelihood


def small(seed=3):
    net = L.Network.new(classes=3, members=4, width=5, side=2, seed=seed)
    rng = np.random.default_rng(seed)
    return L.Network(*[(b + rng.standard_normal(b.shape) * 0.3).astype(np.float64) for b in net.blocks()])


def brute_log_probability(net, around, target):
    x = np.concatenate([net.embedding[i] for i in around])
    h = np.append(np.tanh(x @ net.hidden), 1)
    g, m = divmod(target - 1, net.members)
    a, b = h @ net.to_class, h @ net.to_word[g]
    return a[g] - np.log(np.exp(a).sum()) + b[m] - np.log(np.exp(b).sum())


def test_probabilities_and_gradients():
    net, rng = small(), np.random.default_rng(0)
    around, target = rng.integers(0, 13, (20, 4)), rng.integers(1, 13, 20)
    got = L.log_probabilities(net, around, target)
    assert np.allclose(got, [brute_log_probability(net, a, t) for a, t in zip(around, target, strict=True)], atol=1e-5)
    assert np.exp([brute_log_probability(net, around[0], t) for t in range(1, 13)]).sum() == pytest.approx(1)
    for block, slope in zip(net.blocks(), L.gradients(net, around, target), strict=True):
        for _ in range(5):
            at = tuple(rng.integers(0, s) for s in block.shape)
            old = block[at]
            block[at] = old + 1e-3
            up = -L.log_probabilities(net, around, target).mean()
            block[at] = old - 1e-3
            down = -L.log_probabilities(net, around, target).mean()
            block[at] = old
            assert slope[at] == pytest.approx((up - down) / 2e-3, abs=2e-3)


def brute_score(text, model):
    import abbrjoin.llm.kernels as K

    ids = []
    for w in normalised((text or "").encode()):
        b = np.frombuffer(w, np.uint8)
        h = K.span_hash(K.prefix_hash(b), np.array([0]), np.array([len(b)]))[0]
        at = np.searchsorted(model.known, h)
        ids.append(int(model.id_of[at]) if at < len(model.known) and model.known[at] == h else 1)
    pad = [0, 0, *ids, 0, 0]
    return len(ids), sum(brute_log_probability(model.net, pad[i : i + 2] + pad[i + 3 : i + 5], t) for i, t in enumerate(ids))


def test_scores_equal_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(30)
    rows = [(r.doc_id, r.text) for r in docs.collect()] + [(900, None), (901, ""), (902, "!?"), (903, "word"), (903, "word"), (None, "the " * 3000)]
    df = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, n_words int")
    model = L.fit(df, rounds=1, batches=3)
    got = L.score(df, model).collect()
    assert len(got) == len(rows)
    for r, (i, t) in zip(got, rows, strict=True):
        n, total = brute_score(t, model)
        assert (r.doc_id, r.n_words) == (i, n)
        assert r.log_likelihood == pytest.approx(total, rel=1e-4, abs=1e-3)
        assert (r.mean_log_likelihood is None) == (n == 0)
    empty = df.limit(0)
    assert L.score(empty, L.fit(empty)).count() == 0


def test_counts_are_exact(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    total = sum(len(normalised((r.text or "").encode())) for r in docs.collect())
    assert L.count_words(docs).groupBy().sum("n").first()[0] == total


def test_training_helps_and_order_matters(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = op4_pseudo_likelihood(spark, sf).collect()
    assert len(rows) == docs.count()
    before = L.fit(docs, rounds=0)
    untrained = {r.doc_id: r.mean_log_likelihood for r in L.score(docs, before).collect()}
    better = [r.mean_log_likelihood - untrained[r.doc_id] for r in rows if r.n_words > 20]
    assert np.mean(better) > 1.5


def shares(texts, model):
    """log of each text's words' shares among the occurrences of words outside the list, from plain counts."""
    from collections import Counter

    import abbrjoin.llm.kernels as K

    def hash_of(w):
        b = np.frombuffer(w, np.uint8)
        return K.span_hash(K.prefix_hash(b), np.array([0]), np.array([len(b)]))[0]

    words = [normalised((t or "").encode()) for t in texts]
    n = Counter(w for own in words for w in own)
    outside = {w for w in n if hash_of(w) not in model.known}
    rest = sum(n[w] for w in outside)
    return [sum(np.log(n[w] / (rest + 1)) for w in own if w in outside) for own in words]


@pytest.mark.parametrize("direct", [L.DIRECT, 30])
def test_words_outside_the_list_have_their_own_share(spark, sf, direct):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(25)
    rows = [(r.doc_id, r.text) for r in docs.collect()] + [(900, None), (901, ""), (902, "zqx"), (903, "zqy"), (904, "zqy"), (904, "zqy"), (None, "zqy zqx")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    model = L.fit(df, rounds=1, batches=3, classes=4, members=5, direct=direct)
    assert (model.tail is None) == (direct == L.DIRECT)
    extra = shares([t for _, t in rows], model)
    want = sorted(((-1 if i is None else i), *brute_score(t, model), e) for (i, t), e in zip(rows, extra, strict=True))
    got = sorted((-1 if r.doc_id is None else r.doc_id, r.n_words, r.log_likelihood, r.mean_log_likelihood) for r in L.score(df, model).collect() if r.n_words)
    want = [w for w in want if w[1]]
    assert [g[:2] for g in got] == [w[:2] for w in want]
    assert [g[2] for g in got] == pytest.approx([w[2] + w[3] for w in want], rel=1e-4, abs=1e-2)
    by = {g[0]: g[3] for g in got}
    assert by[903] == pytest.approx(by[902] + np.log(4 / 2), abs=1e-4)
    assert L.score(df, model).filter("n_words = 0 and mean_log_likelihood is null").count() == 2


def test_list_grows_with_the_distinct_words():
    assert L.sides(1000, 80) == 80 < L.sides(10**7, 80) < L.sides(10**8, 80)


def test_texts_score_above_shuffled_words_above_noise(spark):
    import random

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    texts = [r.text.split() for r in docs.filter("lang = 'en' and n_chars > 300").orderBy("doc_id").limit(60).collect()]
    rng = random.Random(1)
    rows = [(i, " ".join(t)) for i, t in enumerate(texts)]
    rows += [(1000 + i, " ".join(rng.sample(t, len(t)))) for i, t in enumerate(texts)]
    rows += [(2000 + i, " ".join("".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in w) for w in t)) for i, t in enumerate(texts)]
    got = {r.doc_id: r.mean_log_likelihood for r in L.score(spark.createDataFrame(rows, "doc_id long, text string"), L.fit(docs)).collect()}
    own, shuffled, noise = ([got[k + i] for i in range(len(texts))] for k in (0, 1000, 2000))
    assert np.mean(own) > np.mean(shuffled)
    assert all(n < t for n, t in zip(noise, own, strict=True)) and max(noise) < np.mean(own)


def test_lookup_equals_a_dictionary():
    rng = np.random.default_rng(5)
    for size in (0, 1, 7, 5000):
        known = np.unique(rng.integers(0, 1 << 64, size, dtype=np.uint64))
        known = np.unique(np.concatenate([known, known[: size // 2] + np.uint64(1)]))
        values = rng.integers(0, 99, len(known))
        h = np.concatenate([known, rng.integers(0, 1 << 64, 100, dtype=np.uint64)])
        table = dict(zip(known.tolist(), values.tolist(), strict=True))
        assert L.looked_up(h, known, values, -1).tolist() == [table.get(x, -1) for x in h.tolist()]


@pytest.mark.parametrize("size", [64, 10**6])
def test_rounds_together_see_every_place_once(size):
    """All places of all texts, however these are dealt; with few batches all of a round's places again."""
    from collections import Counter

    import pyarrow as pa

    import abbrjoin.llm.kernels as K

    rng, words = np.random.default_rng(2), [f"w{k}" for k in range(10, 60)]
    texts = [" ".join(rng.choice(words, n)) for n in rng.integers(0, 90, 60)] + [None, "", "w11"]
    h = K.span_hash(K.prefix_hash(np.frombuffer("".join(words).encode(), np.uint8)), np.arange(50) * 3, np.arange(50) * 3 + 3)
    model, ids = L.Model(np.sort(h), np.argsort(h) + 2, L.Network.new(8, 8)), {w: k + 2 for k, w in enumerate(words)}
    want = Counter()
    for t in texts:
        pad = [0, 0, *(ids[w] for w in (t or "").split()), 0, 0]
        want.update((*pad[i : i + 2], *pad[i + 3 : i + 5], pad[i + 2]) for i in range(len(pad) - 4))

    def seen(turn, least, deal):
        batches = [pa.RecordBatch.from_pydict({"text": pa.array(texts[a : a + deal], pa.string())}) for a in range(0, len(texts), deal)]
        found = list(L._spread(iter(batches), model, least, turn, 2, size, 7))
        return len(found), Counter((*row, t) for around, target in found for row, t in zip(around.tolist(), target.tolist(), strict=True))

    for deal in (7, 63):
        once = [seen(turn, 1, deal) for turn in (0, 1)]
        assert once[0][1] + once[1][1] == want
        assert not size < 10**6 or all(n == -(-sum(c.values()) // size) for n, c in once)
    n, again = seen(0, 100, 7)
    assert n >= 100 and again == Counter({k: v * (n // once[0][0]) for k, v in once[0][1].items()})
