"""The join under rules learned from tokens and pairs of tokens: the same pairs, without lists of occurrences."""

import random
from fractions import Fraction

import numpy as np
import pytest

from abbrjoin.functions.strings import tokenize
from abbrjoin.kernels import derive, greedy
from abbrjoin.operators import applicable, shared_rules
from abbrjoin.plans import join
from abbrjoin.plans.lineage import cut

LEARNED = {"max_full_tokens": 2, "min_abbr_chars": 2}


def made(seed, n, letters="abe", most=5, longest=4):
    r = random.Random(seed)
    return sorted({" ".join("".join(r.choice(letters) for _ in range(r.randint(1, longest))) for _ in range(r.randint(1, most))) for _ in range(n)})


def by_hand(texts, refined):
    """Ordered pairs by the greedy kernel over all rules, each list of occurrences made in full."""
    toks, fit = [x.split(" ") for x in texts], shared_rules.Fit(refined)
    fulls = sorted({w for x in toks for w in x} | {f"{a} {b}" for x in toks for a, b in zip(x, x[1:], strict=False)})
    rules = [(a, f) for a in fulls if " " not in a and len(a) >= 2 for f in fulls if a != f and fit(a, f)]
    out = {}
    for i, x in enumerate(toks):
        occ = derive.occurrences(x, rules)
        for j, y in enumerate(toks):
            if i != j:
                inter, union, _ = greedy.greedy(x, occ, y)
                if 10 * inter >= 7 * union:
                    out[i, j] = (inter, union)
    return out


def held(texts, refined):
    toks, fit = [x.split(" ") for x in texts], shared_rules.Fit(refined)
    words = sorted({w for x in toks for w in x})
    place = {w: i for i, w in enumerate(words)}
    flat = np.array([place[w] for x in toks for w in x], np.int32)
    starts = np.concatenate([[0], np.cumsum([len(x) for x in toks])])
    of = lambda full: np.array([i for i, a in enumerate(words) if len(a) >= 2 and a != full and fit(a, full)], np.int32)
    spans = shared_rules._pairs_of(flat, starts)[0]
    single, pair = shared_rules._listed([of(w) for w in words]), shared_rules._listed([of(f"{words[s >> 32]} {words[s & 0xFFFFFFFF]}") for s in spans.tolist()])
    return shared_rules.Held(words, flat, starts, single, pair, shared_rules._turned(single, len(words)), shared_rules._turned(pair, len(words)), Fraction(7, 10))


@pytest.mark.parametrize("refined", [True, False])
@pytest.mark.parametrize("bits", [62, 2])
def test_passes_are_the_greedy_choice(refined, bits, monkeypatch):
    """bits: with 2 nearly all strings are verified one by one."""
    monkeypatch.setattr(shared_rules, "BITS", bits)
    for seed in range(4):
        texts = made(seed, 40)
        own = held(texts, refined)
        got = {(x, y): (i, u) for y in range(len(texts)) for x, i, u in own.matches(y).tolist()}
        assert got == by_hand(texts, refined) and len(got) > 20


@pytest.mark.parametrize("refined", [True, False])
def test_many_pairs_of_few_tokens_are_bits_too(refined, monkeypatch):
    """A second string whose tokens fit a long is held against all others at once, however many of their pairs the strings have."""
    monkeypatch.setattr(shared_rules, "BITS", 5)
    monkeypatch.setattr(shared_rules.Held, "_one_by_one", None)
    texts = made(3, 60, "ab", 5, 3)
    own = held(texts, refined)
    assert max(len(own.within(np.unique(own.flat[a:b]).astype(np.int64))) for a, b in zip(own.starts, own.starts[1:], strict=False)) > 10
    got = {(x, y): (i, u) for y in range(len(texts)) for x, i, u in own.matches(y).tolist()}
    assert got == by_hand(texts, refined) and len(got) > 20


def test_refined_join_lists_no_occurrences(spark, monkeypatch):
    strings = cut(tokenize(spark.createDataFrame([(x,) for x in made(7, 60, "abdei")], "s string"), "s"))
    with monkeypatch.context() as m:
        m.setattr(shared_rules, "fits", lambda strings: False)
        want = sorted(map(tuple, join.self_join(strings, "0.7", "lcs", "greedy", refined=True, **LEARNED).collect()))
    monkeypatch.setattr(applicable, "find", None)
    assert sorted(map(tuple, join.self_join(strings, "0.7", "lcs", "greedy", refined=True, **LEARNED).collect())) == want and want


def test_unrefined_join_lists_no_occurrences(spark, monkeypatch):
    """A token and a pair that it is in are a rule too."""
    strings = cut(tokenize(spark.createDataFrame([(x,) for x in made(8, 60, "abdei")], "s string"), "s"))
    with monkeypatch.context() as m:
        m.setattr(shared_rules, "fits", lambda strings: False)
        want = sorted(map(tuple, join.self_join(strings, "0.7", "lcs", "greedy", refined=False, **LEARNED).collect()))
    monkeypatch.setattr(applicable, "find", None)
    assert sorted(map(tuple, join.self_join(strings, "0.7", "lcs", "greedy", refined=False, **LEARNED).collect())) == want and want


def test_lists_are_turned_in_parts(monkeypatch):
    monkeypatch.setattr(shared_rules, "TURNED_AT_ONCE", 7)
    r = random.Random(5)
    lists = [np.array(sorted(r.sample(range(12), r.choice([0, 0, 1, 3, 11]))), np.int32) for _ in range(40)]
    starts, holders = shared_rules._turned(shared_rules._listed(lists), 14)
    assert [holders[a:b].tolist() for a, b in zip(starts, starts[1:], strict=False)] == [[k for k, x in enumerate(lists) if m in x] for m in range(14)]
    assert [x.tolist() for x in shared_rules._turned(shared_rules._listed([]), 2)] == [[0, 0, 0], []]


@pytest.mark.parametrize("refined", [True, False])
def test_driver_holds_rules_once(spark, refined, monkeypatch):
    """The driver does not gather a list for each token and pair."""
    texts = made(9, 40, "abdei")
    strings = cut(tokenize(spark.createDataFrame([(x,) for x in texts], "s string"), "s"))
    norm = {r.str_id: texts.index(r.norm) for r in strings.collect()}
    monkeypatch.setattr(shared_rules, "_listed", None)
    got = {(norm[r.derive_id], norm[r.plain_id]): (r.inter, r.uni) for r in shared_rules.greedy_pairs(strings, "0.7", refined, 2).collect()}
    assert got == by_hand(texts, refined) and got
