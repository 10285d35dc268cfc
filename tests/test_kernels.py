"""Worked examples and properties of the scalar kernels."""

import random
from fractions import Fraction as Fr

import pytest

from abbrjoin.kernels import derive as D
from abbrjoin.kernels import dp, expand, greedy
from abbrjoin.kernels.trie import Trie, lcs, variants
from abbrjoin.schemas import ratio

CS = [("dept", "department"), ("cs", "computer science"), ("cs", "campus security"), ("cs", "career services"), ("cs", "control systems"), ("cs", "chemical sciences")]
US = [("us", "urban studies"), ("p", "planning")]
ORDER = ["planning", "us", "urban", "studies", "p", "and"]


def sims(a, b, rules=CS):
    x, y = a.split(), b.split()
    return x, D.occurrences(x, rules), y, D.occurrences(y, rules)


def test_two_sided_measures_confuse_full_forms():
    args = sims("campus security", "career services")
    assert Fr(*D.rewrite_both(*args)) == 1
    assert D.osd(*args) == 0
    args = sims("department of cs", "ctr for cs")
    assert Fr(*D.expand_both(*args)) == Fr(11, 15)
    assert D.osd(*args) == Fr(1, 5)


@pytest.mark.parametrize(("a", "b", "want"), [("department of cs", "dept of computer science", Fr(1)), ("department of cs", "career services", Fr(1, 2)), ("campus security", "ctr for cs", Fr(1, 2)), ("ctr for control systems", "ctr for cs", Fr(1)), ("campus security", "dept of computer science", Fr(0)), ("ctr for control systems", "dept of computer science", None)])
def test_grid(a, b, want):
    got = D.osd(*sims(a, b))
    assert got == want if want is not None else got < Fr(1, 2)


def test_derived_strings():
    x = "dept of computer science".split()
    occ = D.occurrences(x, CS[:2])
    assert len(D.derive(x, occ)) == 4 == len(D.appended(x, occ))
    y = "us and p".split()
    assert len(D.derive(y, D.occurrences(y, US))) == 4
    assert D.osd(*sims("us and p", "urban studies and planning", US)) == 1


def test_appending_keeps_the_original():
    args = sims("harvd", "harvard", [("harvd", "harvard")])
    assert Fr(*D.append_one_sided(*args)) == Fr(1, 2)
    assert D.osd(*args) == 1


def test_printed_case_differs():
    """Enumeration gives 13/14: department joins the left, dept the right, 13 of 14 are shared; 12/13 is printed elsewhere."""
    args = sims("dept of cs", "department cs")
    assert D.osd(*args) == Fr(2, 3)
    assert Fr(*D.expand_both(*args)) == Fr(13, 14)
    assert D.osd(*sims("special sub in ee cs", "special sub in computer science")) == Fr(5, 6)


def test_prefix_lengths_are_exact():
    assert [dp.prefix_length(n, ratio("0.8")) for n in (5, 10, 15, 20, 25)] == [2, 3, 4, 5, 6]
    assert [dp.prefix_length(n, ratio(0.9)) for n in (10, 20)] == [2, 3]
    assert dp.prefix_length(3, ratio("0.7")) == 1 and dp.prefix_length(4, ratio("0.7")) == 2
    with pytest.raises(ValueError, match="threshold"):
        ratio(0)


def test_signature_example():
    x = "us and p".split()
    occ = D.occurrences(x, US)
    y = "urban studies and planning".split()
    assert dp.prefix(x, ORDER, ratio("0.7")) == {"us"}
    assert dp.prefix(y, ORDER, ratio("0.7")) == {"planning", "urban"}
    assert set(dp.union_sig(x, occ, ORDER, ratio("0.7"))) == {"planning", "us", "urban", "studies"}
    assert dp.min_smaller(x, occ, ORDER, "sequence")["studies"][4] == 1


def random_case(rng):
    letters = "abcdefgh"
    toks = [rng.choice(letters) for _ in range(rng.randint(1, 4))]
    rules = []
    for _ in range(rng.randint(0, 4)):
        a, b = rng.choice(letters), " ".join(rng.choice(letters) for _ in range(rng.randint(1, 3)))
        if a != b:
            rules.append((a, b))
    order = list(letters)
    rng.shuffle(order)
    return toks, rules, order


def used(order, toks, occ):
    have = set(toks) | {t for o in occ for t in o[2]}
    return [t for t in order if t in have]


def test_dp_equals_enumeration_and_is_safe():
    rng = random.Random(17)
    for _ in range(1500):
        toks, rules, order = random_case(rng)
        occ = D.occurrences(toks, rules)
        own = used(order, toks, occ)
        theta = Fr(*rng.choice([(1, 2), (7, 10), (4, 5), (9, 10), (1, 1)]))
        literal = dp.union_sig(toks, occ, own, theta, mode="sequence")
        assert literal == dp.union_sig(toks, occ, own, theta, mode="sequence", compress=False)
        safe = dp.union_sig(toks, occ, own, theta)
        needed = dp.enumerated_sig(toks, occ, own, theta)
        assert needed <= set(safe)
        if max(dp.sources(toks, occ).values()) == 1:
            assert set(safe) == needed == set(literal)
        for tok, (num, den, lo, hi) in safe.items():
            assert Fr(num, den) >= theta and lo <= hi
            at_one = dp.union_sig(toks, occ, own, Fr(num, den)) if num else {tok: None}
            assert tok in at_one
        assert dp.enumerated_expand_sig(toks, occ, own, theta) <= set(dp.expand_sig(toks, occ, own, theta))


def test_theorem_of_the_filter():
    """A pair that reaches the threshold in one direction shares a token of the two signatures of that direction."""
    rng = random.Random(23)
    seen = 0
    for _ in range(4000):
        a, rules, order = random_case(rng)
        b = [rng.choice(a + [t for r in rules for t in r[1].split()]) for _ in range(rng.randint(1, 4))]
        occ = D.occurrences(a, rules)
        every = [t for t in order if t in set(a) | set(b) | {t for o in occ for t in o[2]}]
        for theta in (Fr(7, 10), Fr(4, 5), Fr(1)):
            if Fr(*D.osd_directed(a, occ, b)) >= theta:
                seen += 1
                assert set(dp.union_sig(a, occ, used(order, a, occ), theta)) & dp.prefix(b, every, theta)
    assert seen > 300


def test_repeats_break_literal_prefixes():
    """Prefixes by sequence length lose a pair of Jaccard 3/4; distinct ones keep it."""
    a, b, order = "a f e f".split(), "e a d d e f".split(), list("dbcfea")
    theta = Fr(3, 4)
    assert Fr(*D.parts("jaccard", set(a), set(b))) == theta
    assert not dp.prefix(a, order, theta, distinct=False) & dp.prefix(b, order, theta, distinct=False)
    assert dp.prefix(a, order, theta) & dp.prefix(b, order, theta)


def test_greedy_and_its_floor():
    x, occ, y, _ = sims("cs", "cs science", [("cs", "computer science")])
    assert Fr(*greedy.verify(x, occ, y)) == Fr(1, 3)
    assert Fr(*greedy.verify(x, occ, y, floor=True)) == Fr(1, 2)
    assert greedy.usefulness(("computer", "science"), {"science"}) == (1, 2)


def test_greedy_properties():
    rng = random.Random(5)
    for _ in range(2000):
        a, rules, _ = random_case(rng)
        b = [rng.choice("abcdefgh") for _ in range(rng.randint(1, 4))]
        occ = D.occurrences(a, rules)
        exact = Fr(*D.osd_directed(a, occ, b))
        plain = Fr(*D.parts("jaccard", set(a), set(b)))
        assert plain <= exact <= Fr(*D.rewrite_both(a, occ, b, D.occurrences(b, rules)))
        each = [Fr(*greedy.verify(a, occ, b, (t,))) for t in greedy.TIES]
        multi = Fr(*greedy.verify(a, occ, b, tuple(greedy.TIES), floor=True))
        assert max(each) <= exact and max(*each, plain) == multi <= exact
        assert D.osd(a, occ, b, []) == D.osd(b, [], a, occ)
        assert D.osd(a, [], b, []) == plain and D.osd(a, occ, a, occ) == 1
        grown = Fr(*greedy.expand_greedy(a, occ, b, D.occurrences(b, rules)))
        assert plain <= grown <= Fr(*D.expand_both(a, occ, b, D.occurrences(b, rules)))


def test_budget_is_loud():
    x = ["a"] * 16
    with pytest.raises(D.OverBudget):
        D.derive(x, D.occurrences(x, [("a", "b"), ("a", "c d")]), 100)


@pytest.mark.parametrize("f", ["jaccard", "dice", "cosine"])
def test_states_equal_derived_strings(f):
    rng = random.Random(11)
    for _ in range(300):
        word = lambda: " ".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 3)))
        rules = [(x, y) for x, y in ((word(), word()) for _ in range(7)) if x != y]
        a, b = ([rng.choice("abcdefgh") for _ in range(rng.randint(1, 7))] for _ in range(2))
        occ = D.occurrences(a, rules)
        assert D.osd_by_states(a, occ, b, f) == D.osd_directed(a, occ, b, f)


def test_states_reach_strings_that_derive_too_many():
    a = [f"x{i}" for i in range(24)]
    occ = D.occurrences(a, [(x, f"{y}{i}") for i, x in enumerate(a) for y in "pqrst"])
    with pytest.raises(D.OverBudget):
        D.derive(a, occ, 1000)
    assert D.osd_by_states(a, occ, [f"q{i}" for i in range(20)]) == (20, 24)


@pytest.mark.parametrize(("a", "b", "gap"), [("bill", "william", 1), ("te", "database", 0), ("newyork", "newyork", 0), ("manuver", "maneuver", 0), ("daper", "athleticsphysedrecreation", 1)])
def test_lcs_gaps(a, b, gap):
    assert len(a) - lcs(a, b) == gap


def test_trie_trace():
    t = Trie(["hst", "harvd", "daper", "dapt"])
    got = [{t.prefix_of(x) for x in f} for f in t.frontiers("healthst")]
    assert got == [{""}, {"", "h"}, {"", "h"}, {"", "h", "ha"}, {"", "h", "ha"}, {"", "h", "ha"}, {"", "h", "ha"}, {"", "h", "ha", "hs"}, {"", "h", "ha", "hs", "hst"}]
    assert t.walk("healthst") == ({"hst"}, 5)


def test_trie_equals_naive():
    rng = random.Random(9)
    for delta in (0, 1, 2):
        words = sorted({"".join(rng.choice("abc") for _ in range(rng.randint(1, 5))) for _ in range(25)})
        trie = Trie(words, delta)
        for _ in range(80):
            text = "".join(rng.choice("abc") for _ in range(rng.randint(0, 8)))
            assert trie.walk(text)[0] == {w for w in words if len(w) - lcs(w, text) <= delta and lcs(w, text) >= 1}
    assert variants("abc", 1) == {"abc", "ab", "ac", "bc"}


def test_prepared_greedy_equals_the_plain_one():
    rng = random.Random(12)
    words = [f"t{i}" for i in range(9)]
    for _ in range(3000):
        toks, other = rng.choices(words, k=rng.randint(1, 6)), rng.choices(words, k=rng.randint(1, 6))
        occ = set()
        for _ in range(rng.randint(0, 12)):
            a = rng.randint(1, len(toks))
            occ.add((a, rng.randint(a, min(len(toks), a + 2)), tuple(rng.choices(words, k=rng.randint(1, 3)))))
        for ties in (("balanced",), ("larger_c",), ("leftmost",), tuple(greedy.TIES)):
            for floor in (False, True):
                assert greedy.Rewriter(toks, sorted(occ), ties).verify(other, floor) == greedy.verify(toks, sorted(occ), other, ties, floor)


def test_expansion_by_bits_has_the_plain_values():
    rnd = random.Random(5)
    rules = [("a", "b c"), ("b", "d"), ("c d", "e f g"), ("e", "a h"), ("f", "h"), ("g", "b")]
    for _ in range(400):
        a, b = ([rnd.choice("abcdefgh") for _ in range(rnd.randint(1, 5))] for _ in "12")
        x, y = D.occurrences(a, rules), D.occurrences(b, rules)
        one, other = expand.Expandable(a, x), expand.Expandable(b, y)
        assert expand.greedily(one, other) == greedy.expand_greedy(a, x, b, y)
        assert Fr(*expand.exact(one, other)) == Fr(*D.expand_both(a, x, b, y))
