"""Signatures of all derived strings of a string in polynomial time, for all tokens of the string at once.

For a token t and a length l, the smallest number of tokens that precede t in any derived string of length l that holds t
decides whether t is in a prefix signature. The table goes over the string's tokens; its axes are length, whether t has
been seen, and t itself, so that one numpy operation serves every token. The result does not depend on the threshold:
a token is in the signature for all thresholds up to max over l of 1 - X_l / l.

mode 'sequence' counts tokens with repetition and is exact where no derived string repeats a token. 'repeat_safe' counts
a token that m sources can bring together as 1/m each, a lower bound of the distinct tokens before t, and so keeps every
signature token of the distinct prefixes.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Sequence
from fractions import Fraction

import numpy as np

from abbrjoin.kernels.derive import Occurrence, appended, derive

FAR = 1e9
#: Cells of the table held at once; longer token lists are done in slices.
CELLS = 1 << 22


def prefix_length(n: int, theta: Fraction) -> int:
    return (theta.denominator - theta.numerator) * n // theta.denominator + 1


def sources(toks: Sequence[str], occ: Sequence[Occurrence]) -> dict[str, int]:
    """How often a derived string can hold each token at most: the most places that do not overlap, times the most in one."""
    places: dict[str, list[tuple[int, int, int]]] = {}
    for i, t in enumerate(toks, 1):
        places.setdefault(t, []).append((i, i, 1))
    for start, end, rw in occ:
        for t, n in Counter(rw).items():
            places.setdefault(t, []).append((end, start, n))
    out = {}
    for t, own in places.items():
        last, count = 0, 0
        for end, start, _ in sorted(own):
            if start > last:
                last, count = end, count + 1
        out[t] = count * max(n for _, _, n in own)
    return out


def _table(toks: Sequence[str], occ: Sequence[Occurrence], rank: dict[str, int], weight: np.ndarray, first: int, last: int, longest: int, compress: bool) -> np.ndarray:
    """X by length for the tokens of rank first .. last - 1."""
    t = np.arange(first, last)
    shape = (longest + 1, 2, last - first)
    states = [np.full(shape, FAR)]
    states[0][0, 0] = 0

    def counted(ranks: Sequence[int]) -> tuple[np.ndarray, np.ndarray]:
        """Weight of the tokens before each t, and whether t is among them."""
        own = np.sort(np.asarray(ranks))
        sums = np.concatenate(([0.0], np.cumsum(weight[own])))
        return sums[np.searchsorted(own, t)], np.isin(t, own)

    ending: dict[int, list[tuple[int, int, np.ndarray, np.ndarray]]] = {}
    for start, end, rw in occ:
        small, has = counted([rank[x] for x in rw])
        ending.setdefault(end, []).append((end - start + 1, len(rw), small, has))
    for i, tok in enumerate(toks, 1):
        now = np.full(shape, FAR)
        small, has = counted([rank[tok]])
        steps: list[tuple[int, int, np.ndarray, np.ndarray]] = [(1, 1, np.where(has, FAR, small), np.where(has, small, FAR))]
        if compress:
            # Of rules with the same lengths that end here only the fewest tokens before t count, with t and without.
            groups: dict[tuple[int, int], list[np.ndarray]] = {}
            for aside, rside, s, h in ending.get(i, ()):
                w = groups.setdefault((aside, rside), [np.full(len(t), FAR), np.full(len(t), FAR)])
                np.minimum(w[0], np.where(h, FAR, s), out=w[0])
                np.minimum(w[1], np.where(h, s, FAR), out=w[1])
            steps += [(a, r, w[0], w[1]) for (a, r), w in groups.items()]
        else:
            steps += [(a, r, np.where(h, FAR, s), np.where(h, s, FAR)) for a, r, s, h in ending.get(i, ())]
        for aside, rside, without, withit in steps:
            old = states[i - aside]
            if rside > longest:
                continue
            from_f, from_t = old[: longest + 1 - rside, 0], old[: longest + 1 - rside, 1]
            np.minimum(now[rside:, 0], from_f + without, out=now[rside:, 0])
            np.minimum(now[rside:, 1], np.minimum(from_t + np.minimum(without, withit), from_f + withit), out=now[rside:, 1])
        states.append(now)
    return states[-1][:, 1]


def longest_derived(toks: Sequence[str], occ: Sequence[Occurrence]) -> int:
    best = [0] * (len(toks) + 1)
    for i in range(1, len(toks) + 1):
        best[i] = max([best[i - 1] + 1, *(best[s - 1] + len(rw) for s, e, rw in occ if e == i)])
    return best[-1]


def min_smaller(toks: Sequence[str], occ: Sequence[Occurrence], order: Sequence[str], mode: str = "repeat_safe", compress: bool = True, longest: int | None = None) -> dict[str, dict[int, int]]:
    """For each token of the order (all tokens of the string and its rewrites, ascending) the least count X by length l."""
    rank = {x: i for i, x in enumerate(order)}
    most = longest_derived(toks, occ)
    longest = most if longest is None else min(longest, most)
    many = sources(toks, occ) if mode == "repeat_safe" else {}
    weight = np.array([1.0 / many.get(x, 1) for x in order])
    out: dict[str, dict[int, int]] = {}
    step = max(1, CELLS // (2 * (longest + 1) * (len(toks) + 1)))
    for first in range(0, len(order), step):
        last = min(len(order), first + step)
        x = np.ceil(_table(toks, occ, rank, weight, first, last, longest, compress) - 1e-6)
        for k in range(first, last):
            found = np.flatnonzero(x[:, k - first] < FAR / 2)
            if len(found):
                out[order[k]] = {int(n): int(x[n, k - first]) for n in found}
    return out


def union_sig(toks: Sequence[str], occ: Sequence[Occurrence], order: Sequence[str], theta: Fraction, k_other: int | None = None, mode: str = "repeat_safe", compress: bool = True) -> dict[str, tuple[int, int, int, int]]:
    """token: (num, den of the greatest threshold it serves, least and greatest qualifying length), at the threshold.

    k_other: the longest string on the other side; derived strings over k_other / theta tokens match nothing. Only in
    'sequence' mode, and in 'repeat_safe' where no derived string can repeat a token.
    """
    longest = None
    if k_other is not None and (mode == "sequence" or max(sources(toks, occ).values(), default=1) == 1):
        longest = k_other * theta.denominator // theta.numerator
    out = {}
    for tok, by_length in min_smaller(toks, occ, order, mode, compress, longest).items():
        fit = [n for n, x in by_length.items() if x + 1 <= prefix_length(n, theta)]
        if fit:
            best = max((Fraction(n - by_length[n], n) for n in fit))
            out[tok] = (best.numerator, best.denominator, min(fit), max(fit))
    return out


def in_union_sig(tok: str, toks: Sequence[str], occ: Sequence[Occurrence], order: Sequence[str], theta: Fraction, mode: str = "repeat_safe") -> bool:
    return tok in union_sig(toks, occ, order, theta, mode=mode)


def prefix(tokens: Sequence[str] | frozenset[str], order: Sequence[str], theta: Fraction, distinct: bool = True) -> set[str]:
    rank = {x: i for i, x in enumerate(order)}
    own = sorted(set(tokens) if distinct else tokens, key=rank.__getitem__)
    return set(own[: prefix_length(len(own), theta)])


def enumerated_sig(toks: Sequence[str], occ: Sequence[Occurrence], order: Sequence[str], theta: Fraction, limit: int | None = None, distinct: bool = True) -> set[str]:
    """The same union by listing all derived strings."""
    return set().union(*(prefix(d, order, theta, distinct) for d in derive(toks, occ, limit)))


def enumerated_expand_sig(toks: Sequence[str], occ: Sequence[Occurrence], order: Sequence[str], theta: Fraction, limit: int | None = None) -> set[str]:
    return set().union(*(prefix(s, order, theta) for s in appended(toks, occ, limit)))


def expand_sig(toks: Sequence[str], occ: Sequence[Occurrence], order: Sequence[str], theta: Fraction) -> dict[str, tuple[int, int, int, int]]:
    """Signature tokens of all expanded strings: a choice of rewrites over (length, seen), as for derived strings.

    A new token that m rewrites bring counts 1/m before t, and lengths count rewrites' new tokens in full, so no needed
    token is missed.
    """
    have = set(toks)
    rank = {x: i for i, x in enumerate(order)}
    news = sorted({tuple(sorted(set(rw) - have)) for _, _, rw in occ} - {()})
    many = Counter(x for rw in news for x in rw)
    weight = np.array([1.0 if x in have else 1.0 / many.get(x, 1) for x in order])
    t = np.arange(len(order))

    def counted(tokens) -> tuple[np.ndarray, np.ndarray]:
        own = np.sort(np.array([rank[x] for x in tokens], int))
        sums = np.concatenate(([0.0], np.cumsum(weight[own])))
        return sums[np.searchsorted(own, t)], np.isin(t, own)

    longest = len(have) + sum(map(len, news))
    small, has = counted(have)
    table = np.full((longest + 1, 2, len(order)), FAR)
    table[len(have), 0], table[len(have), 1] = np.where(has, FAR, small), np.where(has, small, FAR)
    for rw in news:
        s, h = counted(rw)
        old, n = table.copy(), len(rw)
        np.minimum(table[n:, 0], old[: longest + 1 - n, 0] + np.where(h, FAR, s), out=table[n:, 0])
        np.minimum(table[n:, 1], np.minimum(old[: longest + 1 - n, 1] + s, old[: longest + 1 - n, 0] + np.where(h, s, FAR)), out=table[n:, 1])
    x = np.ceil(table[:, 1] - 1e-6)
    out = {}
    for k, tok in enumerate(order):
        fit = [n for n in np.flatnonzero(x[:, k] < FAR / 2) if x[n, k] + 1 <= prefix_length(int(n), theta)]
        if fit:
            best = max(Fraction(int(n - x[n, k]), int(n)) for n in fit)
            out[tok] = (best.numerator, best.denominator, int(min(fit)), int(max(fit)))
    return out
