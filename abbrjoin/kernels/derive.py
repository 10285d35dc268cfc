"""Derived strings by enumeration, and exact similarities over them: the references that the faster methods are held against.

An occurrence is (start, end, rewrite tokens): tokens start..end, counted from 1, may be replaced by the rewrite. Applied
occurrences do not overlap and what a rewrite produced is not rewritten again.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from fractions import Fraction

Occurrence = tuple[int, int, tuple[str, ...]]


class OverBudget(RuntimeError):
    """More derived strings than the caller allows."""


def occurrences(toks: Sequence[str], rules: Sequence[tuple[str, str]]) -> list[Occurrence]:
    """All places where one side of a rule (texts with spaces) stands in a token sequence; distinct, in order."""
    found = set()
    for pair in rules:
        for app, rw in (pair, pair[::-1]):
            own = app.split()
            for i in range(len(toks) - len(own) + 1):
                if list(toks[i : i + len(own)]) == own:
                    found.add((i + 1, i + len(own), tuple(rw.split())))
    return sorted(found)


def derive(toks: Sequence[str], occ: Sequence[Occurrence], limit: int | None = None) -> list[tuple[str, ...]]:
    """All derived strings, the string itself included, without repeats; OverBudget beyond the limit."""
    at: dict[int, list[Occurrence]] = {}
    for o in occ:
        at.setdefault(o[0], []).append(o)
    stand: dict[int, set[tuple[str, ...]]] = {0: {()}}
    for i in range(len(toks)):
        for head in stand.get(i, ()):
            stand.setdefault(i + 1, set()).add((*head, toks[i]))
            for _, end, rw in at.get(i + 1, ()):
                stand.setdefault(end, set()).add(head + rw)
        if limit is not None and sum(map(len, stand.values())) > 4 * limit + 1000:
            raise OverBudget(f"over {limit} derived strings")
        stand.pop(i, None)
    out = sorted(stand.get(len(toks), {()}))
    if limit is not None and len(out) > limit:
        raise OverBudget(f"{len(out)} derived strings, allowed are {limit}")
    return out


def appended(toks: Sequence[str], occ: Sequence[Occurrence], limit: int | None = None) -> list[frozenset[str]]:
    """Token sets of a string with any subset of rewrites appended."""
    sets = {frozenset(toks)}
    for rw in {o[2] for o in occ}:
        sets |= {s | set(rw) for s in sets}
        if limit is not None and len(sets) > limit:
            raise OverBudget(f"over {limit} expanded strings")
    return sorted(sets, key=sorted)


def parts(f: str, a: frozenset[str] | set[str], b: frozenset[str] | set[str]) -> tuple[int, int]:
    """A similarity of two token sets as a ratio of integers; of cosine its square."""
    common = len(a & b)
    return parts_of(f, common, len(a) - common, len(b))


def parts_of(f: str, common: int, more: int, size: int) -> tuple[int, int]:
    """The same of a set that has so many tokens of one of that size, and so many more."""
    if f == "jaccard":
        return common, more + size
    if f == "dice":
        return 2 * common, common + more + size
    if f == "cosine":
        return common * common, (common + more) * size
    raise ValueError(f)


def best(pairs: Iterator[tuple[int, int]]) -> tuple[int, int]:
    top = (0, 1)
    for i, u in pairs:
        if u and (i * top[1] > top[0] * u or (i and i * top[1] == top[0] * u and u < top[1])):
            top = (i, u)
    return top


def osd_directed(toks: Sequence[str], occ: Sequence[Occurrence], other: Sequence[str], f: str = "jaccard", limit: int | None = None) -> tuple[int, int]:
    """One-sided derivation similarity with only the first string rewritten."""
    plain = set(other)
    return best(parts(f, set(d), plain) for d in derive(toks, occ, limit))


def osd_by_states(toks: Sequence[str], occ: Sequence[Occurrence], other: Sequence[str], f: str = "jaccard") -> tuple[int, int]:
    """osd_directed without a list of derived strings, for strings that derive too many.

    A head of the string is known by the tokens it has made: those that the other string has and those it lacks, each as
    a set of the tokens that later places may bring again and a number of the others. A head goes where one that
    ends at the same place is at least as good however both go on.
    """
    plain = set(other)
    at: dict[int, set[tuple[int, tuple[str, ...]]]] = {i + 1: {(i + 1, (t,))} for i, t in enumerate(toks)}
    for start, end, rw in occ:
        at[start].add((end, rw))
    again: list[frozenset[str]] = [frozenset()] * (len(toks) + 2)
    for i in range(len(toks), 0, -1):
        again[i] = again[i + 1] | {t for _, rw in at[i] for t in rw}
    empty = (0, frozenset(), 0, frozenset())
    stand = {0: {empty}}
    for i in range(len(toks)):
        for common, shared, more, lacked in _undominated(stand.pop(i, set())):
            for end, rw in at[i + 1]:
                new = set(rw) - shared - lacked
                mine, theirs = shared | (new & plain), lacked | (new - plain)
                later = again[end + 1]
                head = (common + len(mine - later), mine & later, more + len(theirs - later), theirs & later)
                stand.setdefault(end, set()).add(head)
    return best(parts_of(f, common, more, len(plain)) for common, _, more, _ in stand.get(len(toks), {empty}))


def _undominated(heads: set[tuple]) -> list[tuple]:
    kept: list[tuple] = []
    for b in sorted(heads, key=lambda h: (h[2] + len(h[3]) - h[0] - len(h[1]), h[2], len(h[3]))):
        if not any(a[0] - len(b[1] - a[1]) >= b[0] and a[2] + len(a[3] - b[3]) <= b[2] for a in kept):
            kept.append(b)
    return kept


def osd(a: Sequence[str], occ_a: Sequence[Occurrence], b: Sequence[str], occ_b: Sequence[Occurrence], f: str = "jaccard", limit: int | None = None) -> Fraction:
    return max(Fraction(*osd_directed(a, occ_a, b, f, limit)), Fraction(*osd_directed(b, occ_b, a, f, limit)))


def best_of_sets(left: Sequence[set[str] | frozenset[str]], right: Sequence[set[str] | frozenset[str]], limit: int | None = None) -> tuple[int, int]:
    """Best Jaccard of a set of one side and a set of the other."""
    if limit is not None and len(left) * len(right) > limit:
        raise OverBudget(f"{len(left) * len(right)} pairs of sets")
    return best(parts("jaccard", x, y) for x in left for y in right)


def rewrite_both(a: Sequence[str], occ_a: Sequence[Occurrence], b: Sequence[str], occ_b: Sequence[Occurrence], limit: int | None = None) -> tuple[int, int]:
    """Best pair of derived strings of both."""
    return best_of_sets([set(d) for d in derive(a, occ_a, limit)], [set(d) for d in derive(b, occ_b, limit)], limit)


def expand_both(a: Sequence[str], occ_a: Sequence[Occurrence], b: Sequence[str], occ_b: Sequence[Occurrence], limit: int | None = None) -> tuple[int, int]:
    """Best pair of expanded strings of both."""
    return best_of_sets(appended(a, occ_a, limit), appended(b, occ_b, limit), limit)


def append_one_sided(a: Sequence[str], occ_a: Sequence[Occurrence], b: Sequence[str], occ_b: Sequence[Occurrence]) -> tuple[int, int]:
    """One string expanded, the other as it is: the variant that keeps original tokens."""
    return best([*(parts("jaccard", x, set(b)) for x in appended(a, occ_a)), *(parts("jaccard", set(a), y) for y in appended(b, occ_b))])
