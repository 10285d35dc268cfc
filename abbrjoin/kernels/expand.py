"""Two-sided expansion of pairs of strings, with tokens as bits of one pair: the values of derive.expand_both and greedy.expand_greedy."""

from __future__ import annotations

from collections.abc import Sequence

from abbrjoin.kernels.derive import Occurrence, OverBudget


class Expandable:
    """One string with the distinct rewrites that may be appended to it, in order."""

    def __init__(self, toks: Sequence[str], occ: Sequence[Occurrence]):
        self.toks = list(toks)
        self.rewrites = sorted({o[2] for o in occ})
        self.place: dict[str, int] = {}
        self.own, self.more = self.bits(self.place)

    def bits(self, place: dict[str, int]) -> tuple[int, list[int]]:
        """The tokens and each rewrite as bits at the given places; new tokens get the next ones."""
        own = 0
        for t in self.toks:
            own |= 1 << place.setdefault(t, len(place))
        more = []
        for rw in self.rewrites:
            m = 0
            for t in rw:
                m |= 1 << place.setdefault(t, len(place))
            more.append(m)
        return own, more


def greedily(a: Expandable, b: Expandable) -> tuple[int, int]:
    """Of all rewrites of both strings the one that raises Jaccard most is appended, as long as one does."""
    own, more = b.bits(dict(a.place))
    sides = [a.own, own]
    left = [(0, m) for m in a.more] + [(1, m) for m in more]
    inter, union = (a.own & own).bit_count(), (a.own | own).bit_count()
    while True:
        top = None
        for which, m in left:
            own, other = sides[which], sides[1 - which]
            if m & other & ~own:
                i, u = ((own | m) & other).bit_count(), (own | m | other).bit_count()
                if i * union > inter * u and (top is None or i * top[1] > top[0] * u):
                    top = (i, u, which, m)
        if top is None:
            return inter, union
        inter, union = top[:2]
        sides[top[2]] |= top[3]
        left.remove(top[2:])


def _sets(own: int, more: list[int], budget: int | None) -> list[int]:
    sets = {own}
    for m in more:
        sets |= {s | m for s in sets}
        if budget is not None and len(sets) > budget:
            raise OverBudget(f"over {budget} expanded strings")
    return list(sets)


def exact(a: Expandable, b: Expandable, budget: int | None = None) -> tuple[int, int]:
    """The best pair of expanded strings; of equal ratios any.

    A rewrite that brings nothing that the other string can have never helps. What is left of both, all appended, is the
    best there is unless it brings tokens that the other cannot have; only then are the subsets tried.
    """
    own, more = b.bits(dict(a.place))
    sides, left = (a.own, own), [a.more, more]
    while True:
        reach = [own | _all(more) for own, more in zip(sides, left, strict=True)]
        useful = [[m for m in left[k] if m & ~sides[k] & reach[1 - k]] for k in (0, 1)]
        if list(map(len, useful)) == list(map(len, left)):
            break
        left = useful
    common = (reach[0] & reach[1]).bit_count()
    bound = common + (sides[0] & ~reach[1]).bit_count() + (sides[1] & ~reach[0]).bit_count()
    if (reach[0] | reach[1]).bit_count() == bound:
        return common, bound
    first, second = _sets(sides[0], left[0], budget), _sets(sides[1], left[1], budget)
    if budget is not None and len(first) * len(second) > budget:
        raise OverBudget(f"{len(first) * len(second)} pairs of sets")
    top = (0, 1)
    for x in first:
        for y in second:
            i, u = (x & y).bit_count(), (x | y).bit_count()
            if i * top[1] > top[0] * u:
                top = (i, u)
                if i * bound == common * u:
                    return top
    return top


def _all(masks: list[int]) -> int:
    out = 0
    for m in masks:
        out |= m
    return out
