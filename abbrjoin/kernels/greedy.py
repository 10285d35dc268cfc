"""Greedy verification: apply the most useful rule again and again.

A rule's usefulness is the share of its rewrite's tokens that the other string still has. Ties are decided by a named
policy, always down to the rule's text, so results do not depend on the order of anything.
"""

from __future__ import annotations

from collections.abc import Sequence

from abbrjoin.kernels.derive import Occurrence

#: Smaller keys are preferred among equally useful rules.
TIES = {
    "balanced": lambda o, c: (abs(o[1] - o[0] + 1 - len(o[2])), len(o[2]), o[1] - o[0] + 1),
    "larger_c": lambda o, c: (-c,),
    "leftmost": lambda o, c: (o[0],),
}


def usefulness(rw: Sequence[str], other: set[str]) -> tuple[int, int]:
    """(common tokens, length of the rewrite)."""
    return len(set(rw) & other), len(rw)


def greedy(toks: Sequence[str], occ: Sequence[Occurrence], other: Sequence[str], tie: str = "balanced") -> tuple[int, int, list[Occurrence]]:
    """Jaccard of the greedily derived string with the other one, as (intersection, union), and the rules applied."""
    key, left, rest = TIES[tie], list(occ), set(other)
    applied: list[Occurrence] = []
    while True:
        top, chosen = None, None
        for o in left:
            c, n = usefulness(o[2], rest)
            if c:
                own = (-(c / n), *key(o, c), o[0], " ".join(toks[o[0] - 1 : o[1]]), " ".join(o[2]))
                if top is None or own < top:
                    top, chosen = own, o
        if chosen is None:
            break
        applied.append(chosen)
        left = [o for o in left if o[1] < chosen[0] or o[0] > chosen[1]]
        rest -= set(chosen[2])
    out: set[str] = set()
    i = 1
    starts = {o[0]: o for o in applied}
    while i <= len(toks):
        if i in starts:
            out |= set(starts[i][2])
            i = starts[i][1] + 1
        else:
            out.add(toks[i - 1])
            i += 1
    plain = set(other)
    return len(out & plain), len(out | plain), sorted(applied)


def verify(toks: Sequence[str], occ: Sequence[Occurrence], other: Sequence[str], ties: Sequence[str] = ("balanced",), floor: bool = False) -> tuple[int, int]:
    """The best over some tie policies, and over plain Jaccard with floor. Each is the value of a derived string."""
    found = [greedy(toks, occ, other, t)[:2] for t in ties]
    if floor:
        a, b = set(toks), set(other)
        found.append((len(a & b), len(a | b)))
    best = found[0]
    for i, u in found[1:]:
        if i * best[1] > best[0] * u:
            best = (i, u)
    return best


class Rewriter:
    """One string with its occurrences, ready for greedy verification against many others.

    What does not depend on the other string is done once: which occurrences hold a token, and their order under each
    policy. An other string's tokens are bits, so that an occurrence's common tokens are a mask.
    """

    def __init__(self, toks: Sequence[str], occ: Sequence[Occurrence], ties: Sequence[str] = tuple(TIES)):
        self.toks, self.occ, self.ties = list(toks), list(occ), tuple(ties)
        self.holders: dict[str, list[int]] = {}
        for k, o in enumerate(self.occ):
            for t in set(o[2]):
                self.holders.setdefault(t, []).append(k)
        self.place: dict[str, list[int]] = {}
        tails = [(o[0], " ".join(self.toks[o[0] - 1 : o[1]]), " ".join(o[2])) for o in self.occ]
        for tie in self.ties:
            fixed = [tails[k] if tie == "larger_c" else (TIES[tie](o, 0), tails[k]) for k, o in enumerate(self.occ)]
            place = [0] * len(fixed)
            for i, k in enumerate(sorted(range(len(fixed)), key=fixed.__getitem__)):
                place[k] = i
            self.place[tie] = place

    def _applied(self, masks: dict[int, int], every: int, tie: str) -> list[int]:
        left = [(masks[k], len(self.occ[k][2]), k) for k in sorted(masks, key=self.place[tie].__getitem__)]
        by_count, applied, rest = tie == "larger_c", [], every
        while left:
            top, most, chosen = 0.0, 0, None
            for own in left:
                c = (own[0] & rest).bit_count()
                if c:
                    share = c / own[1]
                    if share > top or (by_count and share == top and c > most):
                        top, most, chosen = share, c, own
            if chosen is None:
                break
            start, end, _ = self.occ[chosen[2]]
            applied.append(chosen[2])
            rest &= ~chosen[0]
            left = [own for own in left if self.occ[own[2]][1] < start or self.occ[own[2]][0] > end]
        return applied

    def verify(self, other: Sequence[str], floor: bool = False) -> tuple[int, int]:
        """The same value as the function of this name."""
        plain = set(other)
        masks: dict[int, int] = {}
        for j, t in enumerate(plain):
            for k in self.holders.get(t, ()):
                masks[k] = masks.get(k, 0) | 1 << j
        best: tuple[int, int] | None = None
        seen = set()
        for applied in [*(self._applied(masks, (1 << len(plain)) - 1, tie) for tie in self.ties), *([[]] if floor else [])]:
            key = tuple(sorted(applied))
            if key in seen:
                continue
            seen.add(key)
            starts = {self.occ[k][0]: self.occ[k] for k in applied}
            out: set[str] = set()
            i = 1
            while i <= len(self.toks):
                if i in starts:
                    out.update(starts[i][2])
                    i = starts[i][1] + 1
                else:
                    out.add(self.toks[i - 1])
                    i += 1
            inter = len(out & plain)
            union = len(out) + len(plain) - inter
            if best is None or inter * best[1] > best[0] * union:
                best = (inter, union)
        return best


def expand_greedy(a: Sequence[str], occ_a: Sequence[Occurrence], b: Sequence[str], occ_b: Sequence[Occurrence]) -> tuple[int, int]:
    """Two-sided expansion: of all rules of both strings append the one that raises Jaccard most, as long as one does."""
    sides = [set(a), set(b)]
    left = sorted({(0, o[2]) for o in occ_a} | {(1, o[2]) for o in occ_b})
    inter, union = len(sides[0] & sides[1]), len(sides[0] | sides[1])
    while True:
        top = None
        for which, rw in left:
            grown, other = sides[which] | set(rw), sides[1 - which]
            i, u = len(grown & other), len(grown | other)
            if i * union > inter * u and (top is None or i * top[1] > top[0] * u):
                top = (i, u, which, rw)
        if top is None:
            return inter, union
        inter, union = top[:2]
        sides[top[2]] = sides[top[2]] | set(top[3])
        left.remove((top[2], top[3]))
