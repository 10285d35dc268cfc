"""Greedy self-join under a dictionary learned from the strings' own tokens and pairs of tokens, without lists of occurrences.

A short token has nearly all spans that it is a subsequence of as rewrites, so occurrences of all strings are far more than
rules, and rules far more than strings. Here the strings are told to all tasks as token ids, and what a rule relates as
lists of ids, once for all strings. As rewrites are of one or two tokens, the greedy choice under the balanced policy is
four passes over the first string: a token to one, two tokens to one, a token to two that are both left in the other
string, a token to two of which one is. All first strings are held against a second one at a time, as bits of its tokens:
what no rule reaches rules out most, and the passes run over all others at once.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.kernels.trie import Trie
from abbrjoin.plans.lineage import cut
from abbrjoin.schemas import ratio

#: Strings of at most so many characters together are told to all tasks; others are joined by signatures.
TOLD_CHARS = 16_000_000
#: Tokens of a second string that are held as bits of a long; with more it is verified against the strings one by one. Pairs of its tokens take as many longs as they need.
BITS = 62
#: First strings that the passes run over at once.
HELD_AT_ONCE = 1 << 16
#: Members of lists that are turned at once.
TURNED_AT_ONCE = 1 << 22
NONE = np.iinfo(np.int32).max
VOWELS = frozenset("aeiou")
CONSONANTS = frozenset("bcdfghjklmnpqrstvwxyz")


class Fit:
    """Whether an abbreviation is learned for a full form: a subsequence of it, and the default patterns of the refiner if refined."""

    def __init__(self, refined: bool):
        self.refined = refined
        self.patterns: dict[str, re.Pattern | None] = {}

    def passes(self, abbr: str, full: str) -> bool:
        """The patterns alone, of a subsequence."""
        if not self.refined:
            return True
        if abbr in full.split(" "):
            return False
        if abbr not in self.patterns:
            self.patterns[abbr] = re.compile("".join("(?:|.*[^b-df-hj-np-tv-z])" + c if c in VOWELS else ".*" + re.escape(c) for c in abbr)) if VOWELS & set(abbr) else None
        pattern = self.patterns[abbr]
        return pattern is None or pattern.match(full) is not None

    def __call__(self, abbr: str, full: str) -> bool:
        rest = iter(full)
        return all(c in rest for c in abbr) and self.passes(abbr, full)


def fits(strings: DataFrame) -> bool:
    """Whether the strings are few enough to be told to all tasks."""
    return (strings.agg(F.sum(F.length("norm"))).first()[0] or 0) <= TOLD_CHARS


def _learned(strings: DataFrame, words: list[str], spans: np.ndarray, refined: bool, min_chars: int) -> tuple[tuple[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]:
    """Tokens that are learned for each token, and for each pair of tokens."""
    spark = strings.sparkSession
    told = spark.sparkContext.broadcast((words, spans))

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = None
        words, spans = told.value
        for batch in batches:
            if trie is None:
                trie, fit, place = Trie([w for w in words if len(w) >= min_chars]), Fit(refined), {w: i for i, w in enumerate(words)}
            of = []
            for k in batch.column(0).to_pylist():
                full = words[k] if k < len(words) else f"{words[spans[k - len(words)] >> 32]} {words[spans[k - len(words)] & 0xFFFFFFFF]}"
                of.append(np.sort(np.array([place[a] for a in trie.walk(full.replace(" ", ""))[0] if a != full and fit.passes(a, full)], np.int32)).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(of, pa.binary())], names=["id", "of"])

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    found = cut(spark.range(0, len(words) + len(spans), 1, parts).mapInArrow(walk, "id long, of binary"))
    n = np.zeros(len(words) + len(spans), np.int64)
    sizes = found.select("id", (F.octet_length("of") / 4).cast("int").alias("n")).toPandas()
    n[sizes["id"]] = sizes["n"]
    starts = np.concatenate([[0], np.cumsum(n)])
    # Rules are far more than strings, so the driver holds them once, and of a frame one partition at a time.
    members = np.empty(starts[-1], np.int32)
    for row in found.toLocalIterator():
        members[starts[row.id] : starts[row.id + 1]] = np.frombuffer(row.of, np.int32)
    k = len(words)
    return (starts[: k + 1], members[: starts[k]]), (starts[k:] - starts[k], members[starts[k] :])


def _listed(lists: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    return np.concatenate([[0], np.cumsum([len(x) for x in lists], dtype=np.int64)]), np.concatenate([np.zeros(0, np.int32), *lists])


def _turned(lists: tuple[np.ndarray, np.ndarray], n: int) -> tuple[np.ndarray, np.ndarray]:
    """By each of n members the lists that hold it, made from about TURNED_AT_ONCE members at a time."""
    starts, members = lists
    first = [*(np.searchsorted(starts, np.arange(0, starts[-1], TURNED_AT_ONCE), side="right") - 1).tolist(), len(starts) - 1]
    ranges = [(a, b) for a, b in zip(first, first[1:], strict=False) if a < b]
    counts = np.zeros(n, np.int64)
    for a, b in ranges:
        counts += np.bincount(members[starts[a] : starts[b]], minlength=n)
    out = np.empty(len(members), np.int32)
    ends = np.concatenate([[0], np.cumsum(counts)])
    at = ends[:-1].copy()
    for a, b in ranges:
        own = members[starts[a] : starts[b]]
        order = np.argsort(own, kind="stable")
        holder = np.repeat(np.arange(a, b, dtype=np.int32), np.diff(starts[a : b + 1]))[order]
        counts = np.bincount(own, minlength=n)
        before = np.cumsum(counts) - counts
        out[np.repeat(at - before, counts) + np.arange(len(own))] = holder
        at += counts
    return ends, out


def _at(lists: tuple[np.ndarray, np.ndarray], k: int) -> np.ndarray:
    return lists[1][lists[0][k] : lists[0][k + 1]]


def _pairs_of(flat: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of tokens that follow each other, ascending as their texts do, and by place the pair that begins there; one more where none does."""
    code = np.full(len(flat), -1, np.int64)
    code[:-1] = flat[:-1].astype(np.int64) << 32 | flat[1:]
    code[starts[1:] - 1] = -1
    spans = np.unique(code[code >= 0])
    return spans, np.where(code >= 0, np.searchsorted(spans, code), len(spans))


class Held:
    """All strings as token ids, ascending with the tokens' texts, and the rules. single, pair: tokens learned for each token and each pair; to_single, to_pair: the lists turned."""

    def __init__(self, words: list[str], flat: np.ndarray, starts: np.ndarray, single: tuple, pair: tuple, to_single: tuple, to_pair: tuple, theta: Fraction):
        self.words, self.flat, self.starts, self.theta = words, flat, starts, theta
        self.single, self.pair, self.to_single, self.to_pair = single, pair, to_single, to_pair
        self.size = np.diff(starts)
        own = np.repeat(np.arange(len(self.size)), self.size)
        _, back, n = np.unique(own * len(words) + flat, return_inverse=True, return_counts=True)
        self.share = (1 / n[back]).astype(np.float32)
        self.spans, self.span_at = _pairs_of(flat, starts)
        first, second = self.spans >> 32, self.spans & 0xFFFFFFFF
        with_token = np.concatenate([first, second[first != second]])
        ids = np.concatenate([np.arange(len(first)), np.flatnonzero(first != second)])
        order = np.lexsort((ids, with_token))
        self.behind = np.concatenate([[0], np.cumsum(np.bincount(with_token, minlength=len(words)))]), ids[order]
        self.direct, self.halved, self.mine = (np.zeros(len(words), np.int64) for _ in range(3))
        self.couples: list[np.ndarray] = []
        self.joined = np.zeros(len(self.spans) + 1, np.int64)
        self.least = np.full((len(words), BITS), NONE, np.int32)
        self.known: dict[int, tuple[np.ndarray, np.ndarray]] = {}

    def one(self, t: int) -> np.ndarray:
        """Tokens that a rule relates to t."""
        return np.concatenate([_at(self.single, t), _at(self.to_single, t)])

    def half(self, t: int) -> tuple[np.ndarray, np.ndarray]:
        """Tokens learned for a pair that t is of, each with the least such pair."""
        if t not in self.known:
            if len(self.known) > 5_000:
                self.known.clear()
            spans = _at(self.behind, t)
            lists = [_at(self.pair, k) for k in spans]
            tokens, first = np.unique(np.concatenate([np.zeros(0, np.int32), *lists]), return_index=True)
            self.known[t] = tokens, np.repeat(spans, [len(x) for x in lists])[first].astype(np.int32)
        return self.known[t]

    def within(self, own: np.ndarray) -> list[int]:
        """Pairs of two of these tokens, ascending."""
        code = (own[:, None] << 32 | own[None, :]).ravel()
        where = np.minimum(np.searchsorted(self.spans, code), len(self.spans) - 1)
        code = np.unique(where[(self.spans[where] == code) & (code >> 32 != code & 0xFFFFFFFF)]) if len(self.spans) else code[:0]
        return code.tolist()

    def matches(self, y: int) -> np.ndarray:
        """x, intersection, union of all first strings that reach the threshold with y."""
        own = np.unique(self.flat[self.starts[y] : self.starts[y + 1]]).astype(np.int64)
        couples = self.within(own)
        if len(own) > BITS:
            return self._one_by_one(y, own, couples)
        for j, t in enumerate(own.tolist()):
            self.direct[self.one(t)] |= 1 << j
            self.joined[_at(self.to_pair, t)] |= 1 << j
            tokens, least = self.half(t)
            self.halved[tokens] |= 1 << j
            self.least[tokens, j] = least
        for k, s in enumerate(couples):
            if k // BITS == len(self.couples):
                self.couples.append(np.zeros(len(self.words), np.int64))
            self.couples[k // BITS][_at(self.pair, s)] |= 1 << k % BITS
        self.mine[own] = 1 << np.arange(len(own))
        try:
            found = self._reaching(len(own), y)
            return np.concatenate([np.zeros((0, 3), np.int64), *(self._passes(found[a : a + HELD_AT_ONCE], own, couples) for a in range(0, len(found), HELD_AT_ONCE))])
        finally:
            for j, t in enumerate(own.tolist()):
                tokens, _ = self.half(t)
                self.direct[self.one(t)] = self.halved[tokens] = 0
                self.least[tokens, j] = NONE
                self.joined[_at(self.to_pair, t)] = 0
            for k, s in enumerate(couples):
                self.couples[k // BITS][_at(self.pair, s)] = 0
            self.mine[own] = 0

    def _reaching(self, n: int, y: int) -> np.ndarray:
        """First strings that rules allow to reach the threshold with the n tokens of y."""
        s = self.joined[self.span_at]
        touched = (self.direct | self.halved | self.mine)[self.flat] | s
        reach = np.bitwise_count(np.bitwise_or.reduceat(touched, self.starts[:-1])).astype(np.int64)
        # A place that no rule touches and whose token y lacks stays in the derived string.
        used = touched != 0
        used[1:] |= s[:-1] != 0
        stays = np.add.reduceat(np.where(used, np.float32(0), self.share), self.starts[:-1])
        good = reach * self.theta.denominator >= self.theta.numerator * (n + np.ceil(stays - 1e-3))
        good[y] = False
        return np.flatnonzero(good)

    def _passes(self, found: np.ndarray, own: np.ndarray, couples: list[int]) -> np.ndarray:
        n, num, den = len(own), self.theta.numerator, self.theta.denominator
        # Places by strings, so that a place of all strings is contiguous.
        size = self.size[found]
        most = int(size.max())
        at = np.minimum(self.starts[found] + np.arange(most)[:, None], len(self.flat) - 1)
        free = np.arange(most)[:, None] < size
        rest = np.full(len(found), (1 << n) - 1, np.int64)
        toks = self.flat[at]
        d, s = self.direct[toks], self.joined[self.span_at[at]]
        for i in range(most):
            low = np.where(free[i], d[i] & rest, 0)
            low &= -low
            rest ^= low
            free[i] &= low == 0
        s[:-1] &= np.where(free[:-1] & free[1:], rest, 0)
        s[-1] = 0
        found, rest, free, toks, s, most = self._left(n, found, rest, free, toks, s)
        for i in np.flatnonzero(s.any(axis=1)).tolist():
            low = np.where(free[i] & free[i + 1], s[i] & rest, 0)
            low &= -low
            rest ^= low
            free[i] &= low == 0
            free[i + 1] &= low == 0
        found, rest, free, toks, _, most = self._left(n, found, rest, free, toks, None)
        place = {t: 1 << j for j, t in enumerate(own.tolist())}
        both = np.array([place[int(self.spans[k]) >> 32] | place[int(self.spans[k]) & 0xFFFFFFFF] for k in couples], np.int64)
        # By long the couples, as bits, that a string is yet to have both tokens of, and those that share a token with each.
        parts = [(np.arange(a, min(a + BITS, len(both))), (1 << np.arange(min(BITS, len(both) - a))).astype(np.int64)) for a in range(0, len(both), BITS)]
        whole, meets = [], []
        for k, holds in parts:
            left = np.full(len(found), holds.sum(), np.int64)
            for j in range(n):
                left &= np.where(rest >> j & 1, -1, ~int(holds[both[k] >> j & 1 != 0].sum()))
            whole.append(left)
            meets.append(np.where(both[:, None] & both[k], holds, 0).sum(axis=1))
        for i in range(most) if any(x.any() for x in whole) else ():
            for p in range(len(parts)):
                c = np.where(free[i], self.couples[p][toks[i]] & whole[p], 0)
                hit = np.flatnonzero(c)
                taken = parts[p][0][np.bitwise_count((c[hit] & -c[hit]) - 1)]
                rest[hit] ^= both[taken]
                for left, met in zip(whole, meets, strict=True):
                    left[hit] &= ~met[taken]
                free[i, hit] = False
        gained = ~rest & ((1 << n) - 1)
        chosen = np.full(free.shape, -1, np.int64)
        bit, bits = self.mine, (np.int64(1) << np.arange(n))[:, None]
        for i in range(most):
            some = np.flatnonzero(free[i] & (self.halved[toks[i]] & rest != 0))
            if len(some):
                ranks = np.where(rest[some] & bits != 0, self.least[toks[i, some], :n].T, NONE).min(axis=0)
                span = self.spans[ranks]
                chosen[i, some] = span
                free[i, some] = False
                rest[some] &= ~(bit[span >> 32] | bit[span & 0xFFFFFFFF])
        tokens = np.concatenate([np.where(free, toks, -1), np.where(chosen >= 0, chosen >> 32, -1), np.where(chosen >= 0, chosen & 0xFFFFFFFF, -1)])
        shared = np.where(tokens >= 0, bit[tokens], 0)
        inter = np.bitwise_count(gained | np.bitwise_or.reduce(shared, axis=0)).astype(np.int64)
        good = np.flatnonzero(inter * den >= num * n)
        other = np.sort(np.where(shared[:, good] == 0, tokens[:, good], -1), axis=0)
        union = n + (other[:1] >= 0).sum(axis=0) + ((other[1:] != other[:-1]) & (other[1:] >= 0)).sum(axis=0)
        out = np.stack([found[good], inter[good], union], axis=1)
        return out[out[:, 1] * den >= num * union]

    def _left(self, n: int, found: np.ndarray, rest: np.ndarray, free: np.ndarray, toks: np.ndarray, s: np.ndarray | None) -> tuple:
        """Of strings amid the passes those that may reach the threshold with n tokens. s: what two places may still be joined to."""
        o, h = np.where(free, self.mine[toks], 0), np.where(free, self.halved[toks] & rest, 0)
        kept = ~rest & ((1 << n) - 1) | np.bitwise_or.reduce(o, axis=0)
        # A place gives two tokens at most, two places together one.
        able, touched, extra = np.minimum(np.bitwise_count(h), 2).sum(axis=0), (o | h) != 0, np.bitwise_or.reduce(h, axis=0)
        if s is not None:
            able, extra = able + (s != 0).sum(axis=0), extra | np.bitwise_or.reduce(s, axis=0)
            touched |= s != 0
            touched[1:] |= s[:-1] != 0
        inter = np.bitwise_count(kept).astype(np.int64) + np.minimum(np.bitwise_count(extra & ~kept), able)
        stays = np.ceil(np.where(free & ~touched, self.share_of(found, len(toks)), 0).sum(axis=0) - 1e-3)
        good = np.flatnonzero(inter * self.theta.denominator >= self.theta.numerator * (n + stays))
        most = int(self.size[found[good]].max()) if len(good) else 1
        return found[good], rest[good], free[:most, good], toks[:most, good], None if s is None else s[:most, good], most

    def share_of(self, found: np.ndarray, most: int) -> np.ndarray:
        """One over how often the string has the token of each place."""
        return self.share[np.minimum(self.starts[found] + np.arange(most)[:, None], len(self.flat) - 1)]

    def _one_by_one(self, y: int, own: np.ndarray, couples: list[int]) -> np.ndarray:
        """matches where y has more tokens than a long has bits."""
        one: dict[int, list[int]] = {}
        two: dict[int, list[tuple[int, int]]] = {}
        joined: dict[int, list[int]] = {}
        within: dict[int, list[int]] = {}
        for t in own.tolist():
            for a in self.one(t).tolist():
                one.setdefault(a, []).append(t)
            for k in _at(self.to_pair, t).tolist():
                joined.setdefault(k, []).append(t)
            for a, k in zip(*(x.tolist() for x in self.half(t)), strict=True):
                two.setdefault(a, []).append((k, t))
        for k in couples:
            for a in _at(self.pair, k).tolist():
                within.setdefault(a, []).append(k)
        of = lambda k: {int(self.spans[k]) >> 32, int(self.spans[k]) & 0xFFFFFFFF}
        plain, rows = set(own.tolist()), []
        for x in range(len(self.size)):
            if x == y:
                continue
            a, b = self.starts[x], self.starts[x + 1]
            toks, spans = self.flat[a:b].tolist(), self.span_at[a:b].tolist()
            rest, out, free = set(plain), set(), [True] * len(toks)
            for i, a in enumerate(toks):
                t = next((t for t in one.get(a, ()) if t in rest), None)
                if t is not None:
                    rest.discard(t)
                    out.add(t)
                    free[i] = False
            for i in range(len(toks) - 1):
                t = next((t for t in joined.get(spans[i], ()) if t in rest), None) if free[i] and free[i + 1] else None
                if t is not None:
                    rest.discard(t)
                    out.add(t)
                    free[i] = free[i + 1] = False
            for choices in (within, {a: [k for k, _ in sorted(two.get(a, ()))] for a in toks}):
                for i, a in enumerate(toks):
                    need = 2 if choices is within else 1
                    k = next((k for k in choices.get(a, ()) if len(of(k) & rest) >= need), None) if free[i] else None
                    if k is not None:
                        rest -= of(k)
                        out |= of(k)
                        free[i] = False
            out.update(a for a, f in zip(toks, free, strict=True) if f)
            inter = len(out & plain)
            union = len(out) + len(plain) - inter
            if inter * self.theta.denominator >= union * self.theta.numerator:
                rows.append((x, inter, union))
        return np.array(rows, np.int64).reshape(-1, 3)


def greedy_pairs(strings: DataFrame, theta: Fraction | str, refined: bool = True, min_abbr_chars: int = 1) -> DataFrame:
    """derive_id, plain_id, inter, uni, status of ordered pairs that reach the threshold, as verified greedily under all rules learned from at most two tokens."""
    t, spark = ratio(theta), strings.sparkSession
    texts = strings.select("str_id", "norm").orderBy("norm").toPandas()  # bounded by TOLD_CHARS
    if not len(texts):
        return spark.createDataFrame([], "derive_id long, plain_id long, inter int, uni int, status string")
    toks = [x.split(" ") for x in texts["norm"]]
    words = sorted({w for x in toks for w in x})
    place = {w: i for i, w in enumerate(words)}
    flat = np.array([place[w] for x in toks for w in x], np.int32)
    starts = np.concatenate([[0], np.cumsum([len(x) for x in toks])])
    single, pair = _learned(strings, words, _pairs_of(flat, starts)[0], refined, min_abbr_chars)
    told = spark.sparkContext.broadcast((words, flat, starts, single, pair, texts["str_id"].to_numpy(np.int64)))
    texts = len(texts)
    del words, toks, place, single, pair

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in batches:
            if held is None:
                *parts, ids = told.value
                held = Held(*parts, *(_turned(x, len(parts[0])) for x in parts[3:]), t)
            for y in batch.column(0).to_pylist():
                got = held.matches(y)
                yield pa.RecordBatch.from_arrays([pa.array(ids[got[:, 0]]), pa.array(np.full(len(got), ids[y])), pa.array(got[:, 1].astype(np.int32)), pa.array(got[:, 2].astype(np.int32)), pa.array(["ok"] * len(got), pa.string())], names=["derive_id", "plain_id", "inter", "uni", "status"])

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return cut(spark.range(0, texts, 1, min(parts, texts)).mapInArrow(over, "derive_id long, plain_id long, inter int, uni int, status string"))
