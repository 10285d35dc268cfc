"""Pairs of token sets of at least a Jaccard similarity, for large tables of short strings: exact, and few bytes a string.

Two sets that match share a token among the first tokens of both in any common order, and two tokens among the first and
one more. Rare tokens are keys by themselves, frequent ones only as pairs of them, so no key has a long list. Sets meet as
56 bits and a size, and only pairs that these do not rule out are made distinct and compared as texts.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.functions.measures import jaccard_parts, reaches
from abbrjoin.plans.lineage import cut
from abbrjoin.schemas import ratio

#: Tokens of more strings than this are frequent; at most so many of them, the most frequent, are told to all tasks, and others are keys by themselves.
FREQUENT, MOST_FREQUENT = 1024, 200_000
#: Keys of one of two sets that are told to all tasks at most, and meetings of keys that a task holds at once.
TOLD_KEYS, MET_AT_ONCE = 1_000_000, 2_000_000
#: In a row the low byte is the size of the set, and this if it is no less; the others are bits of its tokens.
LARGE = 255
MIX = np.uint64(0xD6E8FEB86659FD93)


def _ranges(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    ends = np.cumsum(lengths)
    return np.arange(int(lengths.sum()), dtype=np.int64) - np.repeat(ends - lengths, lengths) + np.repeat(starts, lengths)


def keys(tok: np.ndarray, size: np.ndarray, heavy: np.ndarray, place: np.ndarray, t: Fraction) -> tuple[np.ndarray, np.ndarray]:
    """(row, key) of sets whose hashed tokens follow each other. heavy: the frequent tokens in ascending order, place: theirs in the order, from 1."""
    row = np.repeat(np.arange(len(size)), size)
    at = np.zeros(len(tok), np.int64)
    if len(heavy):
        where = np.minimum(np.searchsorted(heavy, tok), len(heavy) - 1)
        at = np.where(heavy[where] == tok, place[where], 0)
    order = np.lexsort((tok, at, row))
    tok, at = tok[order], at[order]
    first = np.cumsum(size) - size
    need = -(-t.numerator * size // t.denominator)
    kept = np.minimum(size, size - need + 2)
    own = _ranges(first, kept)
    # Only sets as small as this may share one token and match.
    alone = (at[own] == 0) | (t.numerator * size[row[own]] <= t.denominator)
    single = own[alone]
    often = own[at[own] > 0]
    held = np.bincount(row[often], minlength=len(size))
    stop = np.cumsum(held)[row[often]]
    rest = stop - np.arange(len(often)) - 1
    a, b = np.repeat(often, rest), often[_ranges(np.arange(len(often)) + 1, rest)]
    pair = (tok[a].view(np.uint64) * MIX ^ (tok[b].view(np.uint64) >> np.uint64(29))) * MIX + tok[b].view(np.uint64)
    return np.concatenate([row[single], row[a]]), np.concatenate([tok[single], pair.view(np.int64)])


def _sets(texts: DataFrame) -> DataFrame:
    return texts.select("str_id", "norm", F.transform(F.array_distinct(F.split("norm", " ")), lambda x: F.xxhash64(x)).alias("toks"))


def _frequent(sets: DataFrame) -> Broadcast:
    """The frequent tokens, in ascending order, and their places in the order of all tokens."""
    often = sets.select(F.explode("toks").alias("tok")).groupBy("tok").agg(F.count("*").alias("df")).filter(F.col("df") > FREQUENT).orderBy(F.desc("df"), "tok").limit(MOST_FREQUENT).toPandas()  # bounded: an order of tokens only
    tok, df = often["tok"].to_numpy(np.int64), often["df"].to_numpy(np.int64)
    by_token, place = np.argsort(tok), np.empty(len(tok), np.int64)
    place[np.lexsort((tok, df))] = np.arange(1, len(tok) + 1)
    return sets.sparkSession.sparkContext.broadcast((tok[by_token], place[by_token]))


def _rows(lists: pa.ListArray, heavy: tuple[np.ndarray, np.ndarray], t: Fraction) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, key as 32 bits, bits and size of the row) of sets of hashed tokens, none of them empty."""
    size = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
    own = lists.flatten().to_numpy(zero_copy_only=False)
    if not len(own):
        return np.zeros(0, np.int64), np.zeros(0, np.int32), np.zeros(0, np.int64)
    bits = np.bitwise_or.reduceat(np.uint64(1) << ((own.view(np.uint64) >> np.uint64(32)) % np.uint64(56) + np.uint64(8)), np.cumsum(size) - size)
    bits |= np.minimum(size, LARGE).astype(np.uint64)
    row, key = keys(own, size, *heavy, t)
    return row, (key ^ (key >> 32)).astype(np.int32), bits.view(np.int64)[row]


def _keyed(sets: DataFrame, heavy: Broadcast, t: Fraction) -> DataFrame:
    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            row, key, bits = _rows(batch.column("toks"), heavy.value, t)
            yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(batch.column("str_id").to_numpy()[row]), pa.array(bits)], names=["key", "id", "bits"])

    return sets.select("str_id", "toks").mapInArrow(over, "key int, id long, bits long")


def _met(keyed: DataFrame, other: DataFrame, t: Fraction) -> DataFrame:
    """Rows of two sides, a and b, that share a key and that their bits and sizes do not rule out."""
    size = lambda x: F.col(f"{x}.bits").bitwiseAND(F.lit(LARGE).cast("long"))
    # inter >= theta * (n + m) / (1 + theta), so a set may lack no more of the other than that leaves.
    share = (t.numerator * (size("a") + size("b"))) / F.lit(t.numerator + t.denominator)
    lacks = lambda x, y: F.bit_count(F.col(f"{x}.bits").bitwiseAND(F.bitwise_not(F.col(f"{y}.bits"))).bitwiseAND(F.lit(~LARGE).cast("long"))) <= size(x) - share + 1e-6
    return keyed.alias("a").join(other.alias("b"), (F.col("a.key") == F.col("b.key")) & ((size("a") == LARGE) | (size("b") == LARGE) | (lacks("a", "b") & lacks("b", "a"))))


def _compared(near: DataFrame, left: DataFrame, right: DataFrame, t: Fraction) -> DataFrame:
    x, y = left.select(F.col("str_id").alias("id1"), F.col("norm").alias("s1")), right.select(F.col("str_id").alias("id2"), F.col("norm").alias("s2"))
    i, u = jaccard_parts(F.split("s1", " "), F.split("s2", " "))
    both = near.join(x, "id1").join(y, "id2").select("id1", "id2", "s1", "s2", i.alias("inter"), u.alias("uni"))
    return both.filter(reaches(F.col("inter"), F.col("uni"), t))


def close(strings: DataFrame, theta: Fraction | str) -> DataFrame:
    """id1 < id2, s1, s2 (their texts), inter, uni of strings with str_id and norm."""
    t = ratio(theta)
    texts = cut(strings.select("str_id", "norm"))
    sets = _sets(texts)
    keyed = _keyed(sets, _frequent(sets), t)
    near = _met(keyed, keyed, t).filter("a.id < b.id").select(F.col("a.id").alias("id1"), F.col("b.id").alias("id2")).distinct()
    return _compared(near, texts, texts, t)


def close_between(left: DataFrame, right: DataFrame, theta: Fraction | str) -> DataFrame:
    """id1 of left, id2 of right, s1, s2, inter, uni of two sets of strings with str_id and norm; both are read several times.

    Where left has few keys they are told to all tasks, and the right strings meet them as they are read: only pairs
    that are left move. Otherwise keys are joined as in close.
    """
    t = ratio(theta)
    own, sets = _sets(left), _sets(right)
    heavy = _frequent(own.unionByName(sets))
    keyed = cut(_keyed(own, heavy, t))
    if keyed.count() > TOLD_KEYS:
        near = _met(keyed, _keyed(sets, heavy, t), t).select(F.col("a.id").alias("id1"), F.col("b.id").alias("id2")).distinct()
        return _compared(near, left, right, t)
    told = keyed.toPandas().sort_values("key", kind="stable")  # bounded by TOLD_KEYS
    few = left.sparkSession.sparkContext.broadcast(tuple(told[c].to_numpy() for c in ("key", "id", "bits")))

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, ids, marks = few.value
        for batch in batches:
            row, key, bits = _rows(batch.column("toks"), heavy.value, t)
            first = np.searchsorted(known, key)
            found = np.searchsorted(known, key, "right") - first
            some = np.flatnonzero(found)
            row, bits, first, found = row[some], bits[some], first[some], found[some]
            # So few of its rows at a time that what they meet stays small.
            ends = np.cumsum(found)
            for lo, hi in _chunks(ends):
                at = _ranges(first[lo:hi], found[lo:hi])
                mine, theirs = np.repeat(bits[lo:hi], found[lo:hi]), marks[at]
                n, m = mine & LARGE, theirs & LARGE
                share = t.numerator * (n + m) / (t.numerator + t.denominator) - 1e-6
                lacks = lambda x, y: np.bitwise_count((x & ~y & ~np.int64(LARGE)).view(np.uint64))
                good = (n == LARGE) | (m == LARGE) | ((lacks(mine, theirs) <= n - share) & (lacks(theirs, mine) <= m - share))
                pairs = np.unique(np.stack([np.repeat(row[lo:hi], found[lo:hi])[good], ids[at[good]]]), axis=1)
                held = pa.array(pairs[0])
                yield pa.RecordBatch.from_arrays([pa.array(pairs[1]), batch.column("str_id").take(held), batch.column("norm").take(held).cast(pa.string())], names=["id1", "id2", "s2"])

    met = sets.mapInArrow(over, "id1 long, id2 long, s2 string").distinct().join(left.select(F.col("str_id").alias("id1"), F.col("norm").alias("s1")), "id1")
    i, u = jaccard_parts(F.split("s1", " "), F.split("s2", " "))
    return met.select("id1", "id2", "s1", "s2", i.alias("inter"), u.alias("uni")).filter(reaches(F.col("inter"), F.col("uni"), t))


def _chunks(ends: np.ndarray) -> Iterator[tuple[int, int]]:
    """Ranges of rows with about MET_AT_ONCE meetings each."""
    lo = 0
    while lo < len(ends):
        hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + MET_AT_ONCE, "right")))
        yield lo, hi
        lo = hi
