"""Candidate pairs: equi-joins of signatures on tokens, ids only."""

from __future__ import annotations

from fractions import Fraction
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from abbrjoin.schemas import ratio

#: Signature rows of one token on either side that meet in one group; longer lists are dealt into parts of about as many.
PART = 8_192


def _met(a: DataFrame, a_id: str, b: DataFrame, b_id: str, part: int = PART) -> DataFrame:
    """a and b joined on tok. The lists of a frequent token are dealt by id, and every part of one meets every part of the other.

    Counts are aggregated before they are shuffled; there are no more frequent tokens than rows / part.
    """
    sides = a.select("tok", F.lit(1).alias("x"), F.lit(0).alias("y")).unionByName(b.select("tok", F.lit(0).alias("x"), F.lit(1).alias("y")))
    parts = lambda c: F.ceil(F.sum(c) / part).cast("long")
    hot = sides.groupBy("tok").agg(F.greatest(parts("x"), F.lit(1)).alias("x"), F.greatest(parts("y"), F.lit(1)).alias("y")).filter("x > 1 or y > 1")
    own = lambda i, n: F.coalesce(F.pmod(F.xxhash64(i), F.col(n)), F.lit(0))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce(F.col(n), F.lit(1)) - 1))
    left = a.join(hot, "tok", "left").select(*a.columns, own(a_id, "x").alias("i"), every("y").alias("j"))
    right = b.join(hot, "tok", "left").select(*b.columns, own(b_id, "y").alias("j"), every("x").alias("i"))
    return left.join(right, ["tok", "i", "j"]).drop("i", "j")


def one_sided(sig_u: DataFrame, sig_pf: DataFrame, theta: Fraction | str | None = None, length_filter: bool = False) -> DataFrame:
    """derive_id, plain_id: a token of the first's derived strings' signatures is in the second's prefix.

    length_filter: the derived lengths that the token qualifies for must fit the plain length, theta * l <= n <= l / theta.
    In repeat-safe signatures l can exceed the distinct length, so only n <= l / theta is used.
    """
    a, b = sig_u.select(F.col("str_id").alias("derive_id"), "tok", "lmax"), sig_pf.select(F.col("str_id").alias("plain_id"), "tok", F.col("tmax_den").alias("n"))
    both = _met(a, "derive_id", b, "plain_id").filter("derive_id <> plain_id")
    if length_filter and theta is not None:
        t = ratio(theta)
        both = both.filter(F.col("n").cast("long") * t.numerator <= F.col("lmax").cast("long") * t.denominator)
    return both.select("derive_id", "plain_id").distinct()


def two_sided(sig_u: DataFrame) -> DataFrame:
    """id1 < id2 that share a token of their unions of signatures."""
    a, b = sig_u.select(F.col("str_id").alias("id1"), "tok"), sig_u.select(F.col("str_id").alias("id2"), "tok")
    return _met(a, "id1", b, "id2").filter("id1 < id2").select("id1", "id2").distinct()


def prefix(sig_pf: DataFrame) -> DataFrame:
    """id1 < id2 that share a prefix token."""
    return two_sided(sig_pf)


def salted(sig_a: DataFrame, sig_b: DataFrame, salts: int = 16) -> DataFrame:
    """derive_id, plain_id by a salted join: a hot token's list is dealt into parts, the shorter side is copied to each."""
    a = sig_a.select(F.col("str_id").alias("derive_id"), "tok", F.pmod(F.xxhash64("str_id"), F.lit(salts)).alias("salt"))
    b = sig_b.select(F.col("str_id").alias("plain_id"), "tok", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))).alias("salt"))
    return a.join(b, ["tok", "salt"]).filter("derive_id <> plain_id").select("derive_id", "plain_id").distinct()


#: Longs of 64 bits that stand for a token set in bounds on pairs.
MASKS = 4


def _masks(tokens: Column, name: str) -> list[Column]:
    """A token set as bits, one a token by its hash. A bit that another set lacks is at least one token that it lacks."""
    place = F.transform(tokens, lambda t: F.pmod(F.xxhash64(t), F.lit(64 * MASKS)).cast("int"))
    word = lambda w: F.aggregate(place, F.lit(0).cast("long"), lambda m, p: F.when(F.floor(p / 64) == w, m.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(p, F.lit(64))))).otherwise(m))
    return [word(w).alias(f"{name}{w}") for w in range(MASKS)]


def _lacking(has: str, lacks: str) -> Column:
    """At least so many tokens of the one set are not in the other."""
    return reduce(lambda x, y: x + y, (F.bit_count(F.col(f"{has}{w}").bitwiseAND(F.bitwise_not(F.col(f"{lacks}{w}")))) for w in range(MASKS))).cast("long")


def one_sided_within_reach(sig_u: DataFrame, sig_pf: DataFrame, left: DataFrame, right: DataFrame, theta: Fraction | str, length_filter: bool = False) -> DataFrame:
    """within_reach(one_sided(...)): the same pairs, but those that bits rule out are dropped as their tokens meet, before pairs are made distinct.

    Where tokens are few and frequent nearly all pairs meet, so what is shuffled follows from what may match, not from that.
    """
    t = ratio(theta)
    a = sig_u.select(F.col("str_id").alias("derive_id"), "tok", "lmax").join(left.select(F.col("str_id").alias("derive_id"), *_masks(F.col("ordered"), "r")), "derive_id")
    b = sig_pf.select(F.col("str_id").alias("plain_id"), "tok", F.col("tmax_den").alias("n")).join(right.select(F.col("str_id").alias("plain_id"), *_masks(F.col("uniq"), "p")), "plain_id")
    both = _met(a, "derive_id", b, "plain_id").filter("derive_id <> plain_id")
    if length_filter:
        both = both.filter(F.col("n").cast("long") * t.numerator <= F.col("lmax").cast("long") * t.denominator)
    near = both.filter(_lacking("p", "r") * t.denominator <= F.col("n").cast("long") * (t.denominator - t.numerator)).select("derive_id", "plain_id").distinct()
    return within_reach(near, left, theta, right)


def two_sided_within_reach(sig_u: DataFrame, prepared: DataFrame, theta: Fraction | str) -> DataFrame:
    """two_sided(...) for expanded strings, but pairs that bits rule out are dropped as their tokens meet, before pairs are made distinct.

    Of the tokens that either string can have only common ones can be shared, and own tokens that the other never has stay
    in the union.
    """
    t = ratio(theta)
    sides = [sig_u.select(F.col("str_id").alias(i), "tok").join(prepared.select(F.col("str_id").alias(i), F.size("ordered").alias(f"{x}n"), *_masks(F.col("uniq"), f"{x}p"), *_masks(F.col("ordered"), f"{x}r")), i) for i, x in (("id1", "a"), ("id2", "b"))]
    common = F.least(F.col("an") - _lacking("ar", "br"), F.col("bn") - _lacking("br", "ar"))
    own = _lacking("ap", "br") + _lacking("bp", "ar")
    met = _met(sides[0], "id1", sides[1], "id2").filter("id1 < id2")
    return met.filter(common * (t.denominator - t.numerator) >= own * t.numerator).select("id1", "id2").distinct()


def every_pair(strings: DataFrame) -> DataFrame:
    """All pairs id1 < id2: quadratic, the truth that filters are held against on small sets."""
    a, b = strings.select(F.col("str_id").alias("id1")), strings.select(F.col("str_id").alias("id2"))
    return a.crossJoin(b).filter("id1 < id2")


def every_pair_within_reach(prepared: DataFrame, theta: Fraction | str) -> DataFrame:
    """derive_id, plain_id: of all ordered pairs those that can reach the threshold. Every pair is met, as bits, and kept only in need."""
    t = ratio(theta)
    a, b = prepared.select(F.col("str_id").alias("derive_id"), *_masks(F.col("ordered"), "r")), prepared.select(F.col("str_id").alias("plain_id"), F.col("n_uniq").alias("n"), *_masks(F.col("uniq"), "p"))
    dealt = a.repartition(int(prepared.sparkSession.conf.get("spark.sql.shuffle.partitions")), "derive_id")
    near = dealt.crossJoin(b).filter(F.col("derive_id") != F.col("plain_id")).filter(_lacking("p", "r") * t.denominator <= F.col("n").cast("long") * (t.denominator - t.numerator))
    return within_reach(near.select("derive_id", "plain_id"), prepared, t)


def within_reach(directed: DataFrame, prepared: DataFrame, theta: Fraction | str, right: DataFrame | None = None) -> DataFrame:
    """The pairs whose first string can reach the threshold at all: of the second's tokens, theta must be its own or those of its rewrites.

    What a derived string shares with the other is among these, and their union is no smaller than the other string.
    right: what the second strings are from, if not from prepared. Computed from arrays in the JVM, before texts and occurrences travel to a verifier.
    """
    t = ratio(theta)
    short = lambda c: F.transform(c, lambda x: F.hash(x))  # noqa: E731  tokens as 32 bits: two that agree only loosen the bound
    a = prepared.select(F.col("str_id").alias("derive_id"), short("ordered").alias("reach"))
    b = (prepared if right is None else right).select(F.col("str_id").alias("plain_id"), short("uniq").alias("plain"))
    both = directed.select("derive_id", "plain_id").join(a, "derive_id").join(b, "plain_id")
    common = F.size(F.filter("plain", lambda x: F.array_contains(F.col("reach"), x))).cast("long")
    return both.filter(common * t.denominator >= F.size("plain").cast("long") * t.numerator).select("derive_id", "plain_id")


def unordered(directed: DataFrame) -> DataFrame:
    return directed.select(F.least("derive_id", "plain_id").alias("id1"), F.greatest("derive_id", "plain_id").alias("id2")).distinct()
