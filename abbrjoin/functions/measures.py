"""Token-set measures and exact prefix lengths as column expressions."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column
from pyspark.sql import functions as F

from abbrjoin.schemas import ratio


def prefix_len(n: Column, theta: Fraction | str) -> Column:
    """floor((1 - theta) * n) + 1 in integers."""
    t = ratio(theta)
    return (F.call_function("div", n.cast("long") * (t.denominator - t.numerator), F.lit(t.denominator).cast("long")) + 1).cast("int")


def inter(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(a, b))


def jaccard_parts(a: Column, b: Column) -> tuple[Column, Column]:
    """(intersection, union) of two arrays as sets."""
    return inter(a, b), F.size(F.array_union(a, b))


def jaccard(a: Column, b: Column) -> Column:
    i, u = jaccard_parts(a, b)
    return F.when(u == 0, F.lit(1.0)).otherwise(i / u)


def dice(a: Column, b: Column) -> Column:
    return 2 * inter(a, b) / (F.size(F.array_distinct(a)) + F.size(F.array_distinct(b)))


def cosine(a: Column, b: Column) -> Column:
    return inter(a, b) / F.sqrt((F.size(F.array_distinct(a)) * F.size(F.array_distinct(b))).cast("double"))


def overlap(a: Column, b: Column) -> Column:
    return inter(a, b) / F.least(F.size(F.array_distinct(a)), F.size(F.array_distinct(b)))


def edit_similarity(a: Column, b: Column) -> Column:
    return 1 - F.levenshtein(a, b) / F.greatest(F.length(a), F.length(b), F.lit(1))


def reaches(i: Column, u: Column, theta: Fraction | str) -> Column:
    """i / u >= theta in integers."""
    t = ratio(theta)
    return i.cast("long") * t.denominator >= u.cast("long") * t.numerator


def lcs_length(a: Column, b: Column) -> Column:
    """Length of the longest common subsequence of two strings, by a row of the usual table folded over the first's characters."""
    left = F.filter(F.split(a, ""), lambda c: c != "")
    right = F.filter(F.split(b, ""), lambda c: c != "")
    start = F.transform(F.concat(F.array(F.lit("")), right), lambda c: F.lit(0))

    def row(above: Column, c: Column) -> Column:
        # One new value for each character of the second string, carried along with the row built so far.
        return F.aggregate(F.sequence(F.lit(1), F.size(right)), F.array(F.lit(0)), lambda built, j: F.concat(built, F.array(F.when(F.get(right, j - 1) == c, F.get(above, j - 1) + 1).otherwise(F.greatest(F.get(above, j), F.get(built, j - 1))))))

    full = F.aggregate(left, start, row)
    return F.when((F.length(a) == 0) | (F.length(b) == 0), F.lit(0)).otherwise(F.get(full, F.size(full) - 1))
