"""What the join is compared with: plain Jaccard, and two two-sided measures."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.functions.measures import jaccard_parts, reaches
from abbrjoin.operators import applicable, candidates, close_sets, signatures, verify
from abbrjoin.plans.lineage import cut
from abbrjoin.schemas import ratio


def jaccard_join(strings: DataFrame, theta: Fraction | str) -> DataFrame:
    """id1, id2, inter, uni, sim by prefix filter and array expressions; no Python."""
    prepared = applicable.prepare(strings, None)
    pairs = candidates.prefix(signatures.prefix(prepared, theta))
    a = strings.select(F.col("str_id").alias("id1"), F.col("uniq").alias("a"))
    b = strings.select(F.col("str_id").alias("id2"), F.col("uniq").alias("b"))
    i, u = jaccard_parts(F.col("a"), F.col("b"))
    both = pairs.join(a, "id1").join(b, "id2").select("id1", "id2", i.alias("inter"), u.alias("uni"))
    return both.filter(reaches(F.col("inter"), F.col("uni"), theta)).withColumn("sim", F.round(F.col("inter") / F.col("uni"), 6))


def close_join(strings: DataFrame, theta: Fraction | str) -> DataFrame:
    """s1 < s2, sim: the pairs of jaccard_join as texts, for tables of many strings and many tokens."""
    found = close_sets.close(strings, theta)
    return found.select(F.least("s1", "s2").alias("s1"), F.greatest("s1", "s2").alias("s2"), F.round(F.col("inter") / F.col("uni"), 6).alias("sim"))


def _two_sided(strings: DataFrame, rules: DataFrame, theta: Fraction | str, algo: str, verifier, near=lambda sig, prepared, t: candidates.two_sided(sig)) -> DataFrame:
    t = ratio(theta)
    prepared = cut(applicable.prepare(strings, rules))
    pairs = near(cut(signatures.union_sig(prepared, t, algo)), prepared, t)
    got = verifier(cut(pairs.select(F.col("id1").alias("derive_id"), F.col("id2").alias("plain_id"))), prepared)
    good = got.filter((F.col("status") == "budget") | reaches(F.col("inter"), F.col("uni"), t))
    return good.select(F.col("derive_id").alias("id1"), F.col("plain_id").alias("id2"), "inter", "uni", F.round(F.col("inter") / F.col("uni"), 6).alias("sim"), "status")


def rewrite_both_join(strings: DataFrame, rules: DataFrame, theta: Fraction | str, algo: str = "dp_compressed", budget: int | None = 1_000_000) -> DataFrame:
    """Rows of pairs over the budget have status 'budget'."""
    return _two_sided(strings, rules, theta, algo, lambda p, s: verify.rewrite_both(p, s, budget))


def rewrite_both_by_derivation(strings: DataFrame, rules: DataFrame, theta: Fraction | str, limit: int = 100_000) -> DataFrame:
    """The same pairs as rewrite_both_join by relations: all derived strings, their Jaccard self-join, the best pair of each two strings.

    For dictionaries that derive few strings each; fails beyond limit derived strings of one.
    """
    from abbrjoin.plans.experiments import derived

    own = derived(strings, rules, limit).join(strings.select("norm", "str_id"), "norm")
    sets = cut(own.select("str_id", F.array_sort(F.array_distinct(F.split("derived", " "))).alias("uniq")).distinct())
    texts = sets.select("uniq").distinct().select(F.xxhash64(F.array_join("uniq", " ")).alias("d"), "uniq")
    strings_of = sets.select("str_id", F.xxhash64(F.array_join("uniq", " ")).alias("d"))
    frame = cut(texts.select(F.col("d").alias("str_id"), F.array_join("uniq", " ").alias("norm"), F.col("uniq").alias("toks"), "uniq", F.size("uniq").alias("n_tok"), F.size("uniq").alias("n_uniq")))
    near = cut(close_sets.close(frame, theta)).select(F.col("id1").alias("d1"), F.col("id2").alias("d2"), "inter", "uni")
    same = frame.select(F.col("str_id").alias("d1"), F.col("str_id").alias("d2"), F.col("n_uniq").alias("inter"), F.col("n_uniq").alias("uni"))
    a, b = strings_of.select(F.col("str_id").alias("x"), F.col("d").alias("d1")), strings_of.select(F.col("str_id").alias("y"), F.col("d").alias("d2"))
    met = near.unionByName(same).join(a, "d1").join(b, "d2").filter("x <> y").select(F.least("x", "y").alias("id1"), F.greatest("x", "y").alias("id2"), "inter", "uni")
    best = met.groupBy("id1", "id2").agg(F.max_by(F.struct("inter", "uni"), F.struct(F.col("inter") / F.col("uni"), F.negative("uni"))).alias("b"))
    return best.select("id1", "id2", "b.inter", "b.uni", F.round(F.col("b.inter") / F.col("b.uni"), 6).alias("sim"))


def expand_both_join(strings: DataFrame, rules: DataFrame, theta: Fraction | str, exact: bool = False, algo: str = "expand_dp", budget: int | None = 1_000_000) -> DataFrame:
    return _two_sided(strings, rules, theta, algo, lambda p, s: verify.expand_both(p, s, exact, budget), candidates.two_sided_within_reach)


def exact_join(strings: DataFrame, rules: DataFrame, theta: Fraction | str, f: str = "jaccard", budget: int | None = 1_000_000) -> DataFrame:
    """All pairs, exact similarity: the truth that filters by signatures are held against.

    Under Jaccard pairs whose tokens and rewrites are too far apart for any derived string are told from bits.
    """
    prepared = cut(applicable.prepare(strings, rules))
    if f == "jaccard":
        return verify.folded(verify.exactly(cut(candidates.every_pair_within_reach(prepared, theta)), prepared, budget, f), theta)
    pairs = candidates.every_pair(prepared)
    both = pairs.select(F.col("id1").alias("derive_id"), F.col("id2").alias("plain_id")).unionByName(pairs.select(F.col("id2").alias("derive_id"), F.col("id1").alias("plain_id")))
    return verify.folded(verify.exactly(both, prepared, budget, f), theta)
