"""The abbreviation join: filter by signatures, verify what is left.

A measure is three plugs: the signature of either side, and the verifier. One lazily built plan, but for two cuts: prepared
strings and signatures are read several times.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator
from fractions import Fraction

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.functions.strings import tokenize
from abbrjoin.kernels import derive
from abbrjoin.operators import applicable, candidates, close_sets, learn, refine, shared_rules, signatures, verify
from abbrjoin.operators import rules as dictionaries
from abbrjoin.plans.lineage import cut
from abbrjoin.schemas import OCCURRENCES, STRINGS, ratio, require


def dictionary(strings: DataFrame, rules: DataFrame | str | None, delta: int = 0, refined: bool = True, patterns: tuple[str, ...] = refine.DEFAULT, **bounds) -> DataFrame | None:
    """The rules of a join: a given dictionary, or 'lcs' for one learned from the strings."""
    if rules is None:
        return None
    if isinstance(rules, str):
        if rules != "lcs":
            raise ValueError("rules: a frame, None, or 'lcs'")
        found = learn.trie(strings, delta, **bounds)
        return refine.apply(found, patterns) if refined else found
    return dictionaries.load(rules)


def self_join(strings: DataFrame, theta: Fraction | str = "0.7", rules: DataFrame | str | None = "lcs", verifier: str = "greedy_multi", algo: str = "dp_compressed", mode: str = "repeat_safe", length_filter: bool = True, by: str = "df", **learning) -> DataFrame:
    """id1, id2, inter, uni, sim, direction of all pairs of the set that reach the threshold."""
    require(strings, STRINGS, "strings")
    t = ratio(theta)
    # Such rules are so many that strings hold far more occurrences than can be listed.
    if isinstance(rules, str) and rules == "lcs" and verifier == "greedy" and learning.get("max_full_tokens") == 2 and set(learning) <= {"max_full_tokens", "min_abbr_chars", "refined"} and shared_rules.fits(strings):
        return verify.folded(shared_rules.greedy_pairs(strings, t, learning.get("refined", True), learning.get("min_abbr_chars", 1)), t)
    prepared = cut(applicable.prepare(strings, dictionary(strings, rules, **learning), by=by))
    near = cut(directed_candidates(prepared, prepared, t, algo, mode, length_filter, reach=True))
    return verify.folded(verify.VERIFIERS[verifier](near, prepared), t)


def directed_candidates(left: DataFrame, right: DataFrame, theta: Fraction, algo: str = "dp_compressed", mode: str = "repeat_safe", length_filter: bool = True, reach: bool = False) -> DataFrame:
    """Pairs (derive_id of left, plain_id of right) that the filter leaves; enumerated signatures have no lengths to filter by. reach: only those whose first string can reach the threshold."""
    sig_u, sig_pf = cut(signatures.union_sig(left, theta, algo, mode)), signatures.prefix(right, theta)
    length_filter = length_filter and algo.startswith("dp")
    if reach:
        return candidates.one_sided_within_reach(sig_u, sig_pf, left, right, theta, length_filter)
    return candidates.one_sided(sig_u, sig_pf, theta, length_filter)


def slim(strings: DataFrame) -> DataFrame:
    """A set of strings cut as texts alone; their tokens are split again where they are read."""
    toks = F.split("norm", " ")
    return cut(strings.select("str_id", "norm")).select("str_id", "norm", toks.alias("toks"), F.array_distinct(toks).alias("uniq"), F.size(toks).alias("n_tok"), F.size(F.array_distinct(toks)).alias("n_uniq"))


def two_set_join(left: DataFrame, right: DataFrame, theta: Fraction | str = "0.7", rules: DataFrame | str | None = "lcs", verifier: str = "greedy_multi", **learning) -> DataFrame:
    """left_id, right_id, inter, uni, sim of all pairs across two sets; rules are learned from both. A string in both sets matches itself.

    Where no rule applies to a string it is the only one that it derives, so its pairs are those of plain Jaccard, and only
    strings with occurrences need a verifier: those that derive few strings find their candidates by these, others by signatures. Both sets are read several times. The smaller one is best given as left.
    """
    t = ratio(theta)
    both = left.select(*STRINGS).unionByName(right.select(*STRINGS))
    found = dictionary(both.dropDuplicates(["str_id"]), rules, **learning)
    sided = touched = own = None
    if found is not None:
        sided = cut(functools.reduce(DataFrame.unionByName, (applicable.find(x, found).select("str_id", F.lit(k).alias("side")).distinct() for k, x in enumerate((left, right)))))
        touched = sided.select("str_id").distinct()
        # Few ids are told to all tasks, so that the sets themselves are not shuffled.
        own = cut(applicable.with_occurrences(both.join(F.broadcast(touched) if sided.count() <= TOLD_IDS else touched, "str_id", "left_semi").dropDuplicates(["str_id"]), found))
    few = own is not None and _derives_few(own)
    made = cut(_derived(own)) if few else None
    # Derived strings of left are joined along with left itself, so that right is read once for both.
    mine, theirs = (made.join(sided.filter(F.col("side") == k), "str_id", "left_semi") if few else None for k in (0, 1))
    asked = left.select("str_id", "norm")
    if few:
        asked = asked.unionByName(mine.select(F.col("made_id").alias("str_id"), F.col("made").alias("norm"))).dropDuplicates(["str_id"])
    met = cut(close_sets.close_between(asked, right, t))
    pairs = met.join(left.select(F.col("str_id").alias("id1")), "id1", "left_semi").select(F.col("id1").alias("left_id"), F.col("id2").alias("right_id"), "inter", "uni")
    ways = [pairs]
    if own is not None and not own.isEmpty():
        # The same string in both sets matches itself whatever the verifier finds.
        x, y = (touched.select(F.col("str_id").alias(c)).withColumn(c[0], F.lit(1)) for c in ("left_id", "right_id"))
        ways = [pairs.join(x, "left_id", "left").join(y, "right_id", "left").filter("l is null or r is null or left_id = right_id").select(pairs.columns)]
        if few:
            back = cut(close_sets.close_between(theirs.select(F.col("made_id").alias("str_id"), F.col("made").alias("norm")).distinct(), left, t))
            texts = met.select(F.col("id2").alias("str_id"), F.col("s2").alias("norm")).unionByName(back.select(F.col("id2").alias("str_id"), F.col("s2").alias("norm"))).distinct()
            prepared = cut(own.select("str_id", "norm", "occ").unionByName(texts.join(touched, "str_id", "left_anti").withColumn("occ", F.array().cast(OCCURRENCES))))
            near = [of.select(F.col("str_id").alias("derive_id"), F.col("made_id").alias("id1")).join(m, "id1").filter("derive_id <> id2").select("derive_id", F.col("id2").alias("plain_id")).distinct() for of, m in ((mine, met), (theirs, back))]
        else:
            prepared = cut(applicable.prepare(both.dropDuplicates(["str_id"]), found))
            sides = [prepared.join(s.select("str_id"), "str_id", "left_semi") for s in (left, right)]
            near = [directed_candidates(a.join(touched, "str_id", "left_semi"), b, t, reach=True) for a, b in (sides, sides[::-1])]
        for pairs, names in zip(near, (("derive_id", "plain_id"), ("plain_id", "derive_id")), strict=True):
            got = verify.VERIFIERS[verifier](pairs, prepared).filter(F.col("status") == "ok")
            ways.append(got.select(F.col(names[0]).alias("left_id"), F.col(names[1]).alias("right_id"), "inter", "uni"))
    every = functools.reduce(DataFrame.unionByName, ways).filter(F.col("inter").cast("long") * t.denominator >= F.col("uni").cast("long") * t.numerator)
    best = every.groupBy("left_id", "right_id").agg(F.max_by(F.struct("inter", "uni"), F.struct(F.col("inter") / F.col("uni"), F.negative("uni"))).alias("b"))
    return best.select("left_id", "right_id", "b.inter", "b.uni", F.round(F.col("b.inter") / F.col("b.uni"), 6).alias("sim"))


#: Ids of strings with occurrences that are told to all tasks at most.
TOLD_IDS = 100_000
#: Strings that one string, and all of them together, derive at most for candidates to be found by derived strings; else signatures find them.
DERIVED_OF_ONE, DERIVED_OF_ALL = 256, 1_000_000


def _derives_few(own: DataFrame) -> bool:
    """Whether the strings with occurrences derive few enough strings, by the product over places of the choices there."""
    places = own.select("str_id", F.explode("occ.start").alias("start")).groupBy("str_id", "start").agg((F.count("*") + 1).alias("n"))
    most, every = places.groupBy("str_id").agg(F.exp(F.sum(F.log("n"))).alias("n")).agg(F.max("n"), F.sum("n")).first()
    return (most or 0) <= DERIVED_OF_ONE + 0.5 and (every or 0) <= DERIVED_OF_ALL


def _derived(own: DataFrame) -> DataFrame:
    """str_id, made (a derived string), made_id: its hash."""
    def over(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            rows = [(i, " ".join(d)) for i, toks, occ in zip(part["str_id"], part["toks"], part["occ"], strict=True) for d in derive.derive(list(toks), signatures.occurrences_of(occ))]
            yield pd.DataFrame(rows, columns=["str_id", "made"])

    return own.select("str_id", "toks", "occ").mapInPandas(over, "str_id long, made string").withColumn("made_id", F.xxhash64("made"))


def told(df: DataFrame) -> DataFrame:
    """df cut, and told to all tasks if it has few rows, so that what it is joined with is not shuffled."""
    df = cut(df)
    return F.broadcast(df) if df.count() <= TOLD_IDS else df


def named(pairs: DataFrame, strings: DataFrame) -> DataFrame:
    """s1 < s2 (the strings) in place of the ids."""
    a = strings.select(F.col("str_id").alias("id1"), F.col("norm").alias("x"))
    b = strings.select(F.col("str_id").alias("id2"), F.col("norm").alias("y"))
    both = pairs.join(a, "id1").join(b, "id2")
    return both.select(F.least("x", "y").alias("s1"), F.greatest("x", "y").alias("s2"), *[c for c in pairs.columns if c not in ("id1", "id2", "direction")])


def abbr_join(df: DataFrame, column: str, theta: Fraction | str = "0.7", rules: DataFrame | str | None = "lcs", **options) -> DataFrame:
    """Tokenise a column, learn, refine, join: s1, s2, inter, uni, sim."""
    strings = cut(tokenize(df, column))
    return named(self_join(strings, theta, rules, **options), strings)
