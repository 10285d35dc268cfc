"""What users do with matches: clusters, deduplication, best matches, explanations, lookups."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from abbrjoin.functions.strings import tokenize
from abbrjoin.kernels import derive, greedy
from abbrjoin.operators import applicable, verify
from abbrjoin.operators import rules as dictionaries
from abbrjoin.plans.lineage import cut
from abbrjoin.schemas import ratio


def cluster(pairs: DataFrame, a: str = "id1", b: str = "id2") -> DataFrame:
    """node, cluster (the least node of its component): labels spread over edges and jump to their label's label until none moves."""
    both = cut(pairs.select(F.col(a).alias("x"), F.col(b).alias("y")).union(pairs.select(F.col(b), F.col(a))).distinct())
    labels = cut(both.groupBy("x").agg(F.min("y").alias("low")).select(F.col("x").alias("node"), F.least("x", "low").alias("cluster")))
    while True:
        near = both.join(labels, both.y == labels.node).groupBy("x").agg(F.min("cluster").alias("low"))
        spread = labels.join(near, labels.node == near.x).select("node", F.least("cluster", "low").alias("cluster"), F.col("cluster").alias("old"))
        jump = labels.select(F.col("node").alias("via"), F.col("cluster").alias("to"))
        moved = cut(spread.join(jump, spread.cluster == jump.via, "left").select("node", F.least("cluster", F.coalesce("to", "cluster")).alias("cluster"), "old"))
        labels = moved.select("node", "cluster")
        if not moved.filter("cluster <> old").limit(1).count():
            return labels


def best_match(matches: DataFrame, k: int = 1) -> DataFrame:
    """The k most similar right strings of each left one (left_id, right_id, sim)."""
    w = Window.partitionBy("left_id").orderBy(F.desc("sim"), "right_id")
    return matches.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def dedup(strings: DataFrame, pairs: DataFrame) -> DataFrame:
    """str_id, norm and the representative of its cluster, the least id."""
    return strings.join(cluster(pairs), strings.str_id == F.col("node"), "left").select("str_id", "norm", F.coalesce("cluster", "str_id").alias("representative"))


def ambiguous(rules: DataFrame, more_than: int = 5) -> DataFrame:
    """abbr, forms of abbreviations with more than some full forms."""
    return rules.groupBy("abbr").agg(F.countDistinct("full").alias("forms")).filter(F.col("forms") > more_than)


def explain_pair(a: str, b: str, rules: list[tuple[str, str]], theta: Fraction | None = None, tie: str = "balanced") -> dict:
    """The similarity of two normalised strings, its direction and the rules applied."""
    best: dict = {}
    for way, x, y in (("first", a.split(), b.split()), ("second", b.split(), a.split())):
        i, u, applied = greedy.greedy(x, derive.occurrences(x, rules), y, tie)
        got = {"direction": way, "inter": i, "uni": u, "applied": [(" ".join(x[s - 1 : e]), " ".join(rw)) for s, e, rw in applied]}
        if not best or i * best["uni"] > best["inter"] * u:
            best = got
    return best | ({"reaches": Fraction(best["inter"], best["uni"]) >= theta} if theta else {})


def match_one(text: str, prepared: DataFrame, sig_pf: DataFrame, sig_u: DataFrame, rules: DataFrame, theta: Fraction | str = "0.7", verifier: str = "greedy_multi") -> DataFrame:
    """str_id, norm, sim of the prepared reference strings that a normalised text matches, itself included.

    Candidates come both ways: by the text's own tokens and those of its rewrites through prefixes (sig_pf), and by its own
    tokens through the signatures of derived strings (sig_u); the filters reach tables bucketed by token.
    """
    t = ratio(theta)
    spark = prepared.sparkSession
    toks = text.split()
    sides = dictionaries.directed(rules).filter(F.col("app").isin([" ".join(toks[i:j]) for i in range(len(toks)) for j in range(i + 1, len(toks) + 1)]))
    reach = sides.select(F.explode("rw").alias("tok")).distinct()
    hits = sig_pf.filter(F.col("tok").isin(toks)).select("str_id").union(sig_pf.join(reach, "tok", "left_semi").select("str_id")).union(sig_u.filter(F.col("tok").isin(toks)).select("str_id")).distinct()
    found = cut(prepared.join(hits, "str_id", "left_semi"))
    own = applicable.with_occurrences(tokenize(spark.createDataFrame([(text,)], "s string"), "s"), rules)
    columns = ("str_id", "norm", "toks", "uniq", "n_tok", "n_uniq", "occ")
    both = cut(found.select(*columns).unionByName(own.select(*columns)).dropDuplicates(["str_id"]))
    one, rest = own.select(F.col("str_id").alias("one")), found.select(F.col("str_id").alias("other"))
    met = rest.crossJoin(F.broadcast(one)).filter("one <> other")  # one row beside the text's candidates
    ways = met.select(F.col("one").alias("derive_id"), F.col("other").alias("plain_id")).union(met.select(F.col("other"), F.col("one")))
    pairs = verify.folded(verify.VERIFIERS[verifier](ways, both), t)
    better = pairs.select(F.explode(F.array("id1", "id2")).alias("str_id"), "sim").join(found.select("str_id", "norm"), "str_id").filter(F.col("norm") != " ".join(toks)).select("str_id", "norm", "sim")
    same = prepared.filter(F.col("norm") == " ".join(toks)).select("str_id", "norm", F.lit(1.0).alias("sim"))
    return better.unionByName(same)
