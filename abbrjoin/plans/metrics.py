"""Accuracy and cost measures."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from abbrjoin.functions.strings import spans
from abbrjoin.operators.applicable import find


def prf(pairs: DataFrame, truth: DataFrame, keys: tuple[str, str] = ("id1", "id2")) -> DataFrame:
    """n_out, n_truth, n_hit, p, r, f: unordered pairs without self-pairs; a share of nothing is 0."""
    a, b = keys
    ordered = [df.select(F.least(a, b).alias(a), F.greatest(a, b).alias(b)).filter(F.col(a) != F.col(b)).distinct() for df in (pairs, truth)]
    marked = ordered[0].withColumn("o", F.lit(1)).join(ordered[1].withColumn("t", F.lit(1)), [a, b], "full")
    n = marked.agg(F.count("o").alias("n_out"), F.count("t").alias("n_truth"), F.count_if(F.col("o").isNotNull() & F.col("t").isNotNull()).alias("n_hit"))
    share = lambda x, y: F.when(y == 0, F.lit(0.0)).otherwise(x / y)
    n = n.withColumn("p", share(F.col("n_hit"), F.col("n_out"))).withColumn("r", share(F.col("n_hit"), F.col("n_truth")))
    return n.select("n_out", "n_truth", "n_hit", F.round("p", 6).alias("p"), F.round("r", 6).alias("r"), F.round(share(2 * F.col("p") * F.col("r"), F.col("p") + F.col("r")), 6).alias("f"))


def in_sample(id_column: str, percent: int) -> Column:
    """Whether a key is in the sample: by its hash, so the same on every run."""
    return F.pmod(F.xxhash64(id_column), F.lit(100)) < percent


def sampled(pairs: DataFrame, percent: int = 5) -> DataFrame:
    """Pairs with both ends in the sample of strings."""
    return pairs.filter(in_sample("id1", percent) & in_sample("id2", percent))


def profile(strings: DataFrame) -> DataFrame:
    """n_strings, avg_tokens, max_tokens."""
    return strings.agg(F.count("*").alias("n_strings"), F.round(F.avg("n_tok"), 6).alias("avg_tokens"), F.max("n_tok").alias("max_tokens"))


def dictionary_stats(strings: DataFrame, rules: DataFrame, forms: int = 5) -> DataFrame:
    """max_n, avg_n of applicable rules by string, f_share of token occurrences that are abbreviations of more than some full forms."""
    per = find(strings, rules).groupBy("str_id").agg(F.countDistinct("rule_id").alias("n"))
    n = strings.select("str_id").join(per, "str_id", "left").agg(F.coalesce(F.max("n"), F.lit(0)).alias("max_n"), F.round(F.avg(F.coalesce("n", F.lit(0))), 6).alias("avg_n"))
    often = rules.groupBy("abbr").agg(F.countDistinct("full").alias("forms")).filter(F.col("forms") > forms)
    tokens = strings.select(F.explode("toks").alias("abbr")).join(often, "abbr", "left")
    return n.crossJoin(tokens.agg(F.round(F.coalesce(F.count("forms") / F.count("*"), F.lit(0.0)), 6).alias("f_share")))


def search_space(strings: DataFrame, max_full_tokens: int | None = None) -> DataFrame:
    """Token occurrences times span occurrences."""
    tokens = strings.agg(F.coalesce(F.sum("n_tok"), F.lit(0)).alias("tokens"))
    every = spans(strings, max_full_tokens or 1 << 20).agg(F.count("*").alias("spans"))
    return tokens.crossJoin(every).select((F.col("tokens") * F.col("spans")).alias("search_space"))


def timed(df: DataFrame) -> float:
    """Seconds to compute every row, kept nowhere."""
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


def part(df: DataFrame, id_column: str, percent: int) -> DataFrame:
    """A fixed share of the rows by their key, for scaling runs."""
    return df.filter(in_sample(id_column, percent))
