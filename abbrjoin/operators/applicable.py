"""Strings with their applicable rules and their tokens in the global order: what signatures and verification read."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.functions.strings import spans
from abbrjoin.operators.rules import directed
from abbrjoin.schemas import OCCURRENCES


#: Sides of rules that are told to all tasks at most.
TOLD_SIDES = 10_000


def find(strings: DataFrame, rules: DataFrame) -> DataFrame:
    """str_id, start, end, rule_id, rw: every place where a side of a rule stands. An equi-join of spans and sides."""
    sides = directed(rules)
    longest, n = sides.agg(F.max("aside"), F.count("*")).first()  # two numbers
    if not longest:
        return strings.sparkSession.createDataFrame([], "str_id long, start int, end int, rule_id long, rw array<string>")
    # Few sides meet the spans as they are made; else both are shuffled.
    return spans(strings, longest).join(F.broadcast(sides) if n <= TOLD_SIDES else sides, F.col("span") == F.col("app")).select("str_id", "start", "end", "rule_id", "rw")


def with_occurrences(strings: DataFrame, rules: DataFrame) -> DataFrame:
    """strings and occ, the array of its distinct occurrences in order."""
    own = find(strings, rules).groupBy("str_id").agg(F.array_sort(F.collect_set(F.struct("start", "end", "rule_id", "rw"))).alias("occ"))
    return strings.join(own, "str_id", "left").withColumn("occ", F.coalesce("occ", F.array().cast(OCCURRENCES)))


def token_order(strings: DataFrame, by: str = "df") -> DataFrame:
    """tok, df, place: place is what tokens are compared by, then the token. Any order is right; rare first is fast."""
    count = strings.select(F.explode("uniq").alias("tok")).groupBy("tok").agg(F.count("*").alias("df"))
    place = {"df": F.col("df"), "lexical": F.lit(0).cast("long"), "random": F.xxhash64("tok")}[by]
    return count.select("tok", "df", place.alias("place"))


def dense_rank(order: DataFrame) -> DataFrame:
    """tok, df, rank from 1, for small vocabularies: a global sort."""
    from pyspark.sql.window import Window

    return order.select("tok", "df", F.row_number().over(Window.orderBy("place", "tok")).alias("rank"))


def prepare(strings: DataFrame, rules: DataFrame | None, order: DataFrame | None = None, by: str = "df") -> DataFrame:
    """strings, occ, and ordered: all tokens of the string and of its rewrites in the global order. Tokens of rules only come first."""
    order = order if order is not None else token_order(strings, by)
    own = with_occurrences(strings, rules) if rules is not None else strings.withColumn("occ", F.array().cast(OCCURRENCES))
    every = own.select("str_id", F.explode(F.array_distinct(F.concat("uniq", F.flatten("occ.rw")))).alias("tok"))
    placed = every.join(order.select("tok", "place"), "tok", "left").groupBy("str_id").agg(F.array_sort(F.collect_list(F.struct(F.coalesce("place", F.lit(0).cast("long")).alias("place"), "tok"))).alias("o"))
    return own.join(placed.select("str_id", F.col("o.tok").alias("ordered")), "str_id")
