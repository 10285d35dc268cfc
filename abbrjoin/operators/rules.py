"""Rule dictionaries: a rule says that an abbreviation and a full form stand for each other."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from abbrjoin.functions.strings import normalised
from abbrjoin.schemas import RULES, require

#: Everyday abbreviations of our own, the stand-in for a general-purpose dictionary.
GENERAL = [("st", "street"), ("ave", "avenue"), ("rd", "road"), ("blvd", "boulevard"), ("dept", "department"), ("intl", "international"), ("univ", "university"), ("dr", "doctor"), ("mgmt", "management"), ("govt", "government"), ("assn", "association"), ("mfg", "manufacturing"), ("svc", "service"), ("tech", "technology"), ("bldg", "building"), ("ctr", "center"), ("natl", "national"), ("corp", "corporation"), ("med", "medium"), ("lg", "large"), ("sm", "small"), ("econ", "economy"), ("std", "standard"), ("promo", "promotion")]


def from_columns(df: DataFrame, source: str, support: str | None = None) -> DataFrame:
    """Rules from columns abbr and full: normalised, distinct, without identities."""
    own = df.select(normalised(F.col("abbr")).alias("abbr"), normalised(F.col("full")).alias("full"), (F.col(support) if support else F.lit(1)).cast("long").alias("support"))
    own = own.filter("abbr <> '' and full <> '' and abbr <> full").groupBy("abbr", "full").agg(F.sum("support").alias("support"))
    return require(own.select(F.xxhash64("abbr", "full").alias("rule_id"), "abbr", "full", F.size(F.split("abbr", " ")).alias("abbr_len"), F.size(F.split("full", " ")).alias("full_len"), F.lit(source).alias("source"), "support"), RULES, "rules")


def from_pairs(spark: SparkSession, pairs: Iterable[tuple[str, str]], source: str = "inline") -> DataFrame:
    return from_columns(spark.createDataFrame(list(pairs), "abbr string, full string"), source)


def general(spark: SparkSession) -> DataFrame:
    return from_pairs(spark, GENERAL, "general")


FILE_SCHEMA = "rule_id long, abbr string, full string, abbr_len int, full_len int, source string, support long"


def load(source: DataFrame | list | str, spark: SparkSession | None = None, fmt: str = "parquet") -> DataFrame:
    """Rules from a frame with abbr and full, a list of pairs, or a path."""
    if isinstance(source, DataFrame):
        return source if set(RULES) <= set(source.columns) else from_columns(source, "user")
    if spark is None:
        raise ValueError("a path or a list needs the session")
    if isinstance(source, str):
        reader = spark.read.schema(FILE_SCHEMA).format(fmt)
        return (reader.option("header", True) if fmt == "csv" else reader).load(source)
    return from_pairs(spark, source)


def save(rules: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite") -> None:
    writer = rules.select(*RULES).write.mode(mode).format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(path)


def union(*dictionaries: DataFrame) -> DataFrame:
    """All rules once; the source is the least name, supports add up."""
    every = dictionaries[0].select(*RULES)
    for d in dictionaries[1:]:
        every = every.unionByName(d.select(*RULES))
    return every.groupBy("rule_id", "abbr", "full", "abbr_len", "full_len").agg(F.min("source").alias("source"), F.sum("support").alias("support")).select(*RULES)


def directed(rules: DataFrame) -> DataFrame:
    """Two rows a rule: the side that applies as text, the rewrite as tokens."""
    both = rules.select("rule_id", F.explode(F.array(F.struct(F.col("abbr").alias("app"), F.col("full").alias("to")), F.struct(F.col("full").alias("app"), F.col("abbr").alias("to")))).alias("d"))
    return both.select("d.app", F.split("d.to", " ").alias("rw"), F.size(F.split("d.app", " ")).alias("aside"), F.size(F.split("d.to", " ")).alias("rside"), "rule_id")
