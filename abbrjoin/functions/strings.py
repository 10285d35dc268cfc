"""Strings to token sequences and spans, in column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

DELIMITERS = r"[^\p{L}\p{N}]+"


def normalised(text: Column, delimiters: str = DELIMITERS, lower: bool = True) -> Column:
    """Runs of delimiters become one space, ends are trimmed."""
    return F.trim(F.regexp_replace(F.lower(text) if lower else text, delimiters, " "))


def tokenize(df: DataFrame, column: str, delimiters: str = DELIMITERS, lower: bool = True, dedup: bool = True, max_tokens: int | None = None, min_tokens: int = 1, keep: tuple[str, ...] = ()) -> DataFrame:
    """The string set of a column: str_id, norm, toks, uniq, n_tok, n_uniq.

    Strings without tokens, and nulls, are no members. str_id is a 64-bit hash of the normalised string, so equal strings of
    two tables have one id and no global numbering is needed.
    """
    norm = df.select(normalised(F.col(column), delimiters, lower).alias("norm"), *keep).filter(F.col("norm") != "")
    if dedup:
        norm = norm.dropDuplicates(["norm", *keep])
    toks = norm.withColumn("toks", F.split("norm", " ")).withColumn("n_tok", F.size("toks")).filter(F.col("n_tok") >= min_tokens)
    if max_tokens is not None:
        toks = toks.filter(F.col("n_tok") <= max_tokens)
    return toks.select(F.xxhash64("norm").alias("str_id"), "norm", "toks", F.array_distinct("toks").alias("uniq"), "n_tok", F.size(F.array_distinct("toks")).alias("n_uniq"), *keep)


def span_structs(toks: Column, max_len: int) -> Column:
    """All contiguous spans of at most max_len tokens, as structs of start, end (from 1, inclusive) and text."""
    def starting(i: Column) -> Column:
        return F.transform(F.sequence(i, F.least(F.size(toks), i + (max_len - 1))), lambda j: F.struct(i.alias("start"), j.alias("end"), F.array_join(F.slice(toks, i, j - i + 1), " ").alias("span")))

    return F.when(F.size(toks) > 0, F.flatten(F.transform(F.sequence(F.lit(1), F.size(toks)), starting)))


def spans(strings: DataFrame, max_len: int = 1 << 20) -> DataFrame:
    """str_id, start, end, span."""
    return strings.select("str_id", F.explode(span_structs(F.col("toks"), max_len)).alias("s")).select("str_id", "s.start", "s.end", "s.span")
