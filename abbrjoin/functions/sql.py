"""The SQL surface: functions that the optimizer inlines, vectorised functions, and table functions."""



import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from abbrjoin.kernels import derive, greedy
from abbrjoin.kernels.trie import lcs

INLINED = (
    "create or replace temporary function prefix_len(l int, num int, den int) returns int return cast(((den - num) * l) div den + 1 as int)",
    "create or replace temporary function jaccard_tokens(a array<string>, b array<string>) returns double return case when size(array_union(a, b)) = 0 then 1.0 else size(array_intersect(a, b)) / size(array_union(a, b)) end",
    "create or replace temporary function abbr_keep(abbr string, full string) returns boolean return full rlike concat('^', regexp_replace(regexp_replace(abbr, '([^aeiou])', '.*$1'), '([aeiou])', '(?:|.*[^b-df-hj-np-tv-z])$1'))",
)


@F.pandas_udf(T.IntegerType())
def lcs_len(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([None if x is None or y is None else lcs(x, y) for x, y in zip(a, b, strict=True)], dtype="Int32")


@F.pandas_udf(T.DoubleType())
def osd_text(a: pd.Series, b: pd.Series, rules: pd.Series) -> pd.Series:
    """Greedy similarity of two normalised strings; rules: arrays of 'abbr=full'."""
    out = []
    for x, y, r in zip(a, b, rules, strict=True):
        pairs = [tuple(p.split("=", 1)) for p in r]
        s, t = x.split(), y.split()
        best = 0.0
        for one, other in ((s, t), (t, s)):
            i, u = greedy.verify(one, derive.occurrences(one, pairs), other, tuple(greedy.TIES), floor=True)
            best = max(best, i / u if u else 0.0)
        out.append(best)
    return pd.Series(out)


@F.udtf(returnType=T.StructType().add("start", T.IntegerType()).add("end", T.IntegerType()).add("span", T.StringType()))
class TokenSpans:
    """All spans of at most max_len tokens."""

    def eval(self, toks: list, max_len: int):
        for i in range(len(toks)):
            for j in range(i + 1, min(len(toks), i + max_len) + 1):
                yield i + 1, j, " ".join(toks[i:j])


@F.udtf(returnType=T.StructType().add("derived", T.StringType()))
class Derived:
    """All strings that rules 'abbr=full' derive; fails beyond the limit."""

    def eval(self, toks: list, rules: list, limit: int):
        pairs = [tuple(p.split("=", 1)) for p in rules]
        for d in derive.derive(toks, derive.occurrences(toks, pairs), limit):
            yield (" ".join(d),)


@F.pandas_udf(T.DoubleType())
def prf_f(hit: pd.Series, out: pd.Series, truth: pd.Series) -> float:
    """F measure of summed counts, as a grouped aggregate."""
    h, o, t = float(hit.sum()), float(out.sum()), float(truth.sum())
    p, r = (h / o if o else 0.0), (h / t if t else 0.0)
    return 2 * p * r / (p + r) if p + r else 0.0


def register(spark: SparkSession) -> None:
    for text in INLINED:
        spark.sql(text)
    spark.udf.register("lcs_len", lcs_len)
    spark.udf.register("osd_text", osd_text)
    spark.udf.register("prf_f", prf_f)
    spark.udtf.register("token_spans", TokenSpans)
    spark.udtf.register("abbr_derive", Derived)
