"""Signatures of strings, in long form."""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.functions.measures import prefix_len
from abbrjoin.kernels import dp
from abbrjoin.schemas import ratio

SCHEMA = "str_id long, tok string, kind string, tmax_num int, tmax_den int, lmin int, lmax int"


def occurrences_of(occ) -> list[tuple[int, int, tuple[str, ...]]]:
    """The kernel's form of an occ array: rules that give the same rewrite at the same place are one."""
    return sorted({(int(o["start"]), int(o["end"]), tuple(o["rw"])) for o in occ})


def prefix(prepared: DataFrame, theta: Fraction | str) -> DataFrame:
    """Sig_pf of the distinct tokens, by array expressions."""
    own = F.filter("ordered", lambda t: F.array_contains(F.col("uniq"), t))
    cut = F.slice(own, F.lit(1), prefix_len(F.col("n_uniq"), theta))
    kept = prepared.select("str_id", "n_uniq", F.posexplode(cut).alias("at", "tok"))
    n = F.col("n_uniq")
    return kept.select("str_id", "tok", F.lit("pf").alias("kind"), (n - F.col("at")).alias("tmax_num"), n.alias("tmax_den"), n.alias("lmin"), n.alias("lmax"))


def prefix_by_window(prepared: DataFrame, theta: Fraction | str) -> DataFrame:
    """The same by a window over (str_id, tok) rows: str_id, tok."""
    from pyspark.sql.window import Window

    rows = prepared.select("str_id", "n_uniq", F.posexplode(F.filter("ordered", lambda t: F.array_contains(F.col("uniq"), t))).alias("at", "tok"))
    return rows.withColumn("rn", F.row_number().over(Window.partitionBy("str_id").orderBy("at"))).filter(F.col("rn") <= prefix_len(F.col("n_uniq"), theta)).select("str_id", "tok")


def union_sig(prepared: DataFrame, theta: Fraction | str, algo: str = "dp_compressed", mode: str = "repeat_safe", budget: int | None = 100_000, k_other: int | None = None) -> DataFrame:
    """Sig_u: 'enumerate', 'dp' or 'dp_compressed'; 'expand_enumerate' and 'expand_dp' are those of expanded strings. Beyond its budget an enumeration fails."""
    t = ratio(theta)

    def of(toks: list[str], occ, order: list[str]) -> dict[str, tuple[int, int, int, int]]:
        places = occurrences_of(occ)
        if algo == "enumerate":
            return {x: (0, 0, 0, 0) for x in dp.enumerated_sig(toks, places, order, t, budget)}
        if algo == "expand_enumerate":
            return {x: (0, 0, 0, 0) for x in dp.enumerated_expand_sig(toks, places, order, t, budget)}
        if algo == "expand_dp":
            return dp.expand_sig(toks, places, order, t)
        return dp.union_sig(toks, places, order, t, k_other, mode, algo == "dp_compressed")

    def over(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            rows = [(i, x, "u", *v) for i, toks, occ, order in zip(part["str_id"], part["toks"], part["occ"], part["ordered"], strict=True) for x, v in of(list(toks), occ, list(order)).items()]
            yield pd.DataFrame(rows, columns=["str_id", "tok", "kind", "tmax_num", "tmax_den", "lmin", "lmax"])

    # Few bytes, but much work a string: adaptive execution would join small partitions into one task.
    dealt = prepared.select("str_id", "toks", "occ", "ordered").repartition(int(prepared.sparkSession.conf.get("spark.sql.shuffle.partitions")), "str_id")
    return dealt.mapInPandas(over, SCHEMA)


def at_threshold(signatures: DataFrame, theta: Fraction | str) -> DataFrame:
    """Rows of a table made for a lower threshold that serve this one: one table for a sweep."""
    t = ratio(theta)
    return signatures.filter(F.col("tmax_num").cast("long") * t.denominator >= F.col("tmax_den").cast("long") * t.numerator)
