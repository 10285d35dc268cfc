"""Verification of candidate pairs."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from fractions import Fraction

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.kernels import derive, expand, greedy
from abbrjoin.schemas import ratio

#: Second strings that a task keeps parsed.
STRINGS_HELD = 100_000
#: Second strings that a task keeps with all that they derive or expand to.
DERIVED_HELD = 5_000
OUT = "derive_id long, plain_id long, inter int, uni int, ns long, status string"


def _texts(prepared: DataFrame) -> DataFrame:
    """Strings and occurrences as texts: cheap to pass on, and parsed once for each string."""
    places = F.transform("occ", lambda o: F.concat_ws(":", o["start"], o["end"], F.array_join(o["rw"], " ")))
    return prepared.select("str_id", "norm", F.array_join(places, "|").alias("places"))


def _payload(pairs: DataFrame, prepared: DataFrame, both: bool) -> DataFrame:
    """A row of the first string, with its occurrences, and behind it its pairs, each with the second string.

    Occurrences can be far longer than strings, so those of the first travel once for all its pairs, and those of the
    second only where a measure rewrites both.
    """
    own = _texts(prepared)
    b = own.select(F.col("str_id").alias("plain_id"), F.col("norm").alias("text"), (F.col("places") if both else F.lit("")).alias("places"))
    met = pairs.select("derive_id", "plain_id").join(b, "plain_id").select("derive_id", "plain_id", "text", "places")
    first = own.select(F.col("str_id").alias("derive_id"), F.lit(None).cast("long").alias("plain_id"), F.col("norm").alias("text"), "places")
    parts = int(prepared.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return first.unionByName(met).repartition(parts, "derive_id").sortWithinPartitions("derive_id", F.col("plain_id").asc_nulls_first())


def _parsed(text: str, places: str) -> tuple[list[str], list[derive.Occurrence]]:
    found = set()
    for p in places.split("|") if places else ():
        start, end, rw = p.split(":")
        found.add((int(start), int(end), tuple(rw.split(" "))))
    return text.split(" "), sorted(found)


def _run(pairs: DataFrame, prepared: DataFrame, value: Callable, ready: Callable = lambda toks, occ: (toks, occ), second: Callable | None = None) -> DataFrame:
    """value(ready(first), second(second)) -> (intersection, union) of each pair; ready is made once for each first string. second: of tokens, where they are all that is needed of the second string."""

    def over(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, first = None, None
        made: dict[int, object] = {}
        for part in parts:
            rows = []
            for x, y, text, places in zip(part["derive_id"].tolist(), part["plain_id"].tolist(), part["text"].tolist(), part["places"].tolist(), strict=True):
                if y is None or y != y:
                    held, first = x, (text, places, None)
                    continue
                began = time.perf_counter_ns()
                y = int(y)
                try:
                    if first[2] is None:
                        first = (*first[:2], ready(*_parsed(*first[:2])))
                    if y not in made:
                        if len(made) >= (STRINGS_HELD if second else DERIVED_HELD):
                            made.clear()
                        made[y] = second(text.split(" ")) if second else ready(*_parsed(text, places))
                    i, u, status = *value(first[2], made[y]), "ok"
                except derive.OverBudget:
                    i, u, status = 0, 1, "budget"
                rows.append((held, y, i, u, time.perf_counter_ns() - began, status))
            yield pd.DataFrame(rows, columns=["derive_id", "plain_id", "inter", "uni", "ns", "status"])

    # Ids are longs that a frame with missing ones would turn into floats.
    sent = _payload(pairs, prepared, second is None).withColumn("plain_id", F.col("plain_id").cast("string"))
    return sent.mapInPandas(over, OUT)


def greedily(pairs: DataFrame, prepared: DataFrame, ties: tuple[str, ...] = ("balanced",), floor: bool = False) -> DataFrame:
    """Greedy value of each directed pair; several ties keep the best, floor adds plain Jaccard."""
    return _run(pairs, prepared, lambda a, b: a.verify(b, floor), lambda toks, occ: greedy.Rewriter(toks, occ, ties), list)


def exactly(pairs: DataFrame, prepared: DataFrame, budget: int | None = 1_000_000, f: str = "jaccard") -> DataFrame:
    """Exact value of each directed pair; of a first string that derives more than budget strings these are not listed, and no pair is left out."""

    def ready(toks: list[str], occ: list) -> Callable[[set[str]], tuple[int, int]]:
        try:
            made = list({frozenset(d) for d in derive.derive(toks, occ, budget)})
        except derive.OverBudget:
            return lambda b: derive.osd_by_states(toks, occ, b, f)
        return lambda b: derive.best(derive.parts(f, d, b) for d in made)

    return _run(pairs, prepared, lambda a, b: a(b), ready, set)


def rewrite_both(pairs: DataFrame, prepared: DataFrame, budget: int | None = 1_000_000) -> DataFrame:
    def ready(toks: list[str], occ: list) -> list[frozenset[str]]:
        return list({frozenset(d) for d in derive.derive(toks, occ, budget)})

    return _run(pairs, prepared, lambda a, b: derive.best_of_sets(a, b, budget), ready)


def expand_both(pairs: DataFrame, prepared: DataFrame, exact: bool = False, budget: int | None = 1_000_000) -> DataFrame:
    return _run(pairs, prepared, (lambda a, b: expand.exact(a, b, budget)) if exact else expand.greedily, expand.Expandable)


def append_one_sided(pairs: DataFrame, prepared: DataFrame) -> DataFrame:
    return _run(pairs, prepared, lambda a, b: derive.append_one_sided(*a, *b))


VERIFIERS = {
    "greedy": lambda p, s: greedily(p, s),
    "greedy_floor": lambda p, s: greedily(p, s, floor=True),
    "greedy_larger_c": lambda p, s: greedily(p, s, ("larger_c",)),
    "greedy_leftmost": lambda p, s: greedily(p, s, ("leftmost",)),
    "greedy_multi": lambda p, s: greedily(p, s, tuple(greedy.TIES), floor=True),
    "exact": lambda p, s: exactly(p, s),
}


def folded(verified: DataFrame, theta: Fraction | str) -> DataFrame:
    """id1 < id2, inter, uni, sim, direction: the better direction of each pair that reaches the threshold."""
    t = ratio(theta)
    good = verified.filter(F.col("status") == "ok").filter(F.col("inter").cast("long") * t.denominator >= F.col("uni").cast("long") * t.numerator)
    way = F.when(F.col("derive_id") < F.col("plain_id"), F.lit("first")).otherwise(F.lit("second"))
    rows = good.select(F.least("derive_id", "plain_id").alias("id1"), F.greatest("derive_id", "plain_id").alias("id2"), "inter", "uni", way.alias("direction"))
    best = rows.groupBy("id1", "id2").agg(F.max_by(F.struct("inter", "uni", "direction"), F.struct(F.col("inter") / F.col("uni"), F.negative("uni"), F.col("direction") == "first")).alias("b"))
    return best.select("id1", "id2", "b.inter", "b.uni", F.round(F.col("b.inter") / F.col("b.uni"), 6).alias("sim"), "b.direction")
