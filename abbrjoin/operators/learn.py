"""Learning rules from the strings themselves: tokens that are, but for delta characters, subsequences of token spans."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.functions.measures import lcs_length
from abbrjoin.functions.strings import spans
from abbrjoin.kernels.trie import Trie
from abbrjoin.kernels.trie import lcs as lcs_of
from abbrjoin.operators.rules import from_columns
from abbrjoin.plans.lineage import cut

#: A vocabulary of at most this many characters is broadcast as one trie; a larger one is dealt into tries by first character.
BROADCAST_CHARS = 4_000_000


def vocabulary(strings: DataFrame, min_abbr_chars: int = 1) -> DataFrame:
    return strings.select(F.explode("uniq").alias("abbr")).distinct().filter(F.length("abbr") >= min_abbr_chars)


def distinct_spans(strings: DataFrame, max_full_tokens: int | None = None) -> DataFrame:
    return spans(strings, max_full_tokens or 1 << 20).select(F.col("span").alias("full")).distinct()


def _found(rows: DataFrame, source: str) -> DataFrame:
    return from_columns(rows, source)


def naive(strings: DataFrame, delta: int = 0, max_full_tokens: int | None = None, min_abbr_chars: int = 1, min_lcs: int = 1) -> DataFrame:
    """All pairs of a token and a span: quadratic, for small sets. Without misses the test is a LIKE pattern."""
    pairs = vocabulary(strings, min_abbr_chars).crossJoin(distinct_spans(strings, max_full_tokens))
    joined = F.regexp_replace("full", " ", "")
    if delta == 0:
        hit = F.like(joined, F.concat(F.regexp_replace("abbr", "(.)", "%$1"), F.lit("%")))
    else:
        common = lcs_length(F.col("abbr"), joined)
        hit = (common >= F.length("abbr") - delta) & (common >= min_lcs)
    return _found(pairs.filter(hit), "naive")


def walked(strings: DataFrame, delta: int = 0, strategy: str = "broadcast", max_full_tokens: int | None = None, min_abbr_chars: int = 1, min_lcs: int = 1, salts: int | None = None, fuse: bool = False) -> DataFrame:
    """abbr, full, nodes: the trie walk over every distinct span; nodes is how many trie nodes a span's walk saw.

    broadcast: one trie for all workers, only for a vocabulary within the bound; otherwise, and with 'sharded', a trie for
    each first character, and a span goes to the tries of the characters it holds; each trie is built in `salts` tasks, by default as many as shuffles have partitions. fuse: the vowel pattern of the refiner inside the walk, against
    the matched part of the token where misses are allowed.
    """
    def of(trie: Trie, full: str) -> tuple[set[str], int]:
        return trie.walk_fused(full) if fuse else trie.walk(full.replace(" ", ""))

    words, texts = vocabulary(strings, min_abbr_chars), distinct_spans(strings, max_full_tokens)
    if strategy == "broadcast" and (words.agg(F.sum(F.length("abbr"))).first()[0] or 0) <= BROADCAST_CHARS:
        tokens = strings.sparkSession.sparkContext.broadcast(sorted(r.abbr for r in words.toLocalIterator()))

        def over(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            trie = None
            for part in parts:
                trie = trie or Trie(tokens.value, delta, min_lcs)
                rows = []
                for full in part["full"]:
                    hits, nodes = of(trie, full)
                    rows += [(t, full, nodes) for t in hits]
                yield pd.DataFrame(rows, columns=["abbr", "full", "nodes"])

        return texts.mapInPandas(over, "abbr string, full string, nodes int")
    salts = salts or int(strings.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    # A variant may begin with any of the token's first delta + 1 characters.
    firsts = F.array_distinct(F.transform(F.sequence(F.lit(1), F.least(F.length("abbr"), F.lit(delta + 1))), lambda i: F.col("abbr").substr(i, F.lit(1))))
    left = words.select("abbr", F.explode(firsts).alias("shard")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    letters = F.array_distinct(F.filter(F.split("full", ""), lambda c: ~c.isin("", " ")))
    right = texts.select("full", F.explode(letters).alias("shard")).withColumn("salt", F.pmod(F.xxhash64("full"), F.lit(salts)).cast("int"))

    def shard(tokens: pd.DataFrame, fulls: pd.DataFrame) -> pd.DataFrame:
        trie = Trie(sorted(tokens["abbr"]), delta, min_lcs) if len(tokens) else None
        rows = []
        for full in fulls["full"] if trie else ():
            hits, nodes = of(trie, full)
            rows += [(t, full, nodes) for t in hits]
        return pd.DataFrame(rows, columns=["abbr", "full", "nodes"])

    return left.groupBy("shard", "salt").cogroup(right.groupBy("shard", "salt")).applyInPandas(shard, "abbr string, full string, nodes int").groupBy("abbr", "full").agg(F.max("nodes").alias("nodes"))


def trie(strings: DataFrame, delta: int = 0, strategy: str = "broadcast", max_full_tokens: int | None = None, min_abbr_chars: int = 1, min_lcs: int = 1, fuse: bool = False) -> DataFrame:
    """Candidate rules by the trie walk."""
    return _found(walked(strings, delta, strategy, max_full_tokens, min_abbr_chars, min_lcs, fuse=fuse), f"learned_{delta}")


def relational(strings: DataFrame, max_full_tokens: int | None = None, min_abbr_chars: int = 1) -> DataFrame:
    """The walk as joins of (span, node) rows with trie edges, a character at a time: shows the method in relations, for small sets.

    A node is the text of its prefix.
    """
    words, texts = vocabulary(strings, min_abbr_chars), distinct_spans(strings, max_full_tokens)
    nodes = words.select(F.explode(F.transform(F.sequence(F.lit(1), F.length("abbr")), lambda i: F.substring(F.col("abbr"), F.lit(1), i))).alias("child")).distinct()
    edges = cut(nodes.select(F.expr("substring(child, 1, length(child) - 1)").alias("node"), F.expr("substring(child, length(child), 1)").alias("c"), "child"))
    texts = cut(texts.withColumn("text", F.regexp_replace("full", " ", "")))
    longest = texts.agg(F.max(F.length("text"))).first()[0] or 0
    front = texts.select("full", "text", F.lit("").alias("node"))
    for i in range(1, longest + 1):
        moved = front.withColumn("c", F.col("text").substr(i, 1)).join(edges, ["node", "c"]).select("full", "text", F.col("child").alias("node"))
        front = front.unionByName(moved).distinct()
        if i % 3 == 0:
            front = cut(front)
    return _found(front.join(words, front.node == words.abbr).select("abbr", "full"), "relational")


def from_examples(pairs: DataFrame, strings: DataFrame | None = None, min_support: int = 2, max_rules: int | None = None, max_tokens: int = 4) -> DataFrame:
    """Rules from matching pairs: the parts that two matched strings do not share stand for each other; ranked by support.

    strings: what the pairs' ids are from; without them pairs hold the texts themselves, s1 and s2.
    """
    if strings is None:
        both = pairs.select(F.split("s1", " ").alias("a"), F.split("s2", " ").alias("b"))
    else:
        own = strings.select("str_id", "toks")
        both = pairs.join(own.select(F.col("str_id").alias("id1"), F.col("toks").alias("a")), "id1").join(own.select(F.col("str_id").alias("id2"), F.col("toks").alias("b")), "id2")
    rest = both.select(F.array_except("a", "b").alias("x"), F.array_except("b", "a").alias("y")).filter(F.size("x").between(1, max_tokens) & F.size("y").between(1, max_tokens))
    x, y = F.array_join("x", " "), F.array_join("y", " ")
    swap = (F.size("x") > F.size("y")) | ((F.size("x") == F.size("y")) & (x > y))
    rules = rest.select(F.when(swap, y).otherwise(x).alias("abbr"), F.when(swap, x).otherwise(y).alias("full")).groupBy("abbr", "full").agg(F.count("*").alias("support")).filter(F.col("support") >= min_support)
    if max_rules is not None:  # the most supported ones: a top-k of the method
        rules = rules.orderBy(F.desc("support"), "abbr", "full").limit(max_rules)
    return from_columns(rules, "examples", "support")


def lcs_length_scalar(a: str, b: str) -> int:
    return lcs_of(a, b)
