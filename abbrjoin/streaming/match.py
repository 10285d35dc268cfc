"""Streams: matching new strings against a fixed reference, and the windowed, deduplicating and stateful queries around it."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from abbrjoin.functions.strings import normalised
from abbrjoin.kernels import derive, greedy
from abbrjoin.operators import applicable
from abbrjoin.operators import rules as dictionaries
from abbrjoin.operators.signatures import prefix, union_sig

#: Texts, and meetings of a text and a reference string, that a task keeps judged.
TEXTS_HELD = 100_000
EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, folder: str, files_at_once: int = 1) -> DataFrame:
    """A stream of the Parquet files of a folder."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_at_once).parquet(folder)


def matched(stream: DataFrame, column: str, reference: DataFrame, rules: DataFrame, theta: str = "0.7", keep: tuple[str, ...] = ("event_id", "ts")) -> DataFrame:
    """Rows of the stream beside every reference string that they match, once each: a stream-static equi-join on tokens, then greedy verification.

    The reference is prepared once, both ways: a row reaches a reference string that is left as it is by its own tokens or
    those of its rewrites, through the string's prefix, and one that is rewritten by its own tokens, through the union of
    its derived strings' prefixes. Any token order is right as long as both sides use one; tokens that the reference
    lacks come first in it.
    """
    from abbrjoin.schemas import ratio

    t = ratio(theta)
    held = applicable.prepare(reference, rules)
    plain, derived = (signature.groupBy("str_id").agg(F.array_sort(F.collect_set("tok")).alias(name)) for signature, name in ((prefix(held, theta), "pf"), (union_sig(held, theta), "u")))
    both = plain.join(derived, "str_id").join(reference.select("str_id", F.col("norm").alias("reference")), "str_id")
    sig = both.select("reference", "pf", "u", F.explode(F.array_union("pf", "u")).alias("tok"))
    pairs = [(r.abbr, r.full) for r in rules.select("abbr", "full").limit(100_001).collect()]
    if len(pairs) > 100_000:
        raise ValueError("over 100,000 rules: match in batches with the join instead")
    shared = reference.sparkSession.sparkContext.broadcast(pairs)

    texts: dict[str, frozenset[str]] = {}

    def reach(text: str) -> frozenset[str]:
        if text not in texts:
            if len(texts) >= TEXTS_HELD:
                texts.clear()
            texts[text] = frozenset({*text.split(), *(w for o in derive.occurrences(text.split(), shared.value) for w in o[2])})
        return texts[text]

    @F.pandas_udf("array<string>")
    def reachable(texts: pd.Series) -> pd.Series:
        return pd.Series([sorted(reach(s)) for s in texts])

    def check(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        known: dict[tuple[str, str, str], tuple[bool, float]] = {}  # streams repeat texts: each meeting is judged once
        for part in parts:
            keepers = []
            if len(known) > TEXTS_HELD:
                known.clear()
            for tok, a, b, pf, u in zip(*(part[c] for c in ("tok", "norm", "reference", "pf", "u")), strict=True):
                if (tok, a, b) in known:
                    keepers.append(known[tok, a, b])
                    continue
                x, y = a.split(), b.split()
                common = (reach(a) & set(pf)) | (set(x) & set(u))
                if tok != min(common, default=None):  # the pair is met under each common token and told once
                    known[tok, a, b] = (False, 0.0)
                    keepers.append(known[tok, a, b])
                    continue
                i, n = greedy.verify(x, derive.occurrences(x, shared.value), y, tuple(greedy.TIES), floor=True)
                j, m = greedy.verify(y, derive.occurrences(y, shared.value), x, tuple(greedy.TIES), floor=True)
                if j * n > i * m:
                    i, n = j, m
                known[tok, a, b] = (i * t.denominator >= n * t.numerator, i / n)
                keepers.append(known[tok, a, b])
            out = part.assign(sim=[k[1] for k in keepers])[[k[0] for k in keepers]]
            yield out.drop(columns=["tok", "pf", "u"])

    rows = stream.withColumn("norm", normalised(F.col(column))).filter("norm <> ''")
    tokens = rows.select(*keep, "norm", F.explode(reachable("norm")).alias("tok"))
    joined = tokens.join(sig, "tok").select(*keep, "norm", "reference", "tok", "pf", "u")
    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in joined.schema if f.name not in ("tok", "pf", "u"))
    return joined.mapInPandas(check, f"{fields}, sim double")


def tumbling(stream: DataFrame, late: str = "1 hour", width: str = "10 minutes", step: str | None = None) -> DataFrame:
    """start, n by window, rows later than the watermark left out."""
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width, step) if step else F.window("ts", width)).agg(F.count("*").alias("n")).select("window.start", "n")


def sessions(stream: DataFrame, late: str = "1 hour", gap: str = "30 minutes") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n")).select("user_id", "session_window.start", "n")


def deduplicated(stream: DataFrame, keys: tuple[str, ...], late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(list(keys))


def interval_join(left: DataFrame, right: DataFrame, late: str = "1 hour", within: str = "10 minutes") -> DataFrame:
    """Pairs of a user's events of two streams, the second at most so long after the first."""
    a = left.withWatermark("ts", late).select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("ts").alias("t1"))
    b = right.withWatermark("ts", late).select(F.col("event_id").alias("b"), F.col("user_id").alias("v"), F.col("ts").alias("t2"))
    return a.join(b, F.expr(f"u = v and t2 > t1 and t2 <= t1 + interval {within}")).select("a", "b")


def token_counts(stream: DataFrame, column: str = "event_type") -> DataFrame:
    """tok, n: running numbers of strings with each token, in state kept by token."""

    def count(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(map(len, parts))
        state.update((n,))
        yield pd.DataFrame({"tok": [key[0]], "n": [n]})

    tokens = stream.select(F.explode(F.array_distinct(F.split(normalised(F.col(column)), " "))).alias("tok"))
    return tokens.groupBy("tok").applyInPandasWithState(count, "tok string, n long", "n long", "update", "NoTimeout")


def refreshed(stream: DataFrame, path: str, column: str, checkpoint: str, learn: Callable[[DataFrame], DataFrame]):
    """A dictionary that each micro-batch adds to: version is the batch, written once for each, so that a repeat changes nothing."""

    def add(batch: DataFrame, epoch: int) -> None:
        own = dictionaries.from_columns(learn(batch), f"batch_{epoch}")
        own.withColumn("version", F.lit(epoch)).write.mode("overwrite").parquet(f"{path}/version={epoch}")

    return stream.select(column).writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def run_to_files(frame: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """Drives a stream that only appends over what is there into files of a shared folder: its rows never stand in the driver."""
    frame.writeStream.format("parquet").outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start(path).awaitTermination()
    return frame.sparkSession.read.schema(frame.schema).parquet(path)


def run_once(frame: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Drives a stream over what is there into a memory table."""
    writer = frame.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    writer.start().awaitTermination()
    return frame.sparkSession.table(name)
