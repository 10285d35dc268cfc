"""Document fingerprints: threshold-scaled sketches, in DataFrame functions only.

A document's sketch keeps every shingle hash below a fixed fraction of the hash range (one in 2^``SCALE_BITS``), so that
two sketches can be compared or merged whatever the documents' sizes: merged, they are the sketch of all shingles of
both, and shares of common hashes estimate resemblance and containment. Words are split at white space and lower-cased;
shingles have five words, and a text of fewer words is one shingle. A text none of whose hashes is below the fraction
keeps its smallest one as a stand-in, so that short texts compare too; a merge drops stand-ins once it has a retained
hash, and a stand-in alone says nothing about containment in a text of retained hashes.

Defined results: a null text is empty; an empty text has an empty sketch, which is like another empty one (1) and unlike
any other (0); rows that share an id follow each other by text; a null id comes last.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from abbrjoin.llm import kernels as K

WORDS, SCALE_BITS = 5, 2
#: The id that a null id is ordered by.
LEAST = -(2**63)


def let(value: Column, body) -> Column:
    """body(value) with value evaluated once."""
    return F.transform(F.array(value), body)[0]


def shingle_hashes(text: Column, words: int = WORDS) -> Column:
    """Hashes of all word shingles of a text, in order."""
    hashes = F.transform(F.filter(F.split(F.lower(text), r"\s+"), lambda w: w != ""), lambda w: F.xxhash64(w))

    def shingles(h: Column) -> Column:
        many = F.transform(F.sequence(F.lit(0), F.size(h) - words), lambda i: F.xxhash64(*[F.get(h, i + k) for k in range(words)]))
        return F.when(F.size(h) >= words, many).when(F.size(h) > 0, F.array(F.xxhash64(h))).otherwise(F.array().cast("array<long>"))

    return let(hashes, shingles)


def _retained(x: Column, bits: int) -> Column:
    return F.shiftrightunsigned(x, 64 - bits) == 0


def _sketched(hashes: Column, bits: int) -> Column:
    """The sketch of some hashes: those below the fraction, or the smallest."""
    return let(
        hashes,
        lambda h: let(
            F.filter(h, lambda x: _retained(x, bits)),
            lambda low: F.when((F.size(low) == 0) & (F.size(h) > 0), F.array(F.array_min(h))).otherwise(F.array_sort(F.array_distinct(low))),
        ),
    )


def sketch(text: Column, words: int = WORDS, bits: int = SCALE_BITS) -> Column:
    """The sorted retained hashes of a text."""
    return _sketched(shingle_hashes(text, words), bits)


def encoded(s: Column) -> Column:
    """A sketch as text: the scale, then its hashes in hexadecimal."""
    return F.concat(F.lit(f"s{SCALE_BITS}:"), F.array_join(F.transform(s, lambda x: F.hex(x)), ","))


def merged(a: Column, b: Column, bits: int = SCALE_BITS) -> Column:
    """The sketch of the shingles of two texts taken together."""
    return _sketched(F.concat(a, b), bits)


def resemblance(a: Column, b: Column) -> Column:
    """Estimated Jaccard similarity of the shingle sets."""
    common = F.size(F.array_intersect(a, b))
    return F.when((F.size(a) == 0) & (F.size(b) == 0), F.lit(1.0)).otherwise(let(common, lambda c: c / (F.size(a) + F.size(b) - c)))


def containment(a: Column, b: Column, bits: int = SCALE_BITS) -> Column:
    """Estimated share of the first text's shingles that the second has too; null where the first has a stand-in and the second does not."""
    stands_in = lambda s: (F.size(s) == 1) & ~_retained(F.get(s, 0), bits)
    return F.when(F.size(a) == 0, F.lit(1.0)).when(stands_in(a) & (F.size(b) > 0) & ~stands_in(b), F.lit(None).cast("double")).otherwise(F.size(F.array_intersect(a, b)) / F.size(a))


def followed(docs: DataFrame, per_partition: int = 4) -> DataFrame:
    """doc_id, text, sketch and those of the next row in descending id order, round about.

    Ids are dealt into ranges by approximate quantiles, so each range is ordered by itself; the first row of the next
    range (and of the first range after the last) is copied behind each range. Two numbers a range come to the driver.
    """
    spark = docs.sparkSession
    parts = K.partitions(spark)
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).withColumn("key", F.coalesce("doc_id", F.lit(LEAST)))
    count = parts * per_partition
    cuts = own.agg(F.percentile_approx("key", [i / count for i in range(1, count)] or [0.5], 20 * count).alias("cuts")).first().cuts or []
    cuts = sorted(set(cuts))
    wide = max(1, int(len(cuts) ** 0.5))
    groups = [cuts[i : i + wide] for i in range(0, len(cuts), wide)] or [[LEAST]]
    coarse = F.array(*[F.lit(g[0]) for g in groups]).cast("array<long>")
    fine = F.array(*[F.array(*[F.lit(v) for v in g]).cast("array<long>") for g in groups])
    # The range is the number of cuts at or below the key: whole groups first, then within one.
    before = let(F.size(F.filter(coarse, lambda v: v <= F.col("key"))), lambda g: F.when(g == 0, F.lit(0)).otherwise((g - 1) * wide + F.size(F.filter(F.get(fine, g - 1), lambda v: v <= F.col("key")))))
    heads = own.select("key").groupBy(before.alias("range")).agg(F.max("key").alias("head")).collect()  # one row a range
    order = sorted(((r["range"], r["head"]) for r in heads), reverse=True)
    into: dict[int, list[int]] = {}
    for i, (where, _) in enumerate(order):
        into.setdefault(order[(i + 1) % len(order)][1], []).append(where)
    halo = spark.createDataFrame([(k, v) for k, v in into.items()], "key long, into array<int>")
    placed = own.withColumn("range", before).join(F.broadcast(halo), "key", "left")
    copies = F.concat(F.array(F.struct(F.col("range"), F.lit(0).alias("last"))), F.coalesce(F.transform("into", lambda r: F.struct(r.alias("range"), F.lit(1).alias("last"))), F.array().cast("array<struct<range:int,last:int>>")))
    dealt = placed.select("key", "doc_id", "text", F.explode(copies).alias("to")).select("key", "doc_id", "text", "to.range", "to.last").repartition(parts, "range")
    sketched = dealt.withColumn("sketch", sketch(F.col("text")))
    turn = Window.partitionBy("range").orderBy("last", F.desc("key"), "text")
    both = sketched.select("last", "doc_id", "text", "sketch", F.lead(F.struct("text", "sketch")).over(turn).alias("next"))
    return both.filter("last = 0").select("doc_id", "text", "sketch", F.col("next.text").alias("next_text"), F.col("next.sketch").alias("next_sketch"))


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited text, sketch, edited_sketch, near_edited, near_next."""
    third = F.floor(F.length("text") / 3).cast("int")
    edited = followed(docs).withColumn("n_chars", F.length("text").cast("long")).withColumn("edited", F.concat(F.substring(F.col("text"), F.lit(1), F.length("text") - third), F.substring(F.col("next_text"), F.lit(1), third)))
    own = edited.select("doc_id", "n_chars", "edited", "sketch", "next_sketch", sketch(F.col("edited")).alias("edited_sketch"))
    return own.select("doc_id", "n_chars", "edited", "sketch", "edited_sketch", resemblance(F.col("sketch"), F.col("edited_sketch")).alias("near_edited"), resemblance(F.col("sketch"), F.col("next_sketch")).alias("near_next"))
