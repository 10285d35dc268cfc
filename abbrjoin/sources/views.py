"""String sets over the given tables, and the rules planted in them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from abbrjoin.functions.strings import normalised, tokenize
from abbrjoin.operators import rules as dictionaries
from abbrjoin.sources.tables import read


def skeleton(word: Column) -> Column:
    """First letter, and the rest without vowels."""
    return F.concat(F.substring(word, 1, 1), F.translate(F.substring(word, 2, 1000), "aeiou", ""))


def _parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clean and messy forms of each part's label."""
    own = read(spark, sf_dir, "part", ("p_partkey", "p_name", "p_brand", "p_type")).select("p_partkey", normalised(F.col("p_type")).alias("t"), normalised(F.col("p_name")).alias("n"), normalised(F.col("p_brand")).alias("b"))
    a, b = F.split_part("n", F.lit(" "), F.lit(1)), F.split_part("n", F.lit(" "), F.lit(2))
    way = F.col("p_partkey") % 4
    messy = F.when(way == 0, F.concat_ws(" ", F.substring("t", 1, 3), "n", "b")).when(way == 1, F.concat_ws(" ", "t", skeleton(a), skeleton(b), "b")).when(way == 2, F.concat_ws(" ", "t", F.concat(F.substring(a, 1, 1), F.substring(b, 1, 1)), "b")).otherwise(F.concat_ws(" ", "t", "n", "b"))
    return own.select("p_partkey", "t", "n", "b", a.alias("n1"), b.alias("n2"), F.concat_ws(" ", "t", "n", "b").alias("clean"), messy.alias("messy"))


def catalog_pairs(spark: SparkSession, sf_dir: str, hard: bool = False) -> DataFrame:
    """clean, messy of each part; hard also drops the word 'brand' from the twins of every third part."""
    own = _parts(spark, sf_dir)
    messy = F.when(F.col("p_partkey") % 3 == 0, F.regexp_replace("messy", " brand ", " ")).otherwise(F.col("messy")) if hard else F.col("messy")
    return own.select("clean", messy.alias("messy")).distinct()


def catalog(spark: SparkSession, sf_dir: str, hard: bool = False) -> DataFrame:
    both = catalog_pairs(spark, sf_dir, hard)
    return tokenize(both.select(F.explode(F.array("clean", "messy")).alias("s")), "s")


def catalog_truth(spark: SparkSession, sf_dir: str, hard: bool = False) -> DataFrame:
    """id1 < id2 of the twins that differ."""
    a, b = F.xxhash64("clean"), F.xxhash64("messy")
    return catalog_pairs(spark, sf_dir, hard).filter("clean <> messy").select(F.least(a, b).alias("id1"), F.greatest(a, b).alias("id2")).distinct()


def planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rules behind the twins: the handcrafted dictionary."""
    own = _parts(spark, sf_dir)
    pairs = own.select(F.explode(F.array(F.struct(F.substring("t", 1, 3).alias("abbr"), F.col("t").alias("full")), F.struct(skeleton(F.col("n1")).alias("abbr"), F.col("n1").alias("full")), F.struct(skeleton(F.col("n2")).alias("abbr"), F.col("n2").alias("full")), F.struct(F.concat(F.substring("n1", 1, 1), F.substring("n2", 1, 1)).alias("abbr"), F.col("n").alias("full")))).alias("r"))
    return dictionaries.from_columns(pairs.select("r.abbr", "r.full").distinct(), "planted")


def titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page titles, without character entities."""
    html = read(spark, sf_dir, "pages", ("html",))
    return tokenize(html.select(F.regexp_replace(F.regexp_extract("html", "<title>([^<]*)</title>", 1), "&[a-zA-Z0-9#]+;", " ").alias("s")), "s")


def sentences(spark: SparkSession, sf_dir: str, max_tokens: int | None = None, quality: bool = False) -> DataFrame:
    """English sentences of documents; quality keeps those of documents labelled good."""
    docs = read(spark, sf_dir, "documents", ("doc_id", "text", "lang")).filter("lang = 'en'")
    if quality:
        docs = docs.join(read(spark, sf_dir, "labels", ("doc_id", "quality")).filter("quality = 1"), "doc_id", "left_semi")
    return tokenize(docs.select(F.explode(F.split("text", "[.\n]")).alias("s")), "s", max_tokens=max_tokens)


def turns(spark: SparkSession, sf_dir: str, max_tokens: int | None = None) -> DataFrame:
    return tokenize(read(spark, sf_dir, "conversations", ("text",)).select(F.explode(F.split("text", "[.\n]")).alias("s")), "s", max_tokens=max_tokens)


def lines(spark: SparkSession, sf_dir: str, max_tokens: int | None = None) -> DataFrame:
    docs = read(spark, sf_dir, "documents", ("text", "lang")).filter("lang = 'en'")
    return tokenize(docs.select(F.explode(F.split("text", "\n")).alias("s")), "s", max_tokens=max_tokens)


def bench_doc(spark: SparkSession, sf_dir: str, max_tokens: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Benchmark sentences and document sentences, for a join of two sets."""
    left = tokenize(read(spark, sf_dir, "benchmark", ("text",)).select(F.explode(F.split("text", "[.\n]")).alias("s")), "s", max_tokens=max_tokens)
    return left, sentences(spark, sf_dir, max_tokens)


def _labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """s: short labels of several columns."""
    columns = (("region", "r_name"), ("nation", "n_name"), ("customer", "c_mktsegment"), ("orders", "o_orderpriority"), ("events", "event_type"), ("part", "p_type"))
    every = None
    for name, column in columns:
        own = read(spark, sf_dir, name, (column,)).select(normalised(F.col(column)).alias("s")).distinct()
        every = own if every is None else every.unionByName(own)
    return every.distinct()


def codes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Short labels of several columns and their first four letters."""
    return tokenize(_labels(spark, sf_dir).select(F.explode(F.array(F.col("s"), F.substring("s", 1, 4))).alias("s")), "s")


def code_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first four letters of a label stand for it; where labels begin alike, for each of them."""
    return dictionaries.from_columns(_labels(spark, sf_dir).select(F.substring("s", 1, 4).alias("abbr"), F.col("s").alias("full")), "codes")


def clipped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Short labels of several columns, and the same with each word cut to three letters."""
    return tokenize(_labels(spark, sf_dir).select(F.explode(F.array(F.col("s"), F.array_join(F.transform(F.split("s", " "), lambda w: F.substring(w, 1, 3)), " "))).alias("s")), "s")


def clip_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first three letters of a label's word stand for it."""
    words = _labels(spark, sf_dir).select(F.explode(F.split("s", " ")).alias("full")).filter(F.length("full") > 3).distinct()
    return dictionaries.from_columns(words.select(F.substring("full", 1, 3).alias("abbr"), "full"), "clipped")


#: Strings that published examples of the problem use.
EXAMPLES = ["mit harvd division of health sciences technology", "harvard mit division of hst", "camp activ compl", "campus activities complex", "dept of athletics phys ed recreation", "daper", "us and p", "urban studies and planning", "department of cs", "campus security", "ctr for control systems", "dept of computer science", "career services", "ctr for cs"]
EXAMPLE_RULES = [("dept", "department"), ("cs", "computer science"), ("cs", "campus security"), ("cs", "career services"), ("cs", "control systems"), ("cs", "chemical sciences"), ("us", "urban studies"), ("p", "planning"), ("harvd", "harvard"), ("hst", "health sciences technology"), ("camp", "campus"), ("activ", "activities"), ("compl", "complex"), ("daper", "dept of athletics phys ed recreation")]


def examples(spark: SparkSession) -> DataFrame:
    return tokenize(spark.createDataFrame([(s,) for s in EXAMPLES], "s string"), "s")


VIEWS = {"catalog": catalog, "titles": titles, "sentences": sentences, "turns": turns, "lines": lines, "codes": codes}
