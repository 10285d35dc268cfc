"""The registered queries of the corpus operators: each applies one operator to its whole table and derives the digest columns."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from abbrjoin.llm.suffix_dedup import dedup

    return dedup(table(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from abbrjoin.llm.decontaminate import decontaminate

    found = decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), "contaminated")


def op3_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from abbrjoin.llm.ngram_join import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"))


def op4_pseudo_likelihood(spark: SparkSession, sf_dir: str) -> DataFrame:
    from abbrjoin.llm.pseudo_likelihood import fit, score

    docs = table(spark, sf_dir, "documents")
    return score(docs, fit(docs))


def op5_best_two_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    from abbrjoin.llm.packing import pack

    return pack(table(spark, sf_dir, "documents"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from abbrjoin.llm import toxicity
    from abbrjoin.llm.compression_quality import held_out

    docs, out = table(spark, sf_dir, "documents"), held_out(5, 0)
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"), ~out)
    return toxicity.score(docs, model).select("doc_id", out.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op7_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from abbrjoin.llm.fingerprints import encoded, fingerprints

    found = fingerprints(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), encoded(F.col("sketch")).alias("fingerprint"), encoded(F.col("edited_sketch")).alias("edited_fingerprint"), "near_edited", "near_next")


def op8_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from abbrjoin.llm import token_files

    folder = token_files.new_folder(spark)
    token_files.write(table(spark, sf_dir, "documents"), folder)
    return token_files.read(spark, folder).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


def op9_compression_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from abbrjoin.llm import compression_quality as quality

    docs, out = table(spark, sf_dir, "documents"), quality.held_out(3, 1)
    model = quality.fit(docs, table(spark, sf_dir, "labels"), ~out)
    return quality.score(docs, model).select("doc_id", out.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from abbrjoin.llm.licenses import scan

    return scan(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_suffix_dedup": op1_suffix_dedup,
    "op2_decontaminate": op2_decontaminate,
    "op3_ngram_join": op3_ngram_join,
    "op4_pseudo_likelihood": op4_pseudo_likelihood,
    "op5_best_two_fit": op5_best_two_fit,
    "op6_toxicity": op6_toxicity,
    "op7_fingerprints": op7_fingerprints,
    "op8_token_files": op8_token_files,
    "op9_compression_quality": op9_compression_quality,
    "op10_license_scan": op10_license_scan,
}
ORACLES: dict[str, str] = {}
