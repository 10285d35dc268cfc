"""A corpus pipeline of five operators: quality, near duplicates, repeated passages, benchmark passages, packing.

Every stage takes (spark, docs, sf_dir) and returns the documents it keeps, with the columns of documents; the last one
returns the packed pieces. Texts that a stage shortens get a new n_chars.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from abbrjoin.llm import compression_quality, decontaminate, kernels, ngram_join, packing, suffix_dedup

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the compression classifier does not reject; fitted on the labelled ones among them that may teach."""
    teaching = ~compression_quality.held_out(3, 1)
    model = compression_quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), teaching)
    return compression_quality.score(docs, model, carry=COLUMNS).filter("score >= 0.5").select("carried.*")


def one_of_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the least id of each group of near duplicates; of rows that agree in id and text, one."""
    kept = ngram_join.near_duplicates(docs).filter(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("kept_id")).distinct()
    found = docs.select(*COLUMNS).join(kept, docs.doc_id.eqNullSafe(kept.kept_id), "left_semi")
    return found.dropDuplicates(["doc_id", "text"])


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without passages of 50 bytes and more that an earlier one has."""
    found = suffix_dedup.dedup(docs, carry=("lang", "source"), as_text=True)
    return found.select("doc_id", F.col("kept_text").alias("text"), "carried.lang", "carried.source", F.length("kept_text").cast("long").alias("n_chars"))


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no benchmark item contaminates."""
    return decontaminate.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), carry=COLUMNS).filter("not contaminated").select("carried.*")


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their sequence and place."""
    return packing.pack(docs)


STAGES = [
    ("quality", good_quality),
    ("near_duplicates", one_of_near_duplicates),
    ("repeated_passages", without_repeats),
    ("decontamination", decontaminated),
    ("packing", packed),
]

#: SQL has no compression classifier and no tokenizer.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, with a checkpoint after each but the last."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = kernels.cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
