"""Training-text pipeline: five stages over the documents, each written as Parquet and reread.

A stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last keep the columns
of documents. SQL cannot express the stages, so tests hold them against brute force.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gapseries.llm import bpe, decontaminate, language, neardup, secrets
from gapseries.runtime import small_batches, written

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Winner's least lead for a language to be accepted, in texts long enough to show one.
LEAST_SCORE = 0.02
LONG_ENOUGH = 200
ORACLE_SQL = None


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents without a letter, and long ones in which no language leads; ``lang`` becomes the identified one."""
    small_batches(spark)
    found = language.identify(docs, language.training_sample(docs), ("doc_id", "text", "source", "n_chars"))
    kept = found.where((F.col("lang_pred") != language.UNKNOWN) & ((F.col("score") >= LEAST_SCORE) | (F.length("text") < LONG_ENOUGH)))
    return kept.withColumn("lang", F.col("lang_pred")).select(*COLUMNS)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each near-duplicate class."""
    small_batches(spark)
    return neardup.keep_one(docs).select(*COLUMNS)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep documents without a benchmark passage."""
    small_batches(spark)
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    return decontaminate.decontaminate(docs, bench, (*COLUMNS,)).where("n_hit = 0").select(*COLUMNS)


def secret_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replace secrets in the text; every document stays."""
    small_batches(spark)
    clean = secrets.redact(docs, ("doc_id", "lang", "source"))
    return clean.withColumn("n_chars", F.length("text").cast("bigint")).select(*COLUMNS)


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every kept document, with the digests of the ids and of the decoded text."""
    small_batches(spark)
    return bpe.encode_decode(docs, keep=("doc_id", "lang", "source"), with_ids=True)


STAGES = [
    ("language", language_stage),
    ("near_duplicates", near_duplicate_stage),
    ("decontamination", decontamination_stage),
    ("secrets", secret_stage),
    ("encoding", encoding_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``; each result is written and reread."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
