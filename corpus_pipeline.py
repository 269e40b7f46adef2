"""Training-data pipeline over the documents table: five stages, each written and read again as Parquet.

Every stage but the last returns the columns of documents; the last returns token digests.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.llm import bpe, decontamination, jaccard_join, line_templates, quality
from basketlab.runtime import Stage, scratch

ORACLE_SQL = None  # hashed features and BPE merges are beyond SQL; tests/llm compares run() with brute force


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the base rules or the likelihood-ratio threshold go."""
    model = quality.fit(spark, docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality.keep_good(spark, docs, model)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines of recurring templates go from every document but the first that has them."""
    cut = line_templates.drop_recurring(spark, docs)
    return cut.select(*[F.coalesce(F.char_length("text").cast(t), F.lit(0).cast(t)).alias(c) if c == "n_chars" else F.col(c) for c, t in docs.dtypes])


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of linked documents the one with the smallest id stays; rows without an id stay."""
    return jaccard_join.keep_one(spark, docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the benchmark rule calls contaminated go."""
    return decontamination.keep_clean(spark, docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of the ids and of the decoded text."""
    return bpe.token_digests(spark, docs)


STAGES = [("quality rules", quality_rules), ("line dedup", line_dedup), ("n-gram Jaccard join", near_duplicates), ("benchmark decontamination", decontaminate), ("BPE encoding and decoding", tokens)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply all stages to documents; what a stage returns is written, and read again by the next.

    What a stage staged for itself, and what it read, is deleted once its own result is written.
    """
    docs, before = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for k, (_, stage) in enumerate(STAGES):
        with scratch():
            made = stage(spark, docs, sf_dir)
            now = Stage(spark, made, f"pipeline-{k}", lasting=True)
        if before is not None:
            before.drop()
        docs, before = now.df, now
    return docs
