"""A training corpus in five stages, each written as Parquet and read again: quality, near copies, benchmark
passages, secrets, tokens. Rejected, copied and contaminated documents go; secrets are masked; the last stage
returns the token ids of what is left."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from weightveil.llm import bpe_tree, common, decontamination, jaccard_join, quality_votes, secret_scan


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_votes.keep_good(docs, common.table(spark, sf_dir, "labels"))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard_join.first_of_each(docs)


def benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontamination.drop_contaminated(docs, common.table(spark, sf_dir, "benchmark"))


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secret_scan.redacted(docs, secret_scan.grown(secret_scan.training_findings(docs)))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return bpe_tree.encoded(docs)


STAGES = [
    ("quality classifier", quality),
    ("n-gram Jaccard join", near_copies),
    ("benchmark decontamination", benchmark_passages),
    ("secret scans", secrets),
    ("byte-level BPE encoding and decoding", tokens),
]
#: The classifier and the forest are not expressible in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs, _ = common.stored(docs, f"stage{k}")
    return docs
