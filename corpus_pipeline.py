"""The training-data pipeline over ``documents``: five stages, each a Parquet table for the next.

Quality classifier, exact deduplication, near-duplicate removal, benchmark
decontamination, piece encoding. Each stage works on all rows that the one
before it kept; all but the last return the columns of ``documents``.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from treeseek.llm import additive_quality, exact_dedup, piece_scan, simhash, suffix_automaton
from treeseek.llm.cluster import scratch
from treeseek.llm.queries import tokenizer_path


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the additive model scores below 0.7 go."""
    return additive_quality.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), threshold=0.7)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the row with the largest id stays."""
    return exact_dedup.keep_one(docs, exact_dedup.DigestIndex(spark, f"pipeline_digests_{uuid.uuid4().hex}"))


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near-duplicates the row with the smallest id stays."""
    return simhash.keep_one(docs, shingle=4, distance=4)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that hold any window of a benchmark item go."""
    return suffix_automaton.remove(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), coverage=0.0)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """``doc_id, n_tokens, ids_crc32, same, ids`` of every row."""
    return piece_scan.encode(docs, tokenizer_path("piece_bpe_32k.model"), ["doc_id"])


STAGES = [("quality", quality), ("exact", exact), ("near", near), ("decontaminated", decontaminated), ("encoded", encoded)]

#: A learned model and fingerprints can't be written in SQL; tests compare run() with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        out = scratch(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(out)
        docs = spark.read.parquet(out)
    return docs
