"""Corpus pipeline: quality, near-duplicates, benchmark items, secrets, tokens. Each stage is written and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from synopsis_engine.llm import pipeline_stages as stages
from synopsis_engine.llm.common import scratch, table

STAGES = [
    ("quality_classifier", stages.quality),
    ("simhash_near_dedup", stages.near_duplicates),
    ("benchmark_decontamination", stages.decontaminated),
    ("secret_scan", stages.secrets),
    ("byte_bpe", stages.tokens),
]

#: Learned scores and fingerprints have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = scratch(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
