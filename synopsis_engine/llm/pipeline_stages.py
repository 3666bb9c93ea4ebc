"""The five stages of the corpus pipeline; each takes and returns rows of `documents`, the last adds token columns.

A row is known by its place in the input, so repeated ids and null ids are handled row by row.
"""

from __future__ import annotations

from synopsis_engine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, decontaminate, near_dedup, quality_classifier, secret_scan
from .common import table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
RANK_FILE = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")


def _documents(docs: DataFrame) -> DataFrame:
    return docs.select(*COLUMNS)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps what the quality classifier scores at 0.5 or more; it learns from the labels of the stage's own documents."""
    docs = _documents(docs)
    return quality_classifier.keep_good(docs, quality_classifier.fit(docs, table(spark, sf_dir, "labels")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document (the smallest id) of each group of similar texts."""
    rows = _documents(docs).withColumn("_row", F.monotonically_increasing_id())
    groups = near_dedup.similar_groups(rows, "_row")
    first = F.col("component_id.row") == F.col("row")
    gone = groups.where(~first).select(F.col("row").alias("_gone"))
    return rows.join(gone, F.col("_row") == F.col("_gone"), "left_anti").select(*COLUMNS)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold an item of the benchmark."""
    rows = _documents(docs).withColumn("_row", F.monotonically_increasing_id())
    return decontaminate.decontaminate(rows, table(spark, sf_dir, "benchmark"), "_row").select(*COLUMNS)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces every secret in the texts; all documents stay, and n_chars follows the text."""
    clean = secret_scan.redacted(_documents(docs))
    return clean.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*COLUMNS)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Adds token_ids, n_tokens and whether decoding gives the text back."""
    coded = bpe.roundtrip_rows(docs, RANK_FILE, _tokenizer_assets.PATTERN)
    same = F.col("decoded") == F.coalesce("text", F.lit(""))
    return coded.select(*COLUMNS, "token_ids", F.size("token_ids").cast("long").alias("n_tokens"), same.alias("round_trip"))
