"""Folds and bounded training samples for the classifiers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def remainder(doc_id: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo 3; of the empty text for a null id."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % 3


def held_out(doc_id: str = "doc_id") -> Column:
    return remainder(doc_id) == 1


def bounded_sample(rows: DataFrame, key: str, size: int) -> DataFrame:
    """At most `size` rows: those of the smallest hash of key, so the same at every run."""
    return rows.orderBy(F.xxhash64(key), key).limit(size)
