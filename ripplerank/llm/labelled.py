"""Labelled rows for learning: the training fold, and bounded samples of it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fold(doc_id: Column, of: int) -> Column:
    """crc32 of the id as text, modulo ``of``; null for a null id."""
    return F.crc32(doc_id.cast("string").cast("binary")) % of


def held_out(doc_id: Column) -> Column:
    return F.coalesce(fold(doc_id, 5) == 0, F.lit(False))


def training(labels: DataFrame, mark: str) -> DataFrame:
    """(doc_id, mark) of labelled rows outside the held-out fold; an id labelled both ways or not at all is left out."""
    seen = labels.filter(F.col("doc_id").isNotNull() & F.col(mark).isNotNull() & (fold(F.col("doc_id"), 5) != 0))
    return seen.groupBy("doc_id").agg(F.min(mark).alias(mark), F.max(mark).alias("_most")).filter(F.col(mark) == F.col("_most")).drop("_most")


def sample(rows: DataFrame, most: int, seed: int) -> DataFrame:
    """At most ``most`` rows of distinct ids, by the order of a hash of the id."""
    return rows.orderBy(F.xxhash64(F.lit(seed), "doc_id"), "doc_id").limit(most)
