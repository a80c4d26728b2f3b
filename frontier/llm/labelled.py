"""Rows that a model may learn from: folds by checksum, labels, bounded samples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fold(doc_id: Column, parts: int) -> Column:
    """crc32 of the id as text, modulo `parts`; null for a null id."""
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(parts)).cast("int")


def held_out(doc_id: Column, parts: int, rest: int) -> Column:
    return F.coalesce(fold(doc_id, parts) == rest, F.lit(False))


def one_label(labels: DataFrame, name: str) -> DataFrame:
    """(doc_id, label): repeated labels of a document are settled by majority, ties as 1; null labels are left out."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(name).cast("double").alias("y")).dropna()
    return known.groupBy("doc_id").agg((F.avg("y") >= 0.5).cast("int").alias("label"))


def share_below(doc_id: Column, share: float) -> Column:
    """A fixed pseudo-random `share` of the ids: the same rows in every run and on every layout."""
    return F.pmod(F.xxhash64(doc_id, F.lit(20)), F.lit(1 << 30)) < int(min(1.0, share) * (1 << 30))
