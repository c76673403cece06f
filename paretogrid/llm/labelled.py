"""Meeting documents with their labels, and held-out folds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

#: Labelled rows up to which the labels are broadcast (their number is counted first).
BROADCAST_LABELS = 2_000_000


def fold(doc_id: str, folds: int) -> Column:
    """CRC-32 of the id as text, modulo ``folds``; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % folds


def label_of(labels: DataFrame, name: str, doc_id: str = "doc_id") -> DataFrame:
    """(label_id, label): one row for each id; of repeated labels the largest; null labels go."""
    return labels.where(F.col(name).isNotNull() & F.col(doc_id).isNotNull()).groupBy(F.col(doc_id).alias("label_id")).agg(F.max(name).cast("int").alias("label"))


def with_label(docs: DataFrame, labels: DataFrame, how: str, *, doc_id: str = "doc_id") -> DataFrame:
    """Documents with ``label``; labels are broadcast if few, else joined by a shuffle."""
    small = labels.count() <= BROADCAST_LABELS
    return docs.join(F.broadcast(labels) if small else labels, docs[doc_id] == labels["label_id"], how).drop("label_id")
