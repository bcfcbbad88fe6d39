"""Labelled rows for training: a bounded sample, chosen by a checksum of the id and so alike on every cluster."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SAMPLE_ROWS = 20_000


def id_checksum(doc_id: Column) -> Column:
    return F.crc32(F.encode(doc_id.cast("string"), "utf-8"))


def held_out(doc_id: Column) -> Column:
    """True for the fifth of all ids that no training may see."""
    return F.coalesce(id_checksum(doc_id) % 5 == 0, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, rows: int = SAMPLE_ROWS, others: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, text, label (and other label columns) of at most `rows` labelled documents that are not held out; the sample's bound makes its broadcast safe.

    Of contradicting labels of one document the greater one counts; of equal checksums the lesser id comes first.
    """
    picked = (
        labels.filter(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
        .groupBy(F.col("doc_id").cast("long").alias("doc_id"))
        .agg(F.max(label).cast("int").alias("label"), *(F.max(c).cast("int").alias(c) for c in others))
        .orderBy(id_checksum(F.col("doc_id")), "doc_id")
        .limit(rows)
    )
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(picked), "doc_id")
