"""Bounded samples of labelled rows for the classifiers that are trained here."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import remainder


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, modulus: int, held: int, per_class: int):
    """Texts and labels of at most ``per_class`` rows of each class outside the held-out fold.

    The rows are those with the smallest hash of their id, so the sample is the
    same on every run.  Only the chosen ids are joined to the texts, by a
    broadcast of at most ``2 * per_class`` rows.
    """
    rows = labels.select("doc_id", F.col(label).cast("int").alias("label")).where(
        F.col("label").isin(0, 1) & F.col("doc_id").isNotNull() & (remainder(F.col("doc_id"), modulus) != held)
    )
    picked = None
    for value in (0, 1):
        part = rows.where(F.col("label") == value).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class)
        picked = part if picked is None else picked.union(part)
    picked = picked.dropDuplicates(["doc_id"])
    return docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", "text", "label")


def unlabelled_sample(docs: DataFrame, rows: int) -> DataFrame:
    """Texts of at most ``rows`` documents, whatever their label."""
    picked = docs.select("doc_id").where("doc_id is not null").orderBy(F.xxhash64(F.lit(3), "doc_id"), "doc_id").limit(rows).dropDuplicates(["doc_id"])
    return docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", "text")
