"""Bounded training samples of labelled documents, shared by the classifiers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

FOLDS = 5


def held_out(id_col: str | Column, folds: int = FOLDS) -> Column:
    """True for the fold that no model learns from; null ids are held out."""
    c = F.col(id_col) if isinstance(id_col, str) else id_col
    return F.coalesce(F.crc32(c.cast("string")) % folds == 0, F.lit(True))


def training_sample(docs: DataFrame, labels: DataFrame, label_col: str, bound: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(text, label) of at most ``bound`` labelled ids outside the held-out fold.

    The ids with the smallest hashes are taken, so the choice depends on neither
    partitioning nor row order; their list has at most ``bound`` rows and is broadcast.
    Repeated ids in ``labels`` count once, with the larger label.
    """
    picked = (
        labels.select(F.col(id_col).alias("_id"), F.col(label_col).cast("int").alias("_label"))
        .where(~held_out("_id") & F.col("_label").isin(0, 1))
        .groupBy("_id").agg(F.max("_label").alias("_label"))
        .orderBy(F.xxhash64("_id"), "_id").limit(bound)
    )
    return docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("text")).join(F.broadcast(picked), "_id").select("_id", "text", F.col("_label").alias("label"))
