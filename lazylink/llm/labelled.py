"""Labelled documents that the classifiers learn from."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def training_labels(labels: DataFrame, label: str, mod: int, held_out: int) -> DataFrame:
    """doc_id and label (0 or 1) of all labelled documents that may be learned from.

    Rows whose crc32 of the id, modulo `mod`, is `held_out` never take part, nor do null ids and labels. Repeated labels
    of an id count once, by the larger.
    """
    rows = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("label"))
    rows = rows.filter(F.col("label").isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("label").alias("label"))
    return rows.filter(F.crc32(F.col("doc_id").cast("string").cast("binary")) % mod != held_out)


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, mod: int, held_out: int, most: int) -> DataFrame:
    """text and label of at most `most` documents of each class.

    The sample is the rows with the smallest hashes of their ids, so a rerun takes the same. Its size is bounded, so it
    is broadcast to the documents and no text is shuffled.
    """
    rows = training_labels(labels, label, mod, held_out)
    rank = [F.xxhash64(F.lit(label), "doc_id"), "doc_id"]
    rows = rows.filter("label = 1").orderBy(*rank).limit(most).union(rows.filter("label = 0").orderBy(*rank).limit(most))
    rows = rows.withColumnRenamed("doc_id", "labelled_id")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    return texts.join(F.broadcast(rows), texts.doc_id == rows.labelled_id).select("text", "label")


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -60, 60)))
