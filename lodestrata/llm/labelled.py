"""Bounded training samples of labelled documents."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import texts

HELD_OUT_FOLD, FOLDS = 0, 5


def held_out(doc_id):
    """Is the document of the held-out fold? One without doc_id isn't."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(FOLDS)) == HELD_OUT_FOLD, F.lit(False))


def labelled(labels: DataFrame, label: str) -> DataFrame:
    """(doc_id, label): all labelled documents outside the held-out fold.

    Null labels are left out; of repeated rows of a document the larger label counts.
    """
    rows = labels.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col(label).cast("int").alias("label")).where("doc_id is not null and label in (0, 1)").where(~held_out(F.col("doc_id")))
    return rows.groupBy("doc_id").agg(F.max("label").alias("label"))


def class_counts(labels: DataFrame, label: str) -> tuple[int, int]:
    """How many labelled documents outside the held-out fold are of class 0 and 1."""
    row = labelled(labels, label).agg(F.count_if(F.col("label") == 0).alias("n0"), F.count_if(F.col("label") == 1).alias("n1")).first()
    return row["n0"], row["n1"]


def class_weights(y: np.ndarray, counts: tuple[int, int] | None) -> np.ndarray:
    """Weights, 1 on average, that give the classes of a bounded sample their shares among all labelled documents."""
    have = np.array([(y == 0).sum(), (y == 1).sum()], float)
    if counts is None or not have.all() or not all(counts):
        return np.ones(len(y))
    return (np.array(counts, float) / sum(counts) / (have / have.sum()))[y.astype(int)]


def sample(labels: DataFrame, label: str, bound: int) -> DataFrame:
    """(doc_id, label): at most `bound` labelled rows of each class outside the held-out fold, by hash order."""
    rows = labelled(labels, label)
    parts = [rows.where(F.col("label") == v).orderBy(F.xxhash64("doc_id"), "doc_id").limit(bound) for v in (0, 1)]
    return parts[0].unionByName(parts[1])


def sampled_texts(docs: DataFrame, labels: DataFrame, label: str, bound: int) -> DataFrame:
    """(doc_id, text, label) of the sample; at most 2 * bound ids are broadcast."""
    return texts(docs).join(F.broadcast(sample(labels, label, bound)), "doc_id")
