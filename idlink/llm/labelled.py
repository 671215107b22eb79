"""Bounded samples of labelled documents to learn from."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from idlink.llm.common import fold, texts


def sample(docs: DataFrame, labels: DataFrame, label: str, parts: int, held_out: int, most: int, seed: int = 7) -> DataFrame:
    """doc_id, text and y (0 or 1) of `most` labelled documents at most, those of least seeded hash.

    Rows whose id folds to `held_out` of `parts`, null ids and null labels are
    left out; of several labels of an id the larger counts.  The bound makes
    the label side small enough to broadcast whatever the input's size.
    """
    chosen = (
        labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y"))
        .where(F.col("doc_id").isNotNull() & F.col("y").isNotNull() & (fold(F.col("doc_id"), parts) != held_out))
        .orderBy(F.xxhash64(F.lit(seed), "doc_id"), "doc_id")
        .limit(most)
        .groupBy("doc_id")
        .agg((F.max("y") > 0).cast("int").alias("y"))
    )
    return texts(docs).join(F.broadcast(chosen), "doc_id")
