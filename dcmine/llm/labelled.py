"""Bounded samples of labelled rows, chosen by the hash of the id and so alike in every run."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F


def labelled_sample(labels: DataFrame, label: str, mod: int, held: int, most: int) -> DataFrame:
    """doc_id, y of at most `most` labelled rows outside the held-out part; rows with null ids or labels teach nothing, and of
    repeated ids the largest label counts."""
    from dcmine.llm.common import split_remainder

    able = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & (split_remainder(mod) != held))
    one = able.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(F.col(label).cast("int")).alias("y"))
    return one.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
