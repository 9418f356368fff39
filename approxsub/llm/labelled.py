"""Bounded samples of labelled documents for fitting at the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Most labelled rows that a classifier is fitted on.
MAX_LABELLED = 12_000


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, limit: int = MAX_LABELLED, where=None) -> DataFrame:
    """``doc_id, text, y`` of about ``limit`` labelled documents at most, chosen by a hash of the id.

    The labels kept are few by construction (``limit`` bounds them), which is what lets them be broadcast. Null labels
    and ids are left out; an id with several labels keeps its greatest; of equal texts the one of the least id stays with
    its label, so copies don't count as evidence and never stand on both sides of a split.
    """
    known = labels.select(F.col("doc_id").alias("doc_id"), F.col(label).cast("int").alias("y")).dropna()
    if where is not None:
        known = known.where(where)
    total = known.count()
    share = min(1.0, limit / max(total, 1))
    known = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int(share * (1 << 20)) + (share == 1.0))
    known = known.groupBy("doc_id").agg(F.max("y").alias("y"))
    texts = docs.select(F.col("doc_id").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    least = texts.join(F.broadcast(known), "doc_id").groupBy("text").agg(F.min(F.struct("doc_id", "y")).alias("first"))
    return least.select("first.doc_id", "text", "first.y")
