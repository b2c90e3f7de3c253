"""Labelled samples for the two classifiers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankjoin.llm.common import held_out


def sample(docs: DataFrame, labels: DataFrame, label: str, modulus: int, remainder: int, bound: int) -> DataFrame:
    """doc_id, text, label of at most ``bound`` labelled documents outside the held-out part.

    Rows are chosen by a hash of the id, so reruns agree. Null ids and labels are left out; an id labelled more than once
    counts as 1 if any of its labels is; of documents that share an id, the one whose text has the least hash is taken. The chosen
    ids are at most ``bound``, which is what makes broadcasting them safe; only the chosen texts are shuffled.
    """
    rows = labels.filter(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & ~held_out(F.col("doc_id"), modulus, remainder))
    rows = rows.groupBy("doc_id").agg(F.max(label).cast("int").alias("label"))
    chosen = rows.orderBy(F.xxhash64("doc_id"), "doc_id").limit(bound)
    found = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    return found.groupBy("doc_id", "label").agg(F.min_by("text", F.xxhash64("text")).alias("text")).select("doc_id", "text", "label")
