"""A bounded sample of labelled documents for fitting a classifier."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arrank.llm.common import texts


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, max_per_class: int, lower: bool, more: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, text and label of at most ``max_per_class`` documents of each class, in order of the id's hash; and more_0, more_1 .. of the other label columns asked for.

    Null labels are left out (of the others kept as null); of a document labelled twice the higher label counts, of one
    stored twice the first text by order.
    """
    rows = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").cast("bigint").alias("doc_id")).agg(F.max(F.col(label).cast("int")).alias("label"), *(F.max(F.col(c).cast("int")).alias(f"more_{i}") for i, c in enumerate(more)))
    # A label may name a document that is not in docs; such rows must not use up the bound.
    present = rows.join(docs.select(F.col("doc_id").cast("bigint").alias("doc_id")), "doc_id", "left_semi")
    first = lambda y: present.where(F.col("label") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_per_class)
    # Bounded by the parameter, so it may be broadcast.
    chosen = F.broadcast(first(0).unionByName(first(1)))
    return texts(docs, lower).join(chosen, "doc_id").groupBy("doc_id").agg(F.min("text").alias("text"), F.max("label").alias("label"), *(F.max(f"more_{i}").alias(f"more_{i}") for i in range(len(more))))
