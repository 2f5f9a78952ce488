"""A cleaning pipeline over ``documents``: toxicity, near duplicates, repeated passages, benchmark leaks, packing.

Each stage reads what the one before it wrote, and what it stored on the way is deleted with it. All but the last keep
the columns of documents, in their order; other columns than doc_id and text are carried along whatever their names.
Whole texts are read by every stage, however long; an empty table gives an empty table at every stage.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from arrank.llm import decontaminate, jaccard, packing, run_index
from arrank.llm.common import drop_tables, scratch, shared_folder, table, without
from arrank.llm.toxicity import toxicity


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier chain finds toxic go; a probability at the threshold is toxic. Null and empty texts and rows without doc_id stay, and so does every copy of a row that stays."""
    return without(docs, toxicity(docs, table(spark, sf_dir, "labels")).where(F.col("toxic")).select("doc_id"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the document of lowest doc_id stays. Texts without tokens are no duplicates; rows without doc_id stay, and so do rows that repeat a doc_id that stays: one id is one document."""
    return jaccard.one_of_each(docs)


def cut_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each repeated passage the first occurrence by (doc_id, position) stays; the others are cut out of their texts, and n_chars follows. A text may become empty, never null; rows without doc_id stay as they are."""
    return run_index.drop_matches(docs)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a phrase of a benchmark item, exactly or nearly, go. Null and empty texts match nothing; rows without doc_id stay."""
    return without(docs, decontaminate.matches(docs, table(spark, sf_dir, "benchmark")).select("doc_id"))


def pack_bins(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """What is left is packed into training sequences. A null or empty text takes the token of its end; a row that repeats is packed as often as it comes. Rows without doc_id, kept until here, are left out: a bin names its pieces by id."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("ngram_jaccard", drop_near_duplicates),
    ("suffix_array_dedup", cut_repeated_passages),
    ("decontamination", drop_leaks),
    ("packing", pack_bins),
]

#: Suffix arrays, fitted classifiers and local search have no SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in turn; each result is written as Parquet in the shared folder and read again. Only the last one's is left there."""
    docs = table(spark, sf_dir, "documents")
    folder, before = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}", None
    for name, stage in STAGES:
        with scratch(spark):
            stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        if before:
            drop_tables(spark, [before])
        before = f"{folder}/{name}"
    return docs
