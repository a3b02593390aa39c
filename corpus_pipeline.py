"""A training-corpus pipeline: toxicity, line deduplication, near copies, decontamination, packing.

All stages but the last return the columns of documents; each works on all that the one before it kept.
Texts that are null or empty, and rows with a null doc_id, pass every stage; the last gives such texts no bin.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from graphmatch.llm import decontam, neardup, packing, toxicity, winnow
from graphmatch.llm import text as K


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents whose score of insults in context reaches the threshold."""
    return toxicity.without_toxic(docs, labels=toxicity.labels_of(spark, sf_dir))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the runs of three lines or more that repeat earlier ones; documents of which nothing is left go."""
    return winnow.dedup_lines(docs)


def keep_one_copy(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that with the smallest doc_id, of each group of near copies."""
    return neardup.one_of_each(docs)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that hold an item of the benchmark."""
    return decontam.without_leaks(docs, K.table(spark, sf_dir, "benchmark"))


def pack_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents' pieces in bins."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_duplicates", keep_one_copy),
    ("decontamination", drop_benchmark_leaks),
    ("packing", pack_documents),
]

#: Edit-distance matches in context and a latent space are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on the documents; what a stage keeps is written to the shared folder and read by the next."""
    docs = K.table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = K.checkpoint(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
