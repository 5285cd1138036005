"""The corpus pipeline: quality, language, line and near-duplicate removal, then packing.

Each stage takes (spark, docs, sf_dir) and works on all documents that its predecessor kept; all but the last return the
columns of documents, and keep further columns of docs, whatever their names.  An empty table gives an empty result in each.  run()
writes each stage's result to the shared folder and reads it again.  Before a stage, driver and executors give back what the last one
left in their heaps.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from interplay.llm import langid, linededup, order_minhash, packing, quality
from interplay.llm.common import rested, table, written


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality is 0.5 or more.  Null and empty texts follow their site; repeated rows are judged alike and stay."""
    rested(spark)
    return quality.kept(docs, table(spark, sf_dir, "labels"))


def in_one_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a language that has a fair share of the words.  Null texts and texts without a letter go; a null lang is no reason."""
    rested(spark)
    return langid.kept(docs)


def without_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without later copies of long runs of lines.  Null texts stay null, and one that loses all lines stays empty."""
    rested(spark)
    return linededup.deduplicated(docs).drop("dedup")


def one_of_each_class(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies, by the texts that the documents had before the line stage, then by what they have.

    Null ids stay rows, and keep a class only if no id is known in it; empty texts are a class; of repeated rows one stays.
    """
    rested(spark)
    return order_minhash.kept(docs, before=table(spark, sf_dir, "documents").select("doc_id", "text"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in sequences.  A null or empty text is its end id alone; repeated rows are packed one by one."""
    rested(spark)
    return packing.packed_documents(docs)


STAGES = [
    ("quality", good_documents),
    ("language", in_one_language),
    ("line_dedup", without_repeated_lines),
    ("near_dedup", one_of_each_class),
    ("packing", packed),
]

#: Trained models, iterated joins and a tokenizer are beyond SQL; tests hold the line, near-duplicate and packing stages against
#: brute force, and the trained ones against held-out labels.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
