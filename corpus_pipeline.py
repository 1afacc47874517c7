"""The corpus pipeline: language ID, quality classifier, near-duplicates, packing.

Each stage takes all documents that its predecessor kept, is written to the shared folder as Parquet and read again.
All but the last return the columns of ``documents``; the last returns the pieces of packed sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lazydoc.llm import language_id, near_dup, packing, quality_fm
from lazydoc.llm._shared import staged, table
from lazydoc.llm._vocab import public_path

#: No stage after learned models can be said in SQL; tests hold each against brute force.
ORACLE_SQL = None


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, learned from the labelled rows, puts in one of their languages; those that no language
    claims, and those without any letter, are rejected. Without labelled rows there is no language to tell: documents with a
    letter stay."""
    model = language_id.train(docs)
    if model is None:
        return docs.filter(F.col("text").rlike(r"\p{L}"))
    told = language_id.identify(docs, model, reject=True)
    return told.filter(F.col("lang_pred") != language_id.UNKNOWN).select(*docs.columns)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, learned from the labels of these documents, puts at 0.5 or more."""
    model = quality_fm.train(docs, table(spark, sf_dir, "labels"))
    return quality_fm.score(docs, model).filter("predicted = 1").select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest id, of every group of near-duplicates; rows that repeat an id are one."""
    told = staged(near_dup.near_duplicates(docs), "groups")
    # written, so that its size is known before the join: few ids are broadcast and no text is shuffled
    gone = staged(told.filter("NOT kept AND doc_id IS NOT NULL").select("doc_id").distinct(), "gone")
    left = docs.join(gone, "doc_id", "left_anti")  # rows without id are linked with nothing and stay
    repeated = told.filter("doc_id IS NOT NULL").groupBy("doc_id").agg(F.count("*").alias("n")).filter("n > 1")
    if repeated.isEmpty():
        return left
    again = left.join(repeated.select("doc_id"), "doc_id", "left_semi").dropDuplicates(["doc_id"])
    return left.join(repeated.select("doc_id"), "doc_id", "left_anti").unionByName(again)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, public_path("byte_bpe_50k.json"))


STAGES = [("language", language), ("quality", quality), ("near_duplicates", near_duplicates), ("packing", pack)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
