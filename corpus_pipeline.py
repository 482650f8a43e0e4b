"""Corpus pipeline: quality, near copies, repeated passages, benchmark leaks, packing.

Null texts count as empty, extra columns are carried along, empty tables pass through as empty ones.
Rows with a null doc_id are judged by their own text where a stage judges texts (quality), and kept
as they are where a stage compares documents by id. What repeated rows come to is stated below.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from rulespan.llm.common import shared_dir
from rulespan.llm.decontaminate import contained_items
from rulespan.llm.nearcopies import near_duplicates
from rulespan.llm.packing import pack_documents
from rulespan.llm.quality import fit, quality_scores, training_rows
from rulespan.llm.substring import dedup_table

#: No SQL twin: classifier, sketches and packing are not expressible; tests hold stages against brute force.
ORACLE_SQL = None


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier accepts, each row by its own text."""
    model = fit(*training_rows(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    return quality_scores(docs, model, keep=True)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of each class. Rows with a null doc_id stay. Of rows that
    agree in doc_id and text one stays; rows of one doc_id with different texts are one document."""
    first = near_duplicates(docs).where("class_id = doc_id").select("doc_id").distinct()
    kept = docs.join(first, "doc_id", "left_semi")
    repeated = docs.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").select("doc_id")
    if not repeated.isEmpty():
        once = kept.join(repeated, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"])
        kept = kept.join(repeated, "doc_id", "left_anti").unionByName(once)
    return kept.unionByName(docs.where("doc_id is null")).select(docs.columns)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the words that an earlier document's 13-word windows hold; untouched texts
    stay as they are, texts with nothing left go. Rows with a null doc_id stay; rows of one doc_id are
    one document, so none of them is a repeat of another."""
    return dedup_table(docs)


def leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item. All rows of a doc_id go with it; rows with a null doc_id stay."""
    found = contained_items(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return docs.join(found.select("doc_id").distinct(), "doc_id", "left_anti")


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences, see `pack_documents`; every row is packed, repeated ones as often as they occur."""
    return pack_documents(docs)


STAGES = [
    ("quality classifier", quality),
    ("MinHash near-dedup", near_copies),
    ("substring dedup", repeated_passages),
    ("benchmark decontamination", leaks),
    ("packing", packing),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`; each is written to the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    base = shared_dir(spark)
    for k, (_, stage) in enumerate(STAGES):
        path = f"{base}/stage-{k}-{uuid.uuid4().hex[:8]}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
