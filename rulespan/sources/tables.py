"""Scans and sinks."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sql(spark: SparkSession, sf_dir: str, query: str, **frames: DataFrame) -> DataFrame:
    """SQL over the tables it names as {table} and over given frames; only the named ones are read."""
    used = {t: table(spark, sf_dir, t) for t in TABLES if f"{{{t}}}" in query}
    return spark.sql(query, **used, **frames)


def write_partitioned(df: DataFrame, path: str, by: str = "cls") -> None:
    df.write.mode("overwrite").partitionBy(by).parquet(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, by: str) -> None:
    """A table that joins on `by` without a shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(name)


def scratch(spark: SparkSession, tag: str) -> str:
    """A fresh path in the folder that driver and executors share (spark.checkpoint.dir); a temporary
    one where that is unset and Spark runs in one machine."""
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = "file://" + tempfile.gettempdir()
    return f"{base.rstrip('/')}/rulespan-{tag}-{uuid.uuid4().hex}"


def written(df: DataFrame, tag: str) -> DataFrame:
    """df as a Parquet table of the shared folder, with its lineage cut."""
    path = scratch(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """Written as csv, json, orc or text and read again with the same schema."""
    path = scratch(df.sparkSession, kind)
    df.write.format(kind).save(path)
    return df.sparkSession.read.format(kind).schema(df.schema).load(path)
