"""Shared folder, persisted intermediate tables and batch slicing."""

from __future__ import annotations

import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: spark.checkpoint.dir, or a temporary one
    where that is unset (single-machine tests)."""
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="rulespan-")
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


def persisted(df: DataFrame, tag: str) -> DataFrame:
    """Writes df to the shared folder and reads it back: lineage is cut and a lost executor loses nothing."""
    path = f"{shared_dir(df.sparkSession)}-{tag}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def release(*frames: DataFrame) -> None:
    """Deletes the tables behind frames of `persisted` that nothing reads any more."""
    for df in frames:
        path = getattr(df, "_scratch", None)
        if path:
            jvm = df.sparkSession._jvm
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(where, True)
            df._scratch = None


def trim() -> None:
    """Gives memory that this process no longer uses back to the system."""
    import ctypes
    import gc

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def pieces(df: DataFrame, each: int, least: int, most: int) -> int:
    """Power of two near (size of df's scan) / each, however the scan is split; 4096 where Spark
    does not know the size."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if size >= 1 << 60:
        return min(max(4096, least), most)
    return min(max(1 << (size // each).bit_length(), least), most)


def small_batches(spark: SparkSession, rows: int = 500) -> None:
    """Long texts: fewer rows in an Arrow batch (a runtime setting) bound the memory of both sides."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= rows:
        spark.conf.set(key, str(rows))


def sliced(batches, column: str, most_bytes: int = 1 << 20):
    """Row slices of record batches holding about most_bytes of `column`; a longer row stands alone."""
    import numpy as np

    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        sizes = batch.column(column).cast(pa.large_binary()).fill_null(b"")
        ends = np.frombuffer(sizes.buffers()[1], np.int64)[sizes.offset : sizes.offset + n + 1]
        at = 0
        while at < n:
            to = int(np.searchsorted(ends, ends[at] + most_bytes, "right")) - 1
            to = min(max(to, at + 1), n)
            yield batch.slice(at, to - at)
            at = to


def on_group(fn, schema: pa.Schema):
    """Adapts fn(key, batches...) -> record batches to applyInArrow's tables; a group's result is bounded by the group."""
    return lambda key, left: pa.Table.from_batches(list(fn(key, left.to_batches())), schema)


def on_cogroup(fn, schema: pa.Schema):
    return lambda key, left, right: pa.Table.from_batches(list(fn(key, left.to_batches(), right.to_batches())), schema)
