"""Streaming forms: scoring, windowed counts, deduplication, incremental pattern counts."""

from __future__ import annotations

import time
import uuid
from contextlib import contextmanager

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.patterns import merge_patterns
from ..sources.tables import scratch, table


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """`events`, a file or a folder of files, as a file stream with event time. Read by a pattern, as a file stream
    takes no single file by its name, and a filter on names would leave out the files of a folder."""
    schema = table(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/events.parque[t]").withColumn("ts", F.col("ts").cast("timestamp"))


#: State in RocksDB, on local disk and outside the heap.
ON_DISK = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",  # of all stores of a process together
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "200",
    "spark.sql.streaming.stateStore.rocksdb.trackTotalNumberOfRows": "false",  # a look-up for each row
}


@contextmanager
def settings(spark: SparkSession, values: dict[str, str]):
    """Session settings for a while; a streaming query keeps those it was started with."""
    before = {k: spark.conf.get(k, None) for k in values}
    for k, v in values.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def drained(stream: DataFrame, mode: str, state: dict[str, str] | None = None) -> DataFrame:
    """Runs an available-now query into Parquet files of the shared folder and returns what it wrote; no row
    passes the driver. A batch has a path of its own, which it overwrites if it is replayed; of "complete"
    batches, each the whole result, the last one counts. Without ON_DISK the state has to fit the heap; with it,
    look-ups take longer."""
    spark, path, batches = stream.sparkSession, scratch(stream.sparkSession, "drained"), {}

    def each(rows, batch):
        batches[batch] = f"{path}/rows" if mode == "complete" else f"{path}/rows{batch}"
        rows.write.mode("overwrite").parquet(batches[batch])

    with settings(spark, state or {}):
        query = stream.writeStream.foreachBatch(each).option("checkpointLocation", f"{path}/log").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(*sorted(set(batches.values()))) if batches else spark.createDataFrame([], stream.schema)


#: A session goes on for less than 30 minutes without an event. Spark merges windows that just touch, hence a microsecond less.
GAP = "29 minutes 59 seconds 999999 microseconds"


def counts(stream: DataFrame, kind: str) -> DataFrame:
    by = {"tumbling": F.window("ts", "1 day"), "sliding": F.window("ts", "1 day", "12 hours"), "session": F.session_window("ts", GAP)}[kind]
    keys = [by.alias("w"), "user_id"] if kind == "session" else [by.alias("w"), "event_type"]
    return stream.withWatermark("ts", "1 day").groupBy(*keys).agg(F.count("*").alias("n"))


def deduplicated(stream: DataFrame) -> DataFrame:
    return stream.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"])


def merged_counts(stream: DataFrame, keys) -> DataFrame:
    """Pattern counts are additive, so each micro-batch's compact counts add to the running ones."""
    return stream.groupBy(*keys).agg(F.count("*").alias("n"))


def purchases_after_clicks(stream: DataFrame, other: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream join: each purchase of a user within a time after a click of theirs. Both sides
    carry watermarks, so state older than the interval is dropped."""
    a = stream.where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("who"), F.col("ts").alias("at")).withWatermark("at", "1 day")
    b = other.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", "ts").withWatermark("ts", "1 day")
    return a.join(b, F.expr(f"who = user_id and ts > at and ts <= at + interval {within}")).select("click", "purchase")


def running_means(stream: DataFrame) -> DataFrame:
    """Custom state of each user: events so far and the mean of their values. State is two numbers a key,
    whatever share of the rows a key holds."""

    def step(key, frames, state):
        n, total = state.get if state.exists else (0, 0.0)
        for f in frames:
            n, total = n + len(f), total + float(f["value"].sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "mean": [total / n]})

    return stream.select("user_id", "value").groupBy("user_id").applyInPandasWithState(step, "user_id bigint, n bigint, mean double", "n bigint, total double", "update", "NoTimeout")


class PatternTable:
    """A pattern table that a stream adds to. Every micro-batch writes the next version, old counts plus
    its own, under its batch number: a replayed batch starts again from the version before it and
    overwrites its own, so it counts once. The last two versions stay."""

    def __init__(self, spark: SparkSession, keys):
        self.spark, self.keys, self.path = spark, list(keys), scratch(spark, "patterns")

    def _version(self, batch: int) -> str:
        return f"{self.path}/v{batch}"

    def add(self, rows: DataFrame, batch: int) -> None:
        own = rows.groupBy(*self.keys).agg(F.count("*").alias("n"))
        if batch:
            own = merge_patterns(self.spark.read.schema(own.schema).parquet(self._version(batch - 1)), own)
        own.write.mode("overwrite").parquet(self._version(batch))
        if batch > 1:
            jvm = self.spark._jvm
            old = jvm.org.apache.hadoop.fs.Path(self._version(batch - 2))
            old.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(old, True)

    def drain(self, stream: DataFrame) -> DataFrame:
        """Adds all of an available-now stream; returns the counts."""
        last = [0]

        def each(rows, batch):
            self.add(rows, batch)
            last[0] = batch

        query = stream.writeStream.foreachBatch(each).option("checkpointLocation", f"{self.path}/log").trigger(availableNow=True).start()
        query.awaitTermination()
        return self.spark.read.parquet(self._version(last[0]))


def in_order(frames, tag: str = "files") -> DataFrame:
    """A stream that reads one frame a batch, in the given order."""
    spark, path = frames[0].sparkSession, scratch(frames[0].sparkSession, tag)
    for f in frames:
        f.coalesce(1).write.mode("append").parquet(path)
        time.sleep(0.02)  # file streams go by modification time
    return spark.readStream.schema(frames[0].schema).option("maxFilesPerTrigger", 1).parquet(path)


def rate_rows(spark: SparkSession, per_batch: int = 1000, batches: int = 2, patience: float = 60.0) -> DataFrame:
    """The first batches of a rate source, as a load generator gives them."""
    name = f"s_{uuid.uuid4().hex}"
    stream = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", per_batch).load()
    query = stream.writeStream.format("memory").queryName(name).outputMode("append").start()
    until = time.monotonic() + patience
    while time.monotonic() < until and (query.lastProgress is None or query.lastProgress["batchId"] < batches):
        time.sleep(0.05)
    query.stop()
    return spark.table(name).where(F.col("value") < per_batch * batches)
