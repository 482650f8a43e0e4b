"""Benchmark decontamination by size-partitioned MinHash containment search, native SQL functions only.

Texts are lowercased and split into runs of letters and digits; the sets compared are the hashes
of five consecutive words. A short item inside a long document has a tiny Jaccard similarity, so
documents are partitioned by the size of their set (powers of four), and each class has its own
one-permutation MinHash: as many bins as its largest document has shingles, times a factor chosen
from the smallest item so that an item contained to `threshold` is missed with probability under
`miss`. A bin's smallest hash is the sketch value. Items are sketched once for every class. A
document that shares a sketch value with an item is a candidate; it is verified by the exact share
of the item's shingles that it holds. Sketches are built inside a row, so documents are never
shuffled. Items are broadcast in blocks of bounded size (`block_rows` sketch values).

Null texts and texts under five words have no shingle and match nothing. Repeated rows repeat no
result: one row for each (doc_id, item_id). Empty tables give an empty result. Columns other than
the ids and texts are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

K = 5
THRESHOLD = 0.8
MISS = 1e-3
CLASSES = 16
BROADCAST_ROWS = 1_000_000  # sketch values of items, about 16 MB with their sets


def _shingles(text: Column, k: int) -> tuple[Column, Column]:
    tokens = F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), "")
    w = F.col("_words")
    hashed = F.transform(F.sequence(F.lit(0), F.size(w) - k), lambda i: F.xxhash64(*(F.get(w, i + j) for j in range(k))))
    return tokens, F.when(F.size(w) >= k, hashed).otherwise(F.array().cast("array<bigint>"))


def _sets(df: DataFrame, id_column: str, k: int) -> DataFrame:
    """id and the sorted set of shingle hashes."""
    tokens, hashed = _shingles(F.col("text"), k)
    return df.select(id_column, tokens.alias("_words")).select(id_column, hashed.alias("_all")).select(id_column, F.sort_array(F.array_distinct("_all")).alias("shingles"))


def _sketch(shingles: Column, bits: Column) -> Column:
    """The smallest hash of each bin; bins are the top bits of a sorted set."""
    bin_of = lambda x: F.call_function("shiftright", x, (F.lit(64) - bits).cast("int"))
    return F.filter(shingles, lambda x, i: (i == 0) | (bin_of(x) != bin_of(F.get(shingles, F.greatest(i - 1, F.lit(0))))))


def spare_bits(smallest: int, threshold: float = THRESHOLD, miss: float = MISS) -> int:
    """Bins for each shingle, as a power of two: a shared shingle is the smallest of its bin with
    probability (1 - exp(-x)) / x at x shingles a bin, and all shared ones fail together with `miss`."""
    single = 1 - miss ** (1 / max(1, math.ceil(threshold * smallest)))
    bits = 0
    while (1 - math.exp(-(2.0**-bits))) / 2.0**-bits < single:
        bits += 1
    return bits


def contained_items(docs: DataFrame, items: DataFrame, k: int = K, threshold: float = THRESHOLD, miss: float = MISS, broadcast_rows: int = BROADCAST_ROWS) -> DataFrame:
    """doc_id, item_id, n_shared, n_item and containment of every item held by a document."""
    sets = _sets(items.where("item_id is not null"), "item_id", k).where(F.size("shingles") > 0)
    smallest, total = sets.agg(F.min(F.size("shingles")), F.sum(F.size("shingles"))).first()
    spare = spare_bits(smallest or 1, threshold, miss)
    small = (total or 0) * (CLASSES + 1) <= broadcast_rows
    near = F.broadcast if small else (lambda df: df)
    size_class = F.ceil(F.log2(F.size("shingles").cast("double")) / 2).cast("int")
    bits = lambda c: F.least(2 * c + spare, F.lit(62))
    own = _sets(docs.where("doc_id is not null"), "doc_id", k)
    held = own.withColumn("size_class", F.greatest(size_class, F.lit(0)))
    held = held.select("doc_id", *(["shingles"] if small else []), "size_class", F.explode_outer(_sketch(F.col("shingles"), bits(F.col("size_class")))).alias("value"))
    sketched = sets.select("item_id", "shingles", F.explode(F.sequence(F.lit(0), F.lit(CLASSES))).alias("size_class")).select(
        "item_id", "size_class", F.explode(_sketch(F.col("shingles"), bits(F.col("size_class")))).alias("value")
    )
    met = held.join(near(sketched), ["size_class", "value"])
    if not small:
        met = met.select("doc_id", "item_id").distinct().join(own, "doc_id")
    whole = sets.select("item_id", F.col("shingles").alias("item_shingles"))
    found = (
        met.join(near(whole), "item_id")
        .select("doc_id", "item_id", F.size(F.array_intersect("shingles", "item_shingles")).cast("bigint").alias("n_shared"), F.size("item_shingles").cast("bigint").alias("n_item"))
        .where(F.col("n_shared") >= threshold * F.col("n_item"))
    )
    return found.groupBy("doc_id", "item_id").agg(F.max("n_shared").alias("n_shared"), F.max("n_item").alias("n_item")).withColumn("containment", F.round(F.col("n_shared") / F.col("n_item"), 6))


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contained_items(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


#: The exact containment of every pair that shares a shingle.
OP2_SQL = r"""
with w as (select doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '') as t from documents),
ws as (select distinct doc_id, unnest(list_transform(range(1, len(t) - 3), lambda i: array_to_string(t[i:i+4], ' '))) as s from w where len(t) >= 5),
b as (select item_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '') as t from benchmark),
bs as (select distinct item_id, unnest(list_transform(range(1, len(t) - 3), lambda i: array_to_string(t[i:i+4], ' '))) as s from b where len(t) >= 5),
q as (select item_id, count(*) as n_item from bs group by item_id),
m as (select doc_id, item_id, count(*) as n_shared from ws join bs using (s) group by doc_id, item_id)
select doc_id, item_id, n_shared, n_item, round(n_shared / n_item, 6) as containment from m join q using (item_id) where n_shared >= 0.8 * n_item
"""
