"""Approximate nearest neighbours by collision counting over sorted projections.

Each of `projections` random directions gives one sorted array of (projection, vector). A query
opens a window around its own projection in every array; virtual rehashing widens all windows by
the factor `widen` from one round to the next, without new hash tables, and counts only the places
that the wider windows add. A vector that has collided in `threshold` of the arrays is verified by
its inner product. Among vectors at distance s, a window of half-width h holds one with probability
p = P(|N(0, 1)| < h / s). A query stops as soon as p for its worst wanted neighbour so far lies
`sure` standard deviations of a collision count above the threshold: nearer vectors have then been
found. So the work follows the data: little among clustered vectors, most of a block where all
vectors are about equally far (isotropic ones in many dimensions, where no index can do with less).

Largest inner product becomes nearest distance by one added component, sqrt(M^2 - |v|^2) for the
stored vectors and 0 for queries, M being the largest norm of the table. Vectors of one length
(components) are searched by queries of that length. Distinct vectors are dealt into blocks of
bounded size by a hash, queries into blocks too; every pair of blocks is one group, so both sides of
a group are bounded, and the best of all blocks are merged. With n vectors and q queries the shuffle
carries n q / QUERIES + n q / BLOCK vectors.

Equal vectors are stored once with their smallest top + 1 ids, which is all that a result can hold;
ids with equal vectors have equal scores to the last bit, as a score is summed in the order of the
components. Ties go to the smaller vec_id. Vectors that are null or zero, or hold null or non-finite
components, take no part. Repeated rows of one vec_id count once (the smallest by components). With
fewer candidates than `top` all are returned. Empty tables give an empty result; other columns are
ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import on_cogroup, persisted

BLOCK = 16_384
QUERIES = 2_048
_FOUND = pa.schema({"query_id": pa.int64(), "vec_id": pa.int64(), "score": pa.float64()})


def usable(vectors: DataFrame) -> DataFrame:
    """vec_id and double components of the vectors that take part."""
    e = F.col("embedding")
    finite = F.forall(e, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    good = vectors.where(F.col("vec_id").isNotNull() & e.isNotNull() & (F.size(e) > 0)).where(finite & F.exists(e, lambda x: x != 0))
    return good.groupBy("vec_id").agg(F.min(e.cast("array<double>")).alias("v"))


def inner_products(vectors: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Row by row, each summed in the same order wherever the row stands."""
    return (vectors * v).sum(axis=1)


class ProjectionIndex:
    """Sorted projection arrays of one block, one after the other in one ascending array: each is shifted
    beyond the one before, so one search finds the places of many values."""

    def __init__(self, vectors: np.ndarray, largest: float, projections: int, seed: int = 7):
        rng = np.random.default_rng(seed)
        n, m = len(vectors), projections
        self.axes = rng.standard_normal((vectors.shape[1] + 1, m))
        self.vectors, self.rough, self.largest = vectors, (vectors / (largest or 1.0)).astype(np.float32), largest
        extra = np.sqrt(np.maximum(largest**2 - (vectors**2).sum(axis=1), 0))
        values = np.ascontiguousarray((vectors @ self.axes[:-1] + extra[:, None] * self.axes[-1]).T)
        self.order = np.argsort(values, axis=1, kind="stable").astype(np.int32)
        self.rank = np.empty((m, n), np.uint16)  # place of each vector in each array
        np.put_along_axis(self.rank, self.order, np.arange(n, dtype=np.uint16)[None, :], axis=1)
        self.past, self.inside = np.empty_like(self.rank), np.empty(self.rank.shape, bool)
        self.spread = float(values.std()) if n else 0.0
        self.reach = float(np.abs(values).max(initial=0.0)) + 1
        self.shift, self.starts = 4 * self.reach * np.arange(m), n * np.arange(m)
        self.flat = (np.take_along_axis(values, self.order, axis=1) + self.shift[:, None]).ravel()
        self.half = 0.5 * self.spread or 1.0  # where searches begin; follows the ones before
        self.n_verified = 0

    def _places(self, values: np.ndarray, side: str) -> np.ndarray:
        inside = np.clip(values, -2 * self.reach, 2 * self.reach) + self.shift
        return np.searchsorted(self.flat, inside, side) - self.starts

    def _collisions(self, counts, low, high, a, b):
        """Counts after windows have grown from [low, high) to [a, b): what was added, or, once that is much
        of the block, by comparing places."""
        n, m = self.rank.shape[1], len(self.rank)
        if int((b - a).sum() - (high - low).sum()) * 8 < n * m:
            added = [self.order[j, x:y] for j in range(m) for x, y in ((a[j], low[j]), (high[j], b[j])) if x < y]
            return counts + np.bincount(np.concatenate(added), minlength=n).astype(np.uint8) if added else counts
        # before the start of a window the difference wraps around
        np.subtract(self.rank, a.astype(np.uint16)[:, None], out=self.past)
        np.less(self.past, np.minimum(b - a, 65_535).astype(np.uint16)[:, None], out=self.inside)
        return np.add.reduce(self.inside.view(np.uint8), axis=0, dtype=np.uint8)

    def search(self, queries: np.ndarray, wanted: int, threshold: float, widen: float, sure: float):
        """For each query the places of the verified vectors that can be among the nearest `wanted`."""
        n, m = len(self.vectors), len(self.rank)
        need, centres = max(1, math.ceil(threshold * m)), queries @ self.axes[:-1]
        slack = 3e-7 * queries.shape[1]  # rounding of the rough scores: cosines times a share of the largest norm
        self.n_verified = 0
        for v, centre in zip(queries, centres):
            norm = float(np.sqrt((v * v).sum()))
            rough, half, counts = (v / norm).astype(np.float32), self.half, np.zeros(n, np.uint8)
            low = high = self._places(centre, "left")
            found, scores, seen = np.zeros(0, np.int64), np.zeros(0, np.float32), np.zeros(n, bool)
            rounds, whole = 0, None
            while True:
                a, b = self._places(centre - half, "left"), self._places(centre + half, "right")
                counts = self._collisions(counts, low, high, a, b)
                low, high, rounds = a, b, rounds + 1
                fresh = np.flatnonzero((counts >= need) & ~seen)
                seen[fresh] = True
                if whole is None and len(fresh) * 8 > n:
                    whole = self.rough @ rough  # one pass over the block is cheaper than picking much of it
                found, scores = np.concatenate([found, fresh]), np.concatenate([scores, self.rough[fresh] @ rough if whole is None else whole[fresh]])
                if len(found) == n or (low == 0).all() and (high == n).all():
                    break
                if len(found) >= wanted:
                    worst = float(np.partition(scores, -wanted)[-wanted])
                    distance = math.sqrt(max(self.largest**2 + norm**2 - 2 * norm * self.largest * worst, 1e-300))
                    p = math.erf(half / distance / math.sqrt(2))
                    if p - threshold >= sure * math.sqrt(p * (1 - p) / m):
                        break
                half *= widen
            self.half = half / widen if rounds > 1 else half / widen**2  # one or two rounds for alike queries
            self.n_verified += len(found)
            if len(found) > wanted:
                found = found[scores >= np.partition(scores, -wanted)[-wanted] - 2 * slack]
            yield found


def _matrix(batches, column: str):
    ids, rows = [], []
    for b in batches:
        if b.num_rows:
            ids += b.column(column).to_pylist()
            rows.append(b.column("v").flatten().to_numpy().reshape(b.num_rows, -1))
    return ids, np.concatenate(rows) if rows else np.zeros((0, 1))


def _searched(top: int, largest: float, projections: int, threshold: float, widen: float, sure: float):
    def run(key, left, right):
        ids, vectors = _matrix(left, "ids")
        query_ids, queries = _matrix(right, "query_id")
        if not ids or not query_ids:
            return
        order = np.argsort([own[0] for own in ids], kind="stable")
        ids, vectors = [ids[i] for i in order], vectors[order]
        index = ProjectionIndex(vectors, largest, projections)
        out = []
        for q, v, found in zip(query_ids, queries, index.search(queries, top + 1, threshold, widen, sure)):
            score = inner_products(vectors[found], v)
            own = sorted((-s, i) for s, f in zip(score.tolist(), found.tolist()) for i in ids[f] if i != q)[:top]
            out += [(q, i, -s) for s, i in own]
        cols = list(zip(*out)) or [(), (), ()]
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _FOUND)], schema=_FOUND)

    return run


def nearest(base: DataFrame, queries: DataFrame, top: int = 20, block: int = BLOCK, query_block: int = QUERIES, projections: int = 40, threshold: float = 0.72, widen: float = 1.2, sure: float = 1.1) -> DataFrame:
    """query_id, rank, vec_id and score; base has vec_id and v, queries query_id and v."""
    if projections > 255 or block > 65_000:
        raise ValueError("collision counts are 8-bit and places 16-bit numbers")
    same = Window.partitionBy("v").orderBy("vec_id")
    stored = base.select("vec_id", "v").withColumn("nth", F.row_number().over(same)).where(F.col("nth") <= top + 1)
    stored = persisted(stored.groupBy("v").agg(F.sort_array(F.collect_list("vec_id")).alias("ids")), "vectors")
    asked = persisted(queries.select("query_id", "v"), "queries")
    n, largest = stored.agg(F.count("*"), F.max(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x))).first()
    blocks, query_blocks = max(1, -(-n // block)), max(1, -(-asked.count() // query_block))
    every = lambda many: F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(many - 1).cast("bigint")))
    of = lambda key, many: F.pmod(F.xxhash64(key), F.lit(many).cast("bigint"))
    left = stored.select("ids", "v", F.size("v").alias("length"), of(F.col("ids")[0], blocks).alias("block"), every(query_blocks).alias("query_block"))
    right = asked.select("query_id", "v", F.size("v").alias("length"), of("query_id", query_blocks).alias("query_block"), every(blocks).alias("block"))
    run = _searched(top, float(largest or 0) ** 0.5, projections, threshold, widen, sure)
    key = ("length", "block", "query_block")
    found = left.groupBy(*key).cogroup(right.groupBy(*key)).applyInArrow(on_cogroup(run, _FOUND), "query_id bigint, vec_id bigint, score double")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= top).select("query_id", "rank", "vec_id", "score")


def op5_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = usable(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
    return nearest(vectors, vectors.where("vec_id % 20 = 0").withColumnRenamed("vec_id", "query_id"))
