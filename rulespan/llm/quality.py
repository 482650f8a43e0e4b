"""Quality classifier: naive Bayes scaled n-gram indicators and a linear hinge-loss model.

Features are indicators (present or not) of hashed n-grams of three kinds: byte 3-grams of the
text as it is; 1- to 3-grams of word shapes (case pattern, digits, trailing punctuation, and
whether the word repeats the one before); and word unigrams. Each is scaled by the logarithm of
the ratio of its smoothed shares in the two classes. The model is fitted by dual coordinate
descent on the hinge loss and its margin is mapped to 0..1 by a logistic curve fitted on the
training rows' margins from two-fold cross fitting.

Training uses at most `most_rows` labelled rows (a documented bound; those with the smallest
hash of doc_id, so the choice does not depend on partitioning) of at most `MOST_BYTES` in all; of
rows with one doc_id the smallest text is used. Every text is scored whole.
Null texts count as empty; an empty text gets the score of the bias alone. Labels that are null
or contradict each other within a doc_id are left out. Without labels of both classes every
score is the smoothed share of label 1. Empty tables give an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import persisted, release, sliced, small_batches, trim
from .wordhash import U, mixed, windows, words

BITS = 18
MOST_ROWS = 10_000
MOST_BYTES = 256 << 20
_HELD = "pmod(crc32(cast(cast(doc_id as string) as binary)), 5) = 0"


def _shapes(hashes, first, starts, stops, data) -> np.ndarray:
    """A small class for each word."""
    n = len(starts)
    code = np.zeros(n, np.int64)
    if not n:
        return code
    head, last = data[starts], data[stops - 1]
    upper = lambda x: (x >= 65) & (x <= 90)
    lower = lambda x: (x >= 97) & (x <= 122) | (x >= 128)
    sums = np.zeros(len(data) + 1, np.int32)
    count = lambda mask: (np.cumsum(mask, out=sums[1:]), sums[stops] - sums[starts])[1]
    size = stops - starts
    ups, lows = count(upper(data)), count(lower(data))
    digits = count((data >= 48) & (data <= 57))
    other = size - ups - lows - digits
    code = np.where(ups == 0, 0, np.where(lows == 0, 2, 1)) + 3 * (digits > 0) + 6 * np.minimum(other, 3)
    code = code * 256 + np.where(lower(last), 97, np.where(upper(last), 65, last))
    code = code * 3 + np.where(lower(head), 0, np.where(upper(head), 1, 2))
    same = np.zeros(n, bool)
    same[1:] = hashes[1:] == hashes[:-1]
    same[first[:-1][first[:-1] < n]] = False
    return code * 2 + same


def features(column, bits: int = BITS) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Of each kind of n-gram, all rows' feature numbers and where each row's begin and end."""
    hashes, first, starts, stops, data = words(column)
    edges = np.arange(len(first))
    out = []

    def add(numbers, rows):
        at = np.searchsorted(rows, edges)
        out.append((numbers, at[:-1], at[1:]))

    top = U(64 - bits)
    shape = mixed(_shapes(hashes, first, starts, stops, data).astype(U), 11)
    for k in (1, 2, 3):
        fp, _, rows = windows(shape, first, k)
        add((mixed(fp, 20 + k) >> top).astype(np.int32), rows)
    out.append(((mixed(hashes, 31) >> top).astype(np.int32), first[:-1], first[1:]))
    blob = column.cast(pa.large_binary()).fill_null(b"")
    ends = np.frombuffer(blob.buffers()[1], np.int64)[blob.offset : blob.offset + len(first)]
    ends = ends - ends[0]
    if len(data) > 2:
        d = data.astype(np.uint32)
        gram = d[:-2] << np.uint32(16) | d[1:-1] << np.uint32(8) | d[2:]
        out.append(((gram * np.uint32(2654435761) >> np.uint32(32 - bits)).astype(np.int32), ends[:-1], np.maximum(ends[1:] - 2, ends[:-1])))
    return out


def _rows(found) -> list[np.ndarray]:
    """Every row's feature numbers, of all kinds."""
    return [np.concatenate([numbers[a[i] : b[i]] for numbers, a, b in found]) for i in range(len(found[0][1]))]


@dataclass
class Model:
    weights: np.ndarray
    bias: float
    slope: float = 1.0
    shift: float = 0.0

    def margins(self, column) -> np.ndarray:
        rows = _rows(features(column))
        out = np.full(len(rows), self.bias)
        seen = np.zeros(len(self.weights), bool)
        for i, own in enumerate(rows):
            if len(own):
                seen[own] = True
                own = np.flatnonzero(seen) if len(own) > len(seen) // 16 else np.unique(own)
                seen[own] = False
                out[i] += self.weights[own].sum() / np.sqrt(len(own))
        return out

    def scores(self, column) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.margins(column) + self.shift, -40, 40)))


def _descent(rows, y, ratio, cost: float, epochs: int, seed: int = 0):
    """Dual coordinate descent, hinge loss, with the bias as a feature; rows are scaled to length 1."""
    w, bias, alpha = np.zeros(len(ratio)), 0.0, np.zeros(len(rows))
    # row i is ratio[rows[i]] * scale[i]; it is formed when visited, not kept
    scale = np.array([1 / np.sqrt(max(1, len(r))) for r in rows])
    norms = np.array([(ratio[r] ** 2).sum() for r in rows]) * scale**2 + 1
    upper = cost * np.where(y > 0, 1.0, max(1.0, (y > 0).sum() / max(1, (y < 0).sum())) ** 0.5)
    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        for i in rng.permutation(len(rows)):
            own = rows[i]
            value = ratio[own] * scale[i]
            gradient = y[i] * (w[own] @ value + bias) - 1
            new = min(max(alpha[i] - gradient / norms[i], 0.0), upper[i])
            if new != alpha[i]:
                step = (new - alpha[i]) * y[i]
                w[own] += step * value
                bias += step
                alpha[i] = new
    return w * ratio, bias


def fit(texts: list, labels: list, *args, **options) -> Model:
    """The model of `_fit`; what fitting took is given back, as the driver goes on with other work."""
    try:
        return _fit(texts, labels, *args, **options)
    finally:
        trim()


def _fit(texts: list, labels: list, bits: int = BITS, cost: float = 1.0, epochs: int = 8, smoothing: float = 1.0) -> Model:
    y = np.where(np.array(labels, int) == 1, 1, -1)
    share = ((y > 0).sum() + 1) / (len(y) + 2)
    if len(set(y.tolist())) < 2:
        return Model(np.zeros(1 << bits), float(np.log(share / (1 - share))))
    rows = []
    for at in range(0, len(texts), 256):
        rows += [np.unique(r) for r in _rows(features(pa.array(texts[at : at + 256], pa.large_string()), bits))]

    def trained(pick):
        counts = np.full((2, 1 << bits), smoothing)
        for i in pick:
            counts[int(y[i] > 0)][rows[i]] += 1
        ratio = np.log(counts[1] / counts[1].sum()) - np.log(counts[0] / counts[0].sum())
        return _descent([rows[i] for i in pick], y[pick], ratio, cost, epochs)

    margins = np.zeros(len(y))
    fold = np.arange(len(y)) % 2
    for f in (0, 1):
        w, b = trained(np.flatnonzero(fold != f))
        margins[fold == f] = [w[r].sum() / np.sqrt(max(1, len(r))) + b for r in (rows[i] for i in np.flatnonzero(fold == f))]
    weights, bias = trained(np.arange(len(y)))
    return Model(weights.astype(np.float32), float(bias), *_logistic(margins, y > 0))


def _logistic(x, t, steps: int = 50):
    """Slope and shift of the logistic curve of t on x, by Newton steps with a small ridge."""
    beta = np.array([1.0, 0.0])
    X = np.column_stack([x, np.ones(len(x))])
    t = np.where(t, 1 - 1 / (t.sum() + 2), 1 / ((~t).sum() + 2))
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(X @ beta, -40, 40)))
        h = X.T @ (X * (p * (1 - p))[:, None]) + 1e-6 * np.eye(2)
        step = np.linalg.solve(h, X.T @ (p - t) + 1e-6 * beta)
        beta -= step
        if np.abs(step).max() < 1e-9:
            break
    return float(max(beta[0], 1e-3)), float(beta[1])


def training_rows(docs: DataFrame, labels: DataFrame, most_rows: int = MOST_ROWS, most_bytes: int = MOST_BYTES) -> tuple[list, list]:
    """Texts and labels of the training folds, at most `most_rows` of `most_bytes` in all; the chosen ids
    are bounded and broadcast."""
    chosen = (
        labels.where(f"doc_id is not null and quality in (0, 1) and not {_HELD}")
        .groupBy("doc_id")
        .agg(F.min("quality").alias("quality"), F.max("quality").alias("other"))
        .where("quality = other")
        .select("doc_id", "quality")
        .orderBy(F.xxhash64("doc_id"), "doc_id")
        .limit(most_rows)
    )
    met = persisted(docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("doc_id", F.coalesce("text", F.lit("")).alias("text"), "quality"), "labelled")
    so_far = F.sum("size").over(Window.orderBy(F.xxhash64("doc_id"), "doc_id").rowsBetween(Window.unboundedPreceding, 0))  # at most most_rows rows
    one = met.groupBy("doc_id", "quality").agg(F.min("text").alias("text"))
    fits = one.select("doc_id", F.octet_length("text").cast("bigint").alias("size")).withColumn("so_far", so_far).where(F.col("so_far") <= most_bytes).select("doc_id")
    rows = one.join(F.broadcast(fits), "doc_id").toArrow().sort_by("doc_id")
    release(met)
    return rows.column("text").to_pylist(), rows.column("quality").to_pylist()


def quality_scores(docs: DataFrame, model: Model, threshold: float = 0.3, keep: bool = False) -> DataFrame:
    """doc_id, score and predicted for every row; with `keep` the accepted rows of docs themselves."""
    kept = docs.sparkSession.sparkContext.broadcast(model)
    small_batches(docs.sparkSession)

    def run(batches):
        for part in sliced(batches, "text"):
            s = kept.value.scores(part.column("text"))
            if keep:
                yield part.filter(pa.array(s >= threshold))
            else:
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(s), pa.array((s >= threshold).astype(np.int32))], ["doc_id", "score", "predicted"])

    if keep:
        return docs.mapInArrow(run, docs.schema)
    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, score double, predicted int")


def op10_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = fit(*training_rows(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    return quality_scores(docs, model).select("doc_id", F.expr(_HELD).alias("held_out"), "score", "predicted")
