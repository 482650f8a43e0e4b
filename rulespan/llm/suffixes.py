"""Passages that repeat across documents, by sparse suffix arrays.

Of every 32 consecutive 8-word k-mers at least the one with the smallest hash is kept: suffixes
starting at such minimisers form the sparse suffix array. A passage of 50 words common to two
documents keeps the same minimiser in both, with at least 19 of its words to the right. So:

1. suffixes are grouped by the hash of their first 19 words; groups within one document go;
2. the remaining ones fetch their context, 31 words to the left and 50 to the right, which holds
   every 50-word passage around this minimiser; documents and requests meet by part;
3. contexts are sorted by group and by their words to the right, as the suffix array is; each is
   compared with its neighbours of other documents in this order and in the order of the words to
   the left, the common run is extended both ways, and runs of 50 words and more are reported;
4. a document may share 50 words with another that is nearest in neither order. So the windows of 50
   words that neighbours left open are matched by hash: each belongs to the one minimiser that its
   own words choose, hence meets its copies in the same group.

Groups over `chunk` suffixes are dealt by document into subgroups and walked in bounded chunks, so
no group is held whole. What a chunk leaves open, and one row for each window it settled, is matched
across the chunks of the group by one more shuffle; equal windows were folded before it.

Longer passages come out as the union of the runs of their minimisers. Words as in substring
dedup; null texts have none. Repeats within one document are not reported. Rows with the same
doc_id are one document if their texts agree. Empty tables give an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import on_cogroup, persisted, pieces, release, sliced, small_batches
from .substring import _packed, _part
from .wordhash import U, mixed, windows, words

LEAST = 50
K = 8
SPAN = 32
CHUNK = 4096
REACH = 1 << 15  # two offsets in one number


def minimisers(fp: np.ndarray, rows: np.ndarray, span: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Places of the smallest hash (the leftmost of equal ones) of any `span` neighbours of one row,
    and how far before each place the first and the last of these neighbourhoods begin."""
    n = len(fp) - span + 1
    if n <= 0:
        return (np.zeros(0, np.int64),) * 3
    at = np.arange(len(fp))
    best, size = at.copy(), 1
    while size < span:  # smallest of `size` neighbours, doubling
        step = min(size, span - size)
        a, b = best[: len(best) - step], best[step:]
        best = np.where(fp[b] < fp[a], b, a)
        size += step
    begin = np.flatnonzero(rows[:n] == rows[span - 1 :])
    place, first, count = np.unique(best[begin], return_index=True, return_counts=True)
    return place, place - begin[first], place - begin[first + count - 1]


def _suffixes(least: int, k: int, span: int, parts: int):
    def run(batches):
        for piece in sliced(batches, "text"):
            ids = piece.column("doc_id").to_numpy()
            hashes, first, *_ = words(piece.column("text"))
            fp, _, rows = windows(hashes, first, k)
            at, far, near = minimisers(mixed(fp, 5), rows, span)
            start = (first[rows] + np.arange(len(rows)) - np.searchsorted(rows, rows))[at] if len(at) else at
            right = least - span + 1
            full, place, row = windows(hashes, first, right)
            where = np.searchsorted(place, start)
            ok = (where < len(place)) & (place[np.minimum(where, max(len(place) - 1, 0))] == start) if len(place) else np.zeros(len(start), bool)
            start, where, reach = start[ok], where[ok], (near[ok] * REACH + far[ok]).astype(np.int32)
            own = row[where] if len(where) else where
            doc = ids[own]
            yield pa.RecordBatch.from_arrays([pa.array(full[where].view(np.int64)), pa.array(doc, pa.int64()), pa.array((start - first[own]).astype(np.int32)), pa.array(_part(doc, parts)), pa.array(reach)], ["key", "doc_id", "place", "part", "reach"])

    return run


_CONTEXT = pa.schema({"key": pa.int64(), "right": pa.binary(), "left": pa.binary(), "doc_id": pa.int64(), "place": pa.int32(), "reach": pa.int32(), "salt": pa.int32()})
_RUNS = pa.schema({"doc_id": pa.int64(), "start_word": pa.int64(), "end_word": pa.int64(), "other": pa.int64(), "key": pa.int64(), "window": pa.int64()})


def _contexts(least: int, span: int):
    def run(key, left, right):
        wanted: dict[int, dict] = {}  # of rows with one doc_id and text, once
        for b in right:
            for d, *rest in zip(*(b.column(c).to_pylist() for c in ("doc_id", "place", "key", "reach", "salt"))):
                wanted.setdefault(d, {})[tuple(rest)] = None
        for b in left:
            for blob in b.column("rows").to_pylist():
                raw = pa.decompress(blob[8:], int.from_bytes(blob[:8], "little"), codec="zstd")
                for rows in pa.ipc.open_stream(raw):
                    hashes, first, *_ = words(rows.column("text"))
                    small = (hashes >> np.uint64(32)).astype(">u4")
                    out = []
                    for i, d in enumerate(rows.column("doc_id").to_pylist()):
                        own = small[first[i] : first[i + 1]]
                        for p, h, reach, salt in wanted.get(d, ()):
                            out.append((h, own[p : p + least].tobytes(), own[max(0, p - span + 1) : p][::-1].tobytes(), d, p, reach, salt))
                    cols = list(zip(*out)) or [()] * len(_CONTEXT)
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _CONTEXT)], schema=_CONTEXT)

    return run


def _grid(blobs, width: int) -> np.ndarray:
    """Rows of 32-bit words; missing ones get numbers that equal nothing in another row."""
    out = np.zeros((len(blobs), width), np.int64)
    out[:] = -1 - np.arange(len(blobs))[:, None]
    for i, b in enumerate(blobs):
        own = np.frombuffer(b, ">u4")
        out[i, : len(own)] = own
    return out


def _common(grid: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    same = grid[a] == grid[b]
    return np.where(same.all(axis=1), grid.shape[1], np.argmin(same, axis=1))


def _open_windows(right, left, sizes, reach, seen, least: int):
    """(row, words before the minimiser, hash) of every window of `least` words that belongs to a row's
    minimiser, and whether neighbours settled it."""
    span = left.shape[1] + 1
    line = np.concatenate([left[:, ::-1], right], axis=1).astype(U)
    acc = np.zeros((len(line), span), U)
    for j in range(least):
        acc *= U(0xF1357AEA2E62A9C5)
        acc += line[:, j : j + span]
    before = np.arange(span - 1, -1, -1)
    own = (before <= sizes[:, :1]) & (least - before <= sizes[:, 1:]) & (before >= (reach // REACH)[:, None]) & (before <= (reach % REACH)[:, None])
    row, at = np.nonzero(own)
    return row, before[at], mixed(acc[row, at] + before[at].astype(U) * U(0xC2B2AE3D27D4EB4F)), seen[row, before[at]]


def _neighbours(least: int, span: int, chunk: int):
    def table(*cols):
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) if c is not None else pa.nulls(len(cols[0]), f.type) for c, f in zip(cols, _RUNS)], schema=_RUNS)

    def compared(rows):
        key, right, left, doc, place, reach, salt = zip(*rows)
        key, doc, place, reach, salt = map(np.array, (key, doc, place, reach, salt))
        sizes = np.array([(len(a) // 4, len(b) // 4) for a, b in zip(left, right)])
        right, left = _grid(right, least), _grid(left, span - 1)
        n, before = len(key), np.arange(span)
        group = np.cumsum(np.append(True, (key[1:] != key[:-1]) | (salt[1:] != salt[:-1])))
        seen = np.zeros((n, span), bool)
        by_left = np.lexsort((*left.T[::-1], group))
        for order in (np.arange(n), by_left):
            d, g = doc[order], group[order]
            fresh = np.append(True, (d[1:] != d[:-1]) | (g[1:] != g[:-1]))
            run_start, run_of = np.flatnonzero(fresh), np.cumsum(fresh) - 1
            for near in (run_start[run_of] - 1, np.append(run_start, n)[run_of + 1]):
                ok = np.flatnonzero((near >= 0) & (near < n))
                ok = ok[g[near[ok]] == g[ok]]
                a, b = order[ok], order[near[ok]]
                ahead, back = _common(right, a, b), _common(left, a, b)
                seen[a] |= (before <= back[:, None]) & (least - before <= ahead[:, None])
                good = ahead + back >= least
                for x, y in ((a, b), (b, a)):
                    yield table(doc[x][good], (place[x] - back)[good], (place[x] + ahead)[good], doc[y][good], None, None)
        row, at, window, settled = _open_windows(right, left, sizes, reach, seen, least)
        order = np.lexsort((doc[row], window, group[row]))
        row, at, window, settled = row[order], at[order], window[order], settled[order]
        own, start = doc[row], place[row] - at
        fresh = np.append(True, (window[1:] != window[:-1]) | (group[row[1:]] != group[row[:-1]])) if len(row) else np.zeros(0, bool)
        first, of = np.flatnonzero(fresh), np.cumsum(fresh) - 1
        last = np.append(first[1:], len(row)) - 1 if len(first) else first
        low, high = own[first], own[last]
        met = low[of] < high[of]
        more = met & ~settled
        yield table(own[more], start[more], start[more] + least, np.where(own == low[of], high[of], low[of])[more], None, None)
        split = salt[row] > 0
        alone, one = split & ~met, first[(split & met)[first]]
        yield table(own[alone], start[alone], start[alone] + least, own[alone], key[row[alone]], window[alone].view(np.int64))
        yield table(own[one], None, None, high[of[one]], key[row[one]], window[one].view(np.int64))

    def run(batches):
        held = []
        same = lambda a, b: a[0] == b[0] and a[-1] == b[-1]
        for b in batches:
            held += list(zip(*(b.column(c).to_pylist() for c in _CONTEXT.names)))
            while len(held) > chunk:
                # a group that fills the chunk is a split one: its parts meet in the last shuffle
                cut = next((i for i in range(chunk, 0, -1) if not same(held[i], held[i - 1])), chunk)
                yield from compared(held[:cut])
                held = held[cut:]
        if held:
            yield from compared(held)

    return run


def repeated_passages(docs: DataFrame, least: int = LEAST, k: int = K, span: int = SPAN, chunk: int = CHUNK) -> DataFrame:
    """doc_id, start_word, end_word (exclusive), n_words and first_doc (smallest of the other
    documents met) of every passage of at least `least` words that another document holds too."""
    if span + k - 1 > least:
        raise ValueError("a window of `least` words must hold `span` k-mers")
    small_batches(docs.sparkSession)
    parts = pieces(docs, 8 << 20, 8, 1 << 24)
    texts = docs.select("doc_id", "text").where("doc_id is not null")
    # written, as it is read twice: to count the groups and to deal their suffixes
    found = persisted(texts.mapInArrow(_suffixes(least, k, span, parts), "key bigint, doc_id bigint, place int, part int, reach int"), "suffixes")
    groups = found.groupBy("key").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high"), F.count("*").alias("n")).where("low < high")
    # written, and no aggregation follows its join: so AQE may split the tasks of a key with many suffixes
    shared = persisted(groups.select("key", F.ceil(F.col("n") / chunk).alias("shares")), "groups")
    dealt = F.when(F.col("shares") > 1, F.pmod(F.xxhash64("doc_id"), "shares") + 1).otherwise(0).cast("int")
    wanted = found.join(shared, "key").withColumn("salt", dealt).drop("shares")
    rows = texts.mapInArrow(_packed(parts), "part int, rows binary")
    contexts = rows.groupBy("part").cogroup(wanted.groupBy("part")).applyInArrow(on_cogroup(_contexts(least, span), _CONTEXT), "key bigint, right binary, left binary, doc_id bigint, place int, reach int, salt int")
    ordered = contexts.repartition("key", "salt").sortWithinPartitions("key", "salt", "right", "left", "doc_id", "place")
    met = persisted(ordered.mapInArrow(_neighbours(least, span, chunk), "doc_id bigint, start_word bigint, end_word bigint, other bigint, key bigint, window bigint"), "runs")
    release(found, shared)
    equal = Window.partitionBy("key", "window")
    across = met.where("window is not null").withColumns({"low": F.min("doc_id").over(equal), "high": F.max("other").over(equal)}).where("low < high and start_word is not null")
    across = across.select("doc_id", "start_word", "end_word", F.when(F.col("low") < F.col("doc_id"), F.col("low")).otherwise(F.col("high")).alias("other"))
    runs = met.where("window is null").select(across.columns).unionByName(across)
    runs = runs.groupBy("doc_id", "start_word", "end_word").agg(F.min("other").alias("other"))
    by = Window.partitionBy("doc_id").orderBy("start_word", "end_word")
    reach = F.max("end_word").over(by.rowsBetween(Window.unboundedPreceding, -1))
    islands = runs.withColumn("fresh", F.when(reach.isNull() | (F.col("start_word") > reach), 1).otherwise(0)).withColumn("island", F.sum("fresh").over(by))
    merged = islands.groupBy("doc_id", "island").agg(F.min("start_word").alias("start_word"), F.max("end_word").alias("end_word"), F.min("other").alias("first_doc"))
    return merged.select("doc_id", "start_word", "end_word", (F.col("end_word") - F.col("start_word")).alias("n_words"), "first_doc")


def op4_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_passages(spark.read.parquet(f"{sf_dir}/documents.parquet"))
