"""Substring dedup on a log-structured fingerprint index.

Every window of `width` (13) consecutive words is represented by the smallest hash among the
7-word windows inside it, so equal windows have equal representatives and a text needs about one
for each four words. The index is a list of immutable runs, Parquet folders with one row per
bucket: the sorted representatives of one or more batches, each with a document that holds it.

1. `fold`: a batch's representatives are dealt by bucket and merge-joined with the runs of that
   bucket and with each other. Documents that share one are candidates for it; new representatives
   become the next run, and `fanout` runs are compacted into one.
2. `repeats`: the windows of candidates are verified. Each is digested from its bytes (BLAKE2b, 128
   bits, words joined by one space); a window is a repeat if a smaller doc_id has the same digest.
   Word hashes only choose candidates, so words that collide in them are never removed for it.
3. Words covered by a repeat are dropped.

Hot windows: a map task sends one entry for each representative and buffer of windows, and settles
the other documents of the buffer itself; likewise one document for each digest and part. So a
window held by n documents puts n / (documents in a buffer) entries into its bucket.

Null text: no words. A document with fewer than `width` words has no window and keeps all.
Repeated windows within one document are no repeats. Rows of one doc_id count as one document.
Empty input gives an empty result. Extra columns are ignored by `dedup_words`.
"""

from __future__ import annotations

import hashlib
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from .common import on_cogroup, on_group, persisted, pieces, sliced, small_batches
from .wordhash import U, mixed, windows, words

WIDTH = 13
KEY_BYTES = 6
SHARES = (1, 1, 6)  # of the doc_id range, for the batches of one table: two runs, compacted, then the rest
_ENTRIES = "bucket int, docs binary, keys binary, run boolean"
_FOUND = "bucket int, keys binary, docs binary, part int"
_RUN = pa.schema({"bucket": pa.int32(), "docs": pa.binary(), "keys": pa.binary()})
_DIGESTS = pa.schema({"bucket": pa.int32(), "digests": pa.binary(), "docs": pa.binary(), "places": pa.binary()})
_DIGESTS_DDL = "bucket int, digests binary, docs binary, places binary"
_REPEATS = pa.schema({"part": pa.int32(), "docs": pa.binary(), "places": pa.binary()})
_REPEATS_DDL = "part int, docs binary, places binary"
_KEPT = pa.schema({"doc_id": pa.int64(), "n_words": pa.int64(), "n_removed": pa.int64(), "kept": pa.string()})
_KEPT_DDL = "doc_id bigint, n_words bigint, n_removed bigint, kept string"


def _pack(keys: np.ndarray) -> bytes:
    return keys.view(np.uint8).reshape(-1, 8)[:, :KEY_BYTES].tobytes()


def _unpack(blob: bytes) -> np.ndarray:
    out = np.zeros((len(blob) // KEY_BYTES, 8), np.uint8)
    out[:, :KEY_BYTES] = np.frombuffer(blob, np.uint8).reshape(-1, KEY_BYTES)
    return out.view(U).ravel()


def _pack_ids(ids: np.ndarray) -> bytes:
    """Differences by byte plane: nearby ids leave planes of zeros for the shuffle's compression."""
    return np.diff(ids, prepend=0).astype(np.int64).view(np.uint8).reshape(-1, 8).T.tobytes()


def _unpack_ids(blob: bytes) -> np.ndarray:
    return np.cumsum(np.ascontiguousarray(np.frombuffer(blob, np.uint8).reshape(8, -1).T).view(np.int64).ravel())


def _pack_run(numbers: np.ndarray) -> bytes:
    """Differences, byte plane by byte plane, compressed."""
    planes = np.diff(numbers.view(U), prepend=U(0)).view(np.uint8).reshape(-1, 8).T
    return pa.compress(planes.tobytes(), codec="zstd", asbytes=True) + len(numbers).to_bytes(8, "little")


def _unpack_run(blob: bytes) -> np.ndarray:
    n = int.from_bytes(blob[-8:], "little")
    if not n:
        return np.zeros(0, U)
    planes = np.frombuffer(pa.decompress(blob[:-8], 8 * n, codec="zstd"), np.uint8).reshape(8, n)
    return np.cumsum(np.ascontiguousarray(planes.T).view(U).ravel(), dtype=U)


def _starts(*columns) -> np.ndarray:
    """Places where any of the columns changes, and the end."""
    n = len(columns[0])
    new = np.ones(n, bool)
    if n:
        new[1:] = False
        for c in columns:
            new[1:] |= c[1:] != c[:-1]
    return np.append(np.flatnonzero(new), n)


def _representatives(hashes, first, width: int):
    """(hash, word place, row) of every window: the smallest of its inner windows' hashes, mixed anew."""
    inner = (width + 1) // 2
    fp, place, rows = windows(hashes, first, inner)
    span = width - inner + 1
    n = len(fp) - span + 1
    if n <= 0:
        return np.zeros(0, U), np.zeros(0, np.int64), np.zeros(0, np.int64)
    low = fp[:n].copy()
    for j in range(1, span):
        np.minimum(low, fp[j : j + n], out=low)
    good = np.flatnonzero(rows[:n] == rows[span - 1 :])
    return mixed(low[good], 7), place[good], rows[good]


def _dealt(fp: np.ndarray, buckets: int):
    """Bucket (top bits) and stored key (low bytes)."""
    bucket = (fp >> U(64 - buckets.bit_length() + 1)).astype(np.int32) if buckets > 1 else np.zeros(len(fp), np.int32)
    return bucket, fp & U((1 << 8 * KEY_BYTES) - 1)


def _part(ids: np.ndarray, parts: int) -> np.ndarray:
    return (mixed(np.asarray(ids, np.int64).view(U), 3) % U(parts)).astype(np.int32)


def _emit(width: int, buckets: int, parts: int, flush: int = 1 << 20):
    """Map side: entries by bucket in document order. Documents that share a representative within the
    buffer are settled here: they go to their parts (buckets below zero), the smallest one also on."""

    def blobs(bucket, keys, docs):
        at = _starts(bucket)
        spans = list(zip(at[:-1], at[1:]))
        return bucket[at[:-1]], [_pack_ids(docs[a:b]) for a, b in spans], [_pack(keys[a:b]) for a, b in spans]

    def rows_of(held):
        fp, docs = (np.concatenate(x) for x in zip(*held))
        order = np.lexsort((docs, fp))
        fp, docs = fp[order], docs[order]
        at = _starts(fp, docs)[:-1]
        fp, docs = fp[at], docs[at]
        at = _starts(fp)
        shared = np.repeat(np.diff(at) > 1, np.diff(at))
        settled_keys, settled = _dealt(fp[shared], buckets)[1], docs[shared]
        part = _part(settled, parts)
        order = np.lexsort((settled, part))
        one = blobs(-1 - part[order], settled_keys[order], settled[order])
        bucket, keys = _dealt(fp[at[:-1]], buckets)
        docs = docs[at[:-1]]
        order = np.lexsort((docs, bucket))
        two = blobs(bucket[order], keys[order], docs[order])
        columns = [np.concatenate([one[0], two[0]]).astype(np.int32), one[1] + two[1], one[2] + two[2], np.zeros(len(one[0]) + len(two[0]), bool)]
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int32(), pa.binary(), pa.binary(), pa.bool_()))], ["bucket", "docs", "keys", "run"])

    def run(batches):
        held, n = [], 0
        for piece in sliced(batches, "text"):
            ids = piece.column("doc_id").to_numpy()
            hashes, first, *_ = words(piece.column("text"))
            fp, _, rows = _representatives(hashes, first, width)
            at = _starts(fp, rows)[:-1]
            if len(at):
                held.append((fp[at], ids[rows[at]]))
                n += len(fp)
            if n >= flush:
                yield rows_of(held)
                held, n = [], 0
        if held:
            yield rows_of(held)

    return run


def _found(bucket, keys, docs, part) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(bucket, pa.int32()), pa.array(keys, pa.binary()), pa.array(docs, pa.binary()), pa.array(part, pa.int32())], ["bucket", "keys", "docs", "part"])


def _candidates(keys, docs, part) -> pa.RecordBatch:
    order = np.lexsort((keys, docs, part))
    keys, docs, part = keys[order], docs[order], part[order]
    at = _starts(part)
    spans = list(zip(at[:-1], at[1:]))
    return _found([None] * len(spans), [_pack(keys[a:b]) for a, b in spans], [_pack_ids(docs[a:b]) for a, b in spans], part[at[:-1]])


def _merge(parts: int, keep_new: bool):
    """Reduce side: one bucket of the batch against the same bucket of all runs."""

    def run(key, batches):
        docs, keys, old = [], [], []
        for batch in batches:
            for d, k, is_run in zip(*(batch.column(x).to_pylist() for x in ("docs", "keys", "run"))):
                if is_run:
                    old.append((_unpack_run(k), _unpack_run(d).view(np.int64)))
                else:
                    docs.append(_unpack_ids(d))
                    keys.append(_unpack(k))
        bucket = key[0].as_py()
        if not keys:
            return
        docs, keys = np.concatenate(docs), np.concatenate(keys)
        if bucket < 0:
            yield _candidates(keys, docs, np.full(len(docs), -1 - bucket, np.int32))
            return
        order = np.lexsort((docs, keys))
        docs, keys = docs[order], keys[order]
        at = _starts(keys)
        own, known = keys[at[:-1]], np.zeros(len(at) - 1, bool)
        earlier = []
        for run_keys, run_docs in old:
            if len(run_keys):
                there = np.minimum(np.searchsorted(run_keys, own), len(run_keys) - 1)
                hit = run_keys[there] == own
                earlier.append((own[hit], run_docs[there[hit]]))
                known |= hit
        if keep_new:
            fresh = at[:-1][~known]
            yield _found([bucket], [_pack_run(keys[fresh])], [_pack_run(docs[fresh])], [None])
        several = np.repeat((np.diff(at) > 1) | known, np.diff(at))
        keys = np.concatenate([keys[several], *(k for k, _ in earlier)])
        docs = np.concatenate([docs[several], *(d for _, d in earlier)])
        if len(keys):
            yield _candidates(keys, docs, _part(docs, parts))

    return run


class FingerprintIndex:
    """Runs of window representatives; `fold` adds a batch. Every batch must hold later doc_ids than
    all before it or other documents at least; the candidates of all batches are kept for `repeats`."""

    def __init__(self, spark: SparkSession, width: int = WIDTH, buckets: int = 4096, fanout: int = 2, parts: int = 8):
        if buckets & (buckets - 1):
            raise ValueError("buckets must be a power of two")
        self.spark, self.width, self.buckets, self.fanout, self.parts = spark, width, buckets, fanout, parts
        self.runs: list[DataFrame] = []
        self.candidates: list[DataFrame] = []

    def fold(self, batch: DataFrame, keep: bool = True) -> DataFrame:
        """Candidates of the batch, (keys, docs, part): its documents that share a representative with
        another document, and documents of the runs that share one with the batch.

        keep: the batch becomes a run; needless for the last batch of a finite table."""
        entries = batch.select("doc_id", "text").where("doc_id is not null").mapInArrow(_emit(self.width, self.buckets, self.parts), _ENTRIES)
        for run in self.runs:
            entries = entries.unionByName(run.withColumn("run", F.lit(True)))
        found = entries.groupBy("bucket").applyInArrow(on_group(_merge(self.parts, keep), _found([], [], [], []).schema), _FOUND)
        if keep:
            found = persisted(found, "fingerprints")
            self.runs.append(found.where("part is null").select("bucket", "docs", "keys"))
            if len(self.runs) >= self.fanout:
                self.compact()
        self.candidates.append(found.where("part is not null").select("keys", "docs", "part"))
        return self.candidates[-1]

    def compact(self) -> None:
        """Merges all runs into one; no key is in two runs."""

        def merged(key, batches):
            keys, docs = (np.concatenate([_unpack_run(x) for b in batches for x in b.column(c).to_pylist()]) for c in ("keys", "docs"))
            order = np.argsort(keys, kind="stable")
            yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.int32()), pa.array([_pack_run(docs[order])], pa.binary()), pa.array([_pack_run(keys[order])], pa.binary())], schema=_RUN)

        union = self.runs[0]
        for run in self.runs[1:]:
            union = union.unionByName(run)
        self.runs = [persisted(union.groupBy("bucket").applyInArrow(on_group(merged, _RUN), "bucket int, docs binary, keys binary"), "compacted")]

    def repeats(self, rows: DataFrame) -> DataFrame:
        """(part, docs, places): verified repeats among the candidates of all batches; rows are the
        documents of all batches by part, as `packed_rows` gives them."""
        found = self.candidates[0]
        for one in self.candidates[1:]:
            found = found.unionByName(one)
        digests = rows.groupBy("part").cogroup(found.groupBy("part")).applyInArrow(on_cogroup(_digested(self.width, self.buckets), _DIGESTS), _DIGESTS_DDL)
        return digests.groupBy("bucket").applyInArrow(on_group(_verified(self.parts), _REPEATS), _REPEATS_DDL)


def _packed(parts: int):
    """Whole rows by part, as compressed Arrow streams."""

    def flushed(held):
        for p, rows in held.items():
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, rows[0].schema) as out:
                out.write_table(pa.Table.from_batches(rows).combine_chunks())
            raw = sink.getvalue()
            blob = len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)
            yield pa.RecordBatch.from_arrays([pa.array([p], pa.int32()), pa.array([blob], pa.binary())], ["part", "rows"])
        held.clear()

    def run(batches):
        held: dict[int, list] = {}
        size = 0
        for piece in sliced(batches, "text"):
            own = _part(piece.column("doc_id").fill_null(0).to_numpy(), parts)
            for p in np.unique(own).tolist():
                held.setdefault(p, []).append(piece.filter(pa.array(own == p)))
            size += piece.nbytes
            if size > 16 << 20:
                yield from flushed(held)
                size = 0
        yield from flushed(held)

    return run


def packed_rows(docs: DataFrame, parts: int) -> DataFrame:
    return docs.mapInArrow(_packed(parts), "part int, rows binary")


def _opened(batches):
    """Record batches of the rows of one part."""
    for batch in batches:
        for blob in batch.column("rows").to_pylist():
            yield from pa.ipc.open_stream(pa.decompress(blob[8:], int.from_bytes(blob[:8], "little"), codec="zstd"))


def _bases(batches) -> list:
    """Where the words of each row begin among those of its doc_id: rows of one doc_id follow each
    other by text, so the order in which the shuffle brings them does not matter."""
    texts: dict = {}
    out = [[0] * rows.num_rows for rows in batches]
    for i, rows in enumerate(batches):
        for j, d in enumerate(rows.column("doc_id").to_pylist()):
            texts.setdefault(d, []).append((i, j))
    for d, places in texts.items():
        if d is not None and len(places) > 1:
            own = sorted(((batches[i].column("text")[j].as_py() or "").encode(), i, j) for i, j in places)
            base = 0
            for t, i, j in own:
                out[i][j] = base
                base += len(t.split())
    return out


def _pairs(keys: np.ndarray, docs: np.ndarray) -> np.ndarray:
    """One number for each (key, document); equal ones of different pairs only add candidates."""
    return mixed(mixed(docs.astype(np.int64).view(U), 21) ^ keys, 22)


def _digested(width: int, buckets: int):
    """Cogrouped side: digests of the windows of candidates, by bucket of the digest."""
    blank = np.arange(256, dtype=np.uint8)
    blank[9:14] = 32

    def run(key, left, right):
        wanted = [np.zeros(0, U)]
        for batch in right:
            for k, d in zip(*(batch.column(x).to_pylist() for x in ("keys", "docs"))):
                wanted.append(_pairs(_unpack(k), _unpack_ids(d)))
        wanted = np.unique(np.concatenate(wanted))
        if not len(wanted):
            return
        batches = list(_opened(left))
        digests, docs, places = [], [], []
        for rows, bases in zip(batches, _bases(batches)):
            ids = rows.column("doc_id").fill_null(0).to_numpy()
            known = rows.column("doc_id").is_valid().to_numpy(zero_copy_only=False)
            hashes, first, start, stop, data = words(rows.column("text"))
            fp, place, row = _representatives(hashes, first, width)
            own = np.flatnonzero(known[row] & np.isin(_pairs(_dealt(fp, 1)[1], ids[row]), wanted)) if len(fp) else np.zeros(0, np.int64)
            if not len(own):
                continue
            at, row = place[own], row[own]
            line = blank[data].tobytes()
            letters = np.append(0, np.cumsum(stop - start))
            low, high = start[at], stop[at + width - 1]
            single = high - low == letters[at + width] - letters[at] + width - 1
            for a, b, plain in zip(low.tolist(), high.tolist(), single.tolist()):
                window = line[a:b]
                digests.append(hashlib.blake2b(window if plain else b" ".join(window.split()), digest_size=16).digest())
            docs.append(ids[row])
            places.append(at - first[row] + np.asarray(bases, np.int64)[row])
        if not digests:
            return
        halves = np.frombuffer(b"".join(digests), U).reshape(-1, 2)
        docs, places = np.concatenate(docs), np.concatenate(places)
        order = np.lexsort((places, docs, halves[:, 1], halves[:, 0]))
        halves, docs, places = halves[order], docs[order], places[order]
        at = _starts(halves[:, 0], halves[:, 1])
        least = np.repeat(docs[at[:-1]], np.diff(at))
        later = docs != least  # settled here
        yield _places(np.full(int(later.sum()), -1 - key[0].as_py(), np.int32), None, docs[later], places[later])
        halves, docs, places = halves[~later], docs[~later], places[~later]
        bucket, _ = _dealt(mixed(halves[:, 0], 9), buckets)
        yield _places(bucket, halves, docs, places)

    return run


def _places(bucket, halves, docs, places) -> pa.RecordBatch:
    order = np.lexsort((places, docs, bucket))
    bucket, docs, places = bucket[order], docs[order], places[order]
    at = _starts(bucket)
    spans = list(zip(at[:-1], at[1:]))
    blobs = [None if halves is None else np.ascontiguousarray(halves[order[a:b]]).tobytes() for a, b in spans]
    return pa.RecordBatch.from_arrays([pa.array(bucket[at[:-1]], pa.int32()), pa.array(blobs, pa.binary()), pa.array([_pack_ids(docs[a:b]) for a, b in spans], pa.binary()), pa.array([_pack_ids(places[a:b]) for a, b in spans], pa.binary())], schema=_DIGESTS)


def _verified(parts: int):
    """One bucket of digests: all but the smallest doc_id's windows are repeats."""

    def run(key, batches):
        halves, docs, places = [], [], []
        for batch in batches:
            for h, d, p in zip(*(batch.column(c).to_pylist() for c in ("digests", "docs", "places"))):
                halves.append(np.frombuffer(h or b"", U).reshape(-1, 2))
                docs.append(_unpack_ids(d))
                places.append(_unpack_ids(p))
        docs, places = np.concatenate(docs), np.concatenate(places)
        if key[0].as_py() >= 0:
            halves = np.concatenate(halves)
            order = np.lexsort((docs, halves[:, 1], halves[:, 0]))
            halves, docs, places = halves[order], docs[order], places[order]
            at = _starts(halves[:, 0], halves[:, 1])
            later = docs != np.repeat(docs[at[:-1]], np.diff(at))
            docs, places = docs[later], places[later]
        part = _part(docs, parts)
        order = np.lexsort((places, docs, part))
        docs, places, part = docs[order], places[order], part[order]
        at = _starts(part)
        spans = list(zip(at[:-1], at[1:]))
        yield pa.RecordBatch.from_arrays([pa.array(part[at[:-1]], pa.int32()), pa.array([_pack_ids(docs[a:b]) for a, b in spans], pa.binary()), pa.array([_pack_ids(places[a:b]) for a, b in spans], pa.binary())], schema=_REPEATS)

    return run


def _removals(width: int, digest: bool):
    """Cogrouped side: drops the words that repeats cover."""

    def run(key, left, right):
        marks: dict[int, list] = {}
        for batch in right:
            for d, p in zip(*(batch.column(x).to_pylist() for x in ("docs", "places"))):
                docs, places = _unpack_ids(d), _unpack_ids(p)
                at = _starts(docs)
                for x, y in zip(at[:-1], at[1:]):
                    marks.setdefault(int(docs[x]), []).append(places[x:y])
        batches = list(_opened(left))
        for rows, bases in zip(batches, _bases(batches)):
            ids = rows.column("doc_id").to_pylist()
            texts = rows.column("text").cast(pa.large_binary()).to_pylist()
            yield (_digests if digest else _rewritten)(rows, [_kept(t or b"", marks.get(i), base, width) for i, t, base in zip(ids, texts, bases)])

    return run


def _kept(text: bytes, marks, base: int, width: int) -> tuple[int, list]:
    """Number of words and the kept ones."""
    tokens = text.split()
    n = len(tokens)
    if marks is not None:
        own = np.concatenate(marks) - base
        own = np.unique(own[(own >= 0) & (own + width <= n)])
        edge = np.zeros(n + 1, np.int64)
        edge[own] += 1
        edge[own + width] -= 1
        tokens = list(compress(tokens, np.cumsum(edge[:-1]) <= 0))
    return n, tokens


def _digests(rows, kept) -> pa.RecordBatch:
    removed = [n - len(t) for n, t in kept]
    return pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array([n for n, _ in kept], pa.int64()), pa.array(removed, pa.int64()), pa.array([hashlib.sha256(b" ".join(t)).hexdigest() for _, t in kept], pa.string())], _KEPT.names)


def _rewritten(rows, kept) -> pa.RecordBatch:
    cut = [n > len(t) for n, t in kept]
    old = rows.column("text").to_pylist()
    texts = [b" ".join(t).decode("utf-8") if c else o for c, (_, t), o in zip(cut, kept, old)]
    columns = dict(zip(rows.schema.names, rows.columns))
    columns["text"] = pa.array(texts, rows.schema.field("text").type)
    if "n_chars" in columns and pa.types.is_integer(columns["n_chars"].type):
        columns["n_chars"] = pa.array([len(t) if c else o for c, t, o in zip(cut, texts, columns["n_chars"].to_pylist())], columns["n_chars"].type)
    out = pa.RecordBatch.from_arrays(list(columns.values()), rows.schema.names)
    return out.filter(pa.array([not c or bool(t) for c, (_, t) in zip(cut, kept)], pa.bool_()))


def _deduped(docs: DataFrame, width: int, shares: tuple, buckets: int | None, digest: bool) -> DataFrame:
    spark, parts = docs.sparkSession, pieces(docs, 8 << 20, 8, 1 << 24)
    small_batches(spark)
    index = FingerprintIndex(spark, width, buckets or pieces(docs, 2 << 20, 64, 1 << 24), parts=parts)
    low, high = docs.agg(F.min("doc_id"), F.max("doc_id")).first()
    edges = [] if low is None else [low + int((high + 1 - low) * sum(shares[:i]) / sum(shares)) for i in range(1, len(shares))]
    bounds = [None, *edges, None]
    for i, (a, b) in enumerate(zip(bounds[:-1], bounds[1:])):
        part = docs if a is None else docs.where(F.col("doc_id") >= a)
        part = part if b is None else part.where(F.col("doc_id") < b)
        index.fold(part, keep=i < len(edges))
    if digest:
        docs = docs.select("doc_id", "text").where("doc_id is not null")
    rows = packed_rows(docs, parts)
    schema = _KEPT if digest else to_arrow_schema(docs.schema)
    return rows.groupBy("part").cogroup(index.repeats(rows).groupBy("part")).applyInArrow(on_cogroup(_removals(width, digest), schema), _KEPT_DDL if digest else docs.schema)


def dedup_words(docs: DataFrame, width: int = WIDTH, shares: tuple = SHARES, buckets: int | None = None) -> DataFrame:
    """Per document: doc_id, n_words, n_removed and `kept`, the lowercase hex SHA-256 of the kept
    words joined by one space.

    The table is folded into a FingerprintIndex in doc_id ranges with the given shares. Buckets grow
    with the size of the scan (one for about 2 MB), so a bucket holds as many windows at every size.
    """
    return _deduped(docs, width, shares, buckets, True)


def dedup_table(docs: DataFrame, width: int = WIDTH, shares: tuple = SHARES, buckets: int | None = None) -> DataFrame:
    """docs with shortened texts, same columns. Untouched texts stay as they are; a text with nothing
    left goes with its row; an integer n_chars follows a shortened text. Null doc_ids are untouched."""
    return _deduped(docs, width, shares, buckets, False)


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole `documents`; windows of 13 words, an earlier doc_id wins."""
    return dedup_words(spark.read.parquet(f"{sf_dir}/documents.parquet")).withColumnRenamed("kept", "kept_sha256")
