"""Near-duplicate classes by Order MinHash, verified by banded alignment.

Sketch: of a document's 5-word k-mers, each labelled with its occurrence number, the two with
the smallest hashes under one of `sketches` hash functions, in text order. Two texts have equal
sketches about as often as their k-mers agree and keep their order, so swapped passages count
against a pair. Two sketches make a band; texts meeting in a band's bucket are candidates.

1. Equal texts are collapsed first (digest of the whole text); the smallest doc_id stands for all.
2. In every bucket each text is paired with the bucket's smallest doc_id (linear in the bucket).
3. A pair is linked if the word edits between both texts, found in a band, are at most 20 % of
   the longer one. Links make classes by connected components.
4. In buckets that still hold several classes, the texts outside the commonest one meet all the
   bucket's texts of other classes. Both sides are dealt into chunks of about `CHUNK` texts and every
   pair of chunks is one group, so groups are bounded. Pairs whose word counts prove more than 20 %
   edits are left; new ones are aligned and classes joined.
   A first pass takes each leftover's best partner in each of its `PARTNERS` likeliest classes, and
   joins what aligns; the second one takes every pair that is still in two classes.

So every two texts that meet in a bucket are in one class or shown to be no link.

Null texts and texts without words are alone in their class. Texts under five words have one
k-mer, the whole text. Repeated doc_ids count as one document. Empty input: empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .banded import edits_within
from .common import on_group, persisted, release, sliced, small_batches
from .wordhash import U, mixed, windows, words

K = 5
SIMILAR = 0.8
SKETCHES = 60
PER_BAND = 2
SURE = 0.30  # share of equal sketches from which the first pass expects a link
PARTNERS = 4  # classes in which a leftover is tried in the first pass
CHUNK = 4096
SLOTS = 1024  # counters of a text's words by hash
_SKETCH = "doc_id bigint, digest binary, n_words int, sketch binary, counts binary"


def _kmers(hashes, first, k: int):
    """Labelled k-mer hashes of each row, in text order: (hashes, bounds)."""
    fp, _, rows = windows(hashes, first, k)
    size = np.diff(first)
    short = np.flatnonzero((size > 0) & (size < k))
    if len(short):
        whole = np.array([int(mixed(np.cumsum(hashes[first[i] : first[i + 1]] * U(2 * 7919 + 1), dtype=U), int(size[i]))[-1]) for i in short], U)
        fp, rows = np.concatenate([fp, whole]), np.concatenate([rows, short])
        order = np.argsort(rows, kind="stable")
        fp, rows = fp[order], rows[order]
    own = mixed(fp ^ (rows.astype(U) * U(0x9E3779B97F4A7C15)))
    order = np.argsort(own, kind="stable")
    ranked = own[order]
    start = np.flatnonzero(np.append(True, ranked[1:] != ranked[:-1])) if len(ranked) else np.zeros(0, np.int64)
    label = np.empty(len(fp), np.int64)
    label[order] = np.arange(len(fp)) - np.repeat(start, np.diff(np.append(start, len(fp))))
    return mixed(fp + label.astype(U) * U(0xC2B2AE3D27D4EB4F)), np.searchsorted(rows, np.arange(len(size) + 1))


def sketches(hashes, first, k: int = K, n: int = SKETCHES) -> np.ndarray:
    """rows x n of 32-bit sketches; rows without words get zeros."""
    kmers, bounds = _kmers(hashes, first, k)
    full = np.flatnonzero(np.diff(bounds) > 0)
    out = np.zeros((len(first) - 1, n), np.uint32)
    if not len(full):
        return out
    starts = bounds[:-1][full]
    bits = max(1, int(np.diff(bounds).max()).bit_length())
    mask = U((1 << bits) - 1)
    place = (np.arange(len(kmers)) - np.repeat(starts, np.diff(bounds)[full])).astype(U)
    single = np.diff(bounds)[full] == 1
    for j in range(n):
        v = (kmers ^ U(int(mixed(np.array([j + 1], U))[0]))) * U(0xFF51AFD7ED558CCD)
        v &= ~mask
        v |= place
        one = (np.minimum.reduceat(v, starts) & mask).astype(np.int64) + starts
        v[one] = U(2**64 - 1)
        two = np.where(single, one, (np.minimum.reduceat(v, starts) & mask).astype(np.int64) + starts)
        early, late = np.minimum(one, two), np.maximum(one, two)
        out[full, j] = (mixed(kmers[early] * U(0x9FB21C651E98DF25) + kmers[late]) >> U(32)).astype(np.uint32)
    return out


def word_counts(hashes, first) -> np.ndarray:
    """rows x SLOTS of 8-bit counts of each text's words by hash, full counters stay full. Each edit moves
    at most one word out of a counter and one into another, so between two texts the sum of the surpluses
    of either side is never more than the word edits."""
    rows = np.repeat(np.arange(len(first) - 1), np.diff(first))
    slot = (mixed(np.asarray(hashes) ^ U(0xD6E8FEB86659FD93)) >> U(64 - SLOTS.bit_length() + 1)).astype(np.int64)
    return np.minimum(np.bincount(rows * SLOTS + slot, minlength=(len(first) - 1) * SLOTS), 255).astype(np.uint8).reshape(-1, SLOTS)


def _sketched(k: int, n: int):
    def run(batches):
        for part in sliced(batches, "text"):
            hashes, first, *_ = words(part.column("text"))
            found = sketches(hashes, first, k, n)
            counts = word_counts(hashes[: first[-1]], first)
            digests = [hashlib.blake2b(t or b"", digest_size=16).digest() for t in part.column("text").cast(pa.large_binary()).to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(digests, pa.binary()), pa.array(np.diff(first).astype(np.int32)), pa.array([r.tobytes() for r in found], pa.binary()), pa.array([r.tobytes() for r in counts], pa.binary())], ["doc_id", "digest", "n_words", "sketch", "counts"])

    return run


def _banded_keys(batches):
    for batch in batches:
        if not batch.num_rows:
            continue
        rows = np.frombuffer(b"".join(batch.column("sketch").to_pylist()), np.uint32).reshape(batch.num_rows, -1)
        ids = batch.column("doc_id").to_numpy()
        for j in range(rows.shape[1] // PER_BAND):
            key = np.full(len(rows), j + 1, U)
            for x in rows[:, j * PER_BAND : (j + 1) * PER_BAND].T:
                key = mixed(key * U(0x9E3779B97F4A7C15) + x)
            yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(np.full(len(rows), j, np.int32)), pa.array(ids)], ["bucket", "band", "doc_id"])


def _partners(first: bool, similar: float):
    """Pair of chunks of a bucket: pairs of a leftover that asks here and a text of another class that is at
    home here, unless their word counts already differ by too many edits. Pairs that meet in an earlier
    band belong to that band's bucket. In the first pass one for each of the best classes, and classes grow
    as leftovers find a partner that surely agrees, so a group of near copies yields about one pair a text."""

    def run(key, batches):
        cols = {c: np.concatenate([b.column(c).to_numpy(zero_copy_only=False) for b in batches]) for c in ("doc_id", "class_id", "home", "leftover", "asks", "band", "n_words")}
        ids, home, left, asks = cols["doc_id"], cols["home"].astype(bool), cols["leftover"].astype(bool), cols["asks"].astype(bool)
        _, own = np.unique(cols["class_id"], return_inverse=True)
        grid, counts = (np.frombuffer(b"".join(x for b in batches for x in b.column(c).to_pylist()), kind).reshape(len(ids), -1) for c, kind in (("sketch", np.uint32), ("counts", np.uint8)))
        size_of = cols["n_words"]
        band = int(cols["band"][0]) if len(ids) else 0
        a, b = [], []
        for y in np.flatnonzero(asks):
            free = np.flatnonzero(home & (own != own[y]) & (~left | (ids < ids[y])))
            equal = grid[free] == grid[y]
            free, equal = (x[~equal[:, : band * PER_BAND].reshape(len(free), band, PER_BAND).all(axis=2).any(axis=1)] for x in (free, equal))
            over = counts[free].astype(np.int16) - counts[y]
            edits = np.maximum(np.maximum(over, 0).sum(axis=1), np.maximum(-over, 0).sum(axis=1))
            fits = edits <= (1 - similar) * np.maximum(size_of[free], size_of[y]) + 1e-9
            free, agree = free[fits], equal[fits].mean(axis=1)
            if first:
                order = np.lexsort((ids[free], -agree))  # best first
                free, agree = free[order], agree[order]
                best = np.sort(np.unique(own[free], return_index=True)[1])[:PARTNERS]  # of each class
                free, agree = free[best], agree[best]
                own[np.isin(own, own[free[agree >= SURE]])] = own[y]
            a += np.maximum(ids[free], ids[y]).tolist()
            b += np.minimum(ids[free], ids[y]).tolist()
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["doc_id", "lead"])

    return run


def _aligned(similar: float):
    def run(batches):
        for piece in sliced(batches, "text"):
            a, fa, *_ = words(piece.column("text"))
            b, fb, *_ = words(piece.column("lead_text"))
            good = []
            for i in range(piece.num_rows):
                x, y = a[fa[i] : fa[i + 1]], b[fb[i] : fb[i + 1]]
                good.append(edits_within(x, y, int((1 - similar) * max(len(x), len(y)) + 1e-9)) >= 0)
            yield piece.select(["doc_id", "lead"]).filter(pa.array(good, pa.bool_()))

    return run


def components(edges: DataFrame, a: str = "doc_id", b: str = "lead") -> DataFrame:
    """(node, class_id): the smallest node each one is connected to.

    Each round points every node at its smallest neighbour, jumps once along these pointers and
    contracts the edges to the pointed-at nodes, so edges vanish quickly; rounds grow with the
    logarithm of a component's width. Every round's tables are written to the shared folder."""
    near = edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u <> v")
    near = persisted(near.unionByName(near.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct(), "edges")
    classes = near.select(F.col("u").alias("node")).distinct().withColumn("class_id", F.col("node"))
    while not near.isEmpty():
        low = near.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("low"))
        far = low.select(F.col("u").alias("low"), F.col("low").alias("far"))
        to = persisted(low.join(far, "low").select("u", F.col("far").alias("to")), "pointers")
        known, edges = classes, near
        classes = persisted(known.join(to.withColumnRenamed("u", "class_id"), "class_id", "left").select("node", F.coalesce("to", "class_id").alias("class_id")), "classes")
        ends = edges.join(to, "u").select(F.col("to").alias("u"), "v").distinct()
        near = persisted(ends.join(to.select(F.col("u").alias("v"), F.col("to").alias("w")), "v").where("u <> w").select("u", F.col("w").alias("v")).distinct(), "edges")
        release(known, edges, to)
    return classes


def _linked(pairs: DataFrame, texts: DataFrame, similar: float) -> DataFrame:
    """The pairs whose texts align."""
    # always shuffled: neither side has a bound that would let it be broadcast
    left_texts = pairs.select("doc_id", "lead").hint("merge").join(texts, "doc_id")
    with_texts = left_texts.hint("merge").join(texts.select(F.col("doc_id").alias("lead"), F.col("text").alias("lead_text")), "lead")
    return persisted(with_texts.select("doc_id", "lead", "text", "lead_text").mapInArrow(_aligned(similar), "doc_id bigint, lead bigint").distinct(), "links")


def _met(members: DataFrame, classes: DataFrame, reps: DataFrame, similar: float, first: bool) -> DataFrame:
    """(doc_id, lead): pairs of different classes in the buckets, see _partners."""
    placed = members.join(classes.withColumnRenamed("node", "doc_id"), "doc_id", "left").select("bucket", "band", "doc_id", "n", F.coalesce("class_id", "doc_id").alias("class_id"))
    shares = placed.groupBy("bucket", "class_id").agg(F.count("*").alias("size"))
    split = shares.groupBy("bucket").agg(F.max(F.struct("size", "class_id")).alias("top"), F.sum("size").alias("n"), F.count("*").alias("n_classes")).where("n_classes > 1")
    many = lambda c: F.ceil(c / CHUNK)
    split = split.select("bucket", F.col("top.class_id").alias("common"), many(F.col("n")).alias("homes"), many(F.col("n") - F.col("top.size")).alias("asked"))
    rows = placed.drop("n").join(split, "bucket").withColumn("leftover", F.col("class_id") != F.col("common"))
    rows = rows.withColumns({"home_chunk": F.pmod(F.xxhash64("doc_id"), "homes"), "ask_chunk": F.pmod(F.xxhash64("doc_id", F.lit(1)), "asked")})
    zero, own_home, own_ask = F.lit(0).cast("bigint"), F.col("home_chunk"), F.col("ask_chunk")
    at = lambda a, h, asks, home: F.struct(a.alias("ask"), h.alias("chunk"), asks.alias("asks"), home.alias("home"))
    homes = F.transform(F.sequence(zero, F.col("asked") - 1), lambda a: at(a, own_home, F.col("leftover") & (a == own_ask), F.lit(True)))
    asking = F.transform(F.filter(F.sequence(zero, F.col("homes") - 1), lambda h: F.col("leftover") & (h != own_home)), lambda h: at(own_ask, h, F.lit(True), F.lit(False)))
    rows = rows.select("bucket", "band", "doc_id", "class_id", "leftover", F.explode(F.concat(homes, asking)).alias("x")).select("bucket", "band", "doc_id", "class_id", "leftover", "x.*")
    pairs = rows.join(reps, "doc_id").groupBy("bucket", "ask", "chunk").applyInArrow(on_group(_partners(first, similar), pa.schema({"doc_id": pa.int64(), "lead": pa.int64()})), "doc_id bigint, lead bigint")
    return pairs


def near_duplicates(docs: DataFrame, k: int = K, similar: float = SIMILAR, n_sketches: int = SKETCHES) -> DataFrame:
    """One row per document: doc_id, class_id (smallest doc_id of its class), n_links (links to
    other texts found for its text) and n_copies (documents with exactly its text)."""
    small_batches(docs.sparkSession)
    texts = docs.select("doc_id", "text").where("doc_id is not null")
    drawn = persisted(texts.mapInArrow(_sketched(k, n_sketches), _SKETCH), "sketches")
    full = drawn.where("n_words > 0")
    stands = persisted(full.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.count("*").alias("n_copies")), "copies")
    reps = persisted(full.join(stands.select(F.col("rep").alias("doc_id"), "digest"), ["doc_id", "digest"]).dropDuplicates(["doc_id"]).select("doc_id", "n_words", "sketch", "counts"), "texts")
    buckets = reps.mapInArrow(_banded_keys, "bucket bigint, band int, doc_id bigint")
    leaders = buckets.groupBy("bucket").agg(F.min("doc_id").alias("lead"), F.count("*").alias("n")).where("n > 1")
    members = persisted(buckets.join(leaders, "bucket"), "buckets")
    tested = persisted(members.where("doc_id <> lead").select("doc_id", "lead").distinct(), "pairs")
    links = _linked(tested, texts, similar)
    classes, waiting = components(links), [members, reps, tested]
    for first in (True, False):
        met = _met(members, classes, reps, similar, first)
        new = persisted(met.distinct().join(tested, ["doc_id", "lead"], "left_anti"), "pairs")
        waiting.append(new)
        if not new.isEmpty():
            links = links.unionByName(_linked(new, texts, similar))
            release(classes)
            classes = components(links)
            tested = tested.unionByName(new.select("doc_id", "lead"))
    release(*waiting)
    ends = links.select("doc_id").unionByName(links.select(F.col("lead").alias("doc_id"))).groupBy(F.col("doc_id").alias("rep")).agg(F.count("*").alias("n_links"))
    known = stands.join(classes.withColumnRenamed("node", "rep"), "rep", "left").join(ends, "rep", "left").select("digest", F.coalesce("class_id", "rep").alias("class_id"), F.coalesce("n_links", F.lit(0)).alias("n_links"), "n_copies")
    alone = F.col("n_words") == 0
    return drawn.select("doc_id", "digest", "n_words").join(known, "digest", "left").select(
        "doc_id",
        F.when(alone, F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"),
        F.when(alone, F.lit(0)).otherwise(F.col("n_links")).alias("n_links"),
        F.when(alone, F.lit(1)).otherwise(F.col("n_copies")).alias("n_copies"),
    )


def op1_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
