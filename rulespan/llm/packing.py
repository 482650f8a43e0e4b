"""Vector bin packing of token sequences, by the dot-product heuristic.

A bin has three limits at once: tokens, segments and loss-bearing tokens. An open bin takes
the waiting piece whose demand vector has the largest dot product with the bin's remaining
capacity (both as shares of the limits) among those that fit. A document longer than a bin
fills bins of its own first; its rest waits. When nothing fits, a waiting piece is cut to fill
the gap, as cuts are free, so a bin is short only where segments or loss tokens bind. Which ids bear
loss: those of the text after a prompt, or, without prompts, those with a letter or digit. What is
left at the end of a partition goes into bins of powers of two, which need no padding.

Packing is map-side: no shuffle, and at most `waiting` pieces are held. A retried task reads
the same rows in the same order and so makes the same bins. sequence_id is partition * 2**32
plus a running number. Null text packs as empty (the closing id only). Empty tables give no
rows; repeated rows are packed as often as they occur.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession

from .common import sliced, small_batches

PIECES = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint, n_loss bigint"
_NAMES = [x.split()[0] for x in PIECES.split(", ")]


@dataclass(frozen=True)
class Limits:
    tokens: int = 2048
    segments: int = 64
    loss: int = 1984  # prose has about 1,830 letters-or-digits ids in 2048, so mostly dense junk is bound by it


class Packer:
    """Streams pieces into bins. `loss` marks loss-bearing ids (None: all are)."""

    def __init__(self, limits: Limits, waiting: int = 4096, first_sequence: int = 0):
        self.limits, self.waiting, self.sequence = limits, waiting, first_sequence
        self.rows: list[tuple] = []
        self.pool: list[tuple] = []  # (doc, start, ids, loss counts, doc tokens)
        self.size = np.zeros(2 * waiting + 64, np.int64)
        self.loss = np.zeros(2 * waiting + 64, np.int64)

    def add(self, doc: int, ids: np.ndarray, loss: np.ndarray | None = None) -> None:
        marks = np.ones(len(ids), bool) if loss is None else loss
        total, at, cap = len(ids), 0, self.limits.tokens
        while total - at >= cap and marks[at : at + cap].sum() <= self.limits.loss:
            self._close([(doc, at, ids[at : at + cap], marks[at : at + cap], total)])
            at += cap
        while at < total:  # usually one rest; more where loss tokens bind
            self._wait((doc, at, ids[at : at + cap], marks[at : at + cap], total))
            at += cap
        if len(self.pool) >= self.waiting:
            while len(self.pool) > self.waiting // 2:
                self._fill(self.limits.tokens)

    def finish(self) -> None:
        while self.pool:
            left = int(self.size[: len(self.pool)].sum())
            target = self.limits.tokens
            if left < target:
                target = 1 << (left.bit_length() - 1)
            self._fill(target)

    def _wait(self, piece) -> None:
        n = len(self.pool)
        if n >= len(self.size):
            self.size, self.loss = np.resize(self.size, 2 * n), np.resize(self.loss, 2 * n)
        self.size[n], self.loss[n] = len(piece[2]), piece[3].sum()
        self.pool.append(piece)

    def _take(self, at: int):
        piece, last = self.pool[at], len(self.pool) - 1
        self.pool[at], self.size[at], self.loss[at] = self.pool[last], self.size[last], self.loss[last]
        self.pool.pop()
        return piece

    def _fill(self, target: int) -> None:
        """One bin of `target` tokens."""
        cap = self.limits
        tokens, segments, loss, own = target, cap.segments, cap.loss, []
        while tokens and segments and self.pool:
            n = len(self.pool)
            size, marks = self.size[:n], self.loss[:n]
            fits = (size <= tokens) & (marks <= loss)
            if segments == 1:  # the last segment has to fill the bin if any piece can
                fits &= size == tokens
            if fits.any():
                gain = size * (tokens / cap.tokens**2) + marks * (loss / cap.loss**2) + segments / cap.segments**2
                piece = self._take(int(np.argmax(np.where(fits, gain, -1.0))))
            else:
                piece = self._take(int(np.argmax(size)))
                cut = min(tokens, len(piece[2]))
                allowed = np.flatnonzero(np.cumsum(piece[3][:cut]) > loss)
                cut = int(allowed[0]) if len(allowed) else cut
                if cut < len(piece[2]):
                    self._wait((piece[0], piece[1] + cut, piece[2][cut:], piece[3][cut:], piece[4]))
                if not cut:
                    break
                piece = (piece[0], piece[1], piece[2][:cut], piece[3][:cut], piece[4])
            own.append(piece)
            tokens, segments, loss = tokens - len(piece[2]), segments - 1, loss - int(piece[3].sum())
        self._close(own)

    def _close(self, pieces) -> None:
        offset = 0
        for doc, start, ids, marks, total in pieces:
            crc = zlib.crc32(np.ascontiguousarray(ids, "<u4").tobytes())
            self.rows.append((doc, start, len(ids), crc, total, self.sequence, offset, int(marks.sum())))
            offset += len(ids)
        self.sequence += 1

    def batch(self) -> pa.RecordBatch:
        cols = list(zip(*self.rows)) or [()] * len(_NAMES)
        self.rows = []
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], _NAMES)


def encoder(name: str):
    """Text -> ids as `tokenizers` gives them with add_special_tokens=False for the byte-level BPE
    `name`: strings of its special tokens become their ids. The vocabulary is read as ranks, which gives
    the same ids several times faster."""
    import base64
    import json

    from rulespan import _tokenizer_assets
    import tiktoken

    with open(_tokenizer_assets.path(f"{name}.tiktoken"), "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    with open(_tokenizer_assets.path(f"{name}.json"), encoding="utf-8") as file:
        added = json.load(file)["added_tokens"]
    if any(x["single_word"] or x["lstrip"] or x["rstrip"] or x["normalized"] for x in added):
        raise ValueError(f"{name} has added tokens that take in their surroundings")
    own = tiktoken.Encoding(name, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={x["content"]: x["id"] for x in added})
    return lambda text: own.encode(text, allowed_special="all"), ranks


def loss_bearing(ranks: dict) -> np.ndarray:
    """By id: whether its bytes hold a letter, digit or byte beyond ASCII. White space, punctuation and
    special ids bear no loss where documents have no prompt."""
    out = np.zeros(max(ranks.values(), default=0) + 2, bool)
    for token, rank in ranks.items():
        out[rank] = any(b >= 128 or chr(b).isalnum() for b in token)
    return out


def pack_documents(docs: DataFrame, limits: Limits = Limits(), tokenizer: str = "byte_bpe_50k", closing_id: int = 1, prompt: str | None = None) -> DataFrame:
    """One row per piece: where it comes from (doc_id, start, length) and lies (sequence_id, offset).

    prompt: column of instruction data that goes before the text; its ids bear no loss, those of the
    text and the closing id do. Without one, the rule of `loss_bearing` holds and the closing id bears none."""

    def run(batches):
        encode, ranks = encoder(tokenizer)
        bearing = loss_bearing(ranks)
        packer = Packer(limits, first_sequence=TaskContext.get().partitionId() << 32)
        for part in sliced(batches, "text"):
            prompts = part.column(prompt).to_pylist() if prompt else [None] * part.num_rows
            for doc, text, before in zip(part.column("doc_id").to_pylist(), part.column("text").to_pylist(), prompts):
                head = encode(before or "") if prompt else []
                ids = np.array([*head, *encode(text or ""), closing_id], np.uint32)
                if prompt:
                    marks = np.arange(len(ids)) >= len(head)
                else:
                    marks = bearing[np.minimum(ids, len(bearing) - 1)]
                    marks[-1] = False
                packer.add(doc, ids, marks)
            yield packer.batch()
        packer.finish()
        yield packer.batch()

    small_batches(docs.sparkSession)
    return docs.select("doc_id", "text", *([prompt] if prompt else [])).mapInArrow(run, PIECES)


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole `documents` under the default limits: 2048 tokens, 64 segments, 1984 loss-bearing ids."""
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
