"""Vectorised word and window hashing over Arrow string columns.

A word is a maximal run of word bytes. Two alphabets: `plain` splits on the ASCII white
space 0x20 and 0x09-0x0D only and keeps bytes as they are; `folded` lowercases the text
and splits on every ASCII byte that is no letter or digit. Both work on UTF-8 bytes.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
_LONG = 256  # bytes; longer words are hashed one by one


def mixed(x: np.ndarray, salt: int = 0) -> np.ndarray:
    """Bijective 64-bit finaliser."""
    x = x ^ U(salt * 0xD6E8FEB86659FD93 & (2**64 - 1))
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def _hashed(data: np.ndarray, starts: np.ndarray, stops: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte range: eight bytes at a time are mixed into the state, which is added
    back after each step, so no sum over the bytes decides it."""
    n, size = len(data), stops - starts
    lanes = np.ndarray(n + 1, "<u8", np.concatenate([data, np.zeros(8, np.uint8)]), strides=(1,))
    keep = np.array([(1 << 8 * i) - 1 for i in range(8)] + [2**64 - 1], U)
    out = mixed(size.astype(U), 11)
    long = np.flatnonzero(size > _LONG)
    some, done = np.flatnonzero(size <= _LONG) if len(long) else slice(None), 0
    while True:
        rest = size[some] - done
        block = lanes[starts[some] + done] & keep[np.minimum(rest, 8)]
        state = out[some]
        out[some] = mixed(state ^ (block * U(0x9E3779B97F4A7C15)), 3) + state
        more = np.flatnonzero(rest > 8)
        if not len(more):
            break
        some, done = more if isinstance(some, slice) else some[more], done + 8
    for i in long:
        out[i] = U(int.from_bytes(hashlib.blake2b(data[starts[i] : stops[i]].tobytes(), digest_size=8).digest(), "little"))
    return out


def _alphabet(folded: bool) -> np.ndarray:
    table = np.ones(256, bool)
    if folded:
        table[:128] = False
        for a, b in ((48, 58), (65, 91), (97, 123)):
            table[a:b] = True
    else:
        table[[32, 9, 10, 11, 12, 13]] = False
    return table


def words(column: pa.Array, folded: bool = False):
    """(hash of each word, first word of each row plus the total, byte start, byte end, bytes).

    Null rows have no words. Byte places refer to the folded text if folded."""
    if folded:
        column = pc.utf8_lower(column)
    column = column.cast(pa.large_binary()).fill_null(b"")
    ends = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2] or b"", np.uint8)[ends[0] : ends[-1]]
    ends = ends - ends[0]
    n = len(data)
    if not n:
        return np.zeros(0, U), np.zeros(len(column) + 1, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64), data
    inside = np.zeros(n + 1, bool)
    inside[:n] = _alphabet(folded)[data]
    cut = np.zeros(n + 1, bool)
    cut[ends] = True
    starts = inside[:n].copy()
    starts[1:] &= ~inside[: n - 1] | cut[1:n]
    stops = inside[:n] & (~inside[1:] | cut[1:])
    starts, stops = np.flatnonzero(starts), np.flatnonzero(stops) + 1
    hashes = _hashed(data, starts, stops)
    return hashes, np.searchsorted(starts, ends), starts, stops, data


def windows(hashes: np.ndarray, first: np.ndarray, k: int):
    """Hash of every k consecutive words of one row: (hashes, word place, row)."""
    n = len(hashes) - k + 1
    if n <= 0:
        return np.zeros(0, U), np.zeros(0, np.int64), np.zeros(0, np.int64)
    acc = np.zeros(n, U)
    for j in range(k):
        acc *= U(0xF1357AEA2E62A9C5)
        acc += hashes[j : j + n]
    rows = np.repeat(np.arange(len(first) - 1), np.diff(first))
    good = np.flatnonzero(np.arange(n) + k <= first[1:][rows[:n]])
    return mixed(acc[good]), good, rows[good]
