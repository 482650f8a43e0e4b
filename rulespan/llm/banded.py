"""Banded alignment of two word-hash sequences."""

from __future__ import annotations

import numpy as np


def _in_band(a: list, b: list, most: int) -> int:
    """Edits from a to b (len(a) >= len(b)) if at most `most`, else -1. One bit a diagonal: the
    column's differences within the band are two bit vectors that slide along the main diagonal."""
    n, m, width = len(a), len(b), 2 * most + 1
    full = (1 << width) - 1
    places: dict = {}
    for i, x in enumerate(a):
        places[x] = places.get(x, 0) | (1 << i)
    up, down = full ^ ((1 << (width - most - 1)) - 1), 0
    at, score, last = most + 1 - width, most, 1 << (width - 1)
    level, turn = 1 << (width - 2) if width > 1 else 0, n - most
    for j, x in enumerate(b):
        same = places.get(x, 0)
        same = (same >> at if at >= 0 else same << -at) & full
        at += 1
        diagonal = ((((same & up) + up) ^ up) | same | down) & full
        right_up = (down | ~(diagonal | up)) & full
        right_down = diagonal & up
        if j < turn:
            if not diagonal & last:
                score += 1
        else:
            if right_up & level:
                score += 1
            elif right_down & level:
                score -= 1
            level >>= 1
        half = diagonal >> 1
        up, down = (right_down | ~(half | right_up)) & full, half & right_up
        if score > 2 * most + m - n + (j < turn) * n:
            return -1
    return score if score <= most else -1


def edits_within(a: np.ndarray, b: np.ndarray, most: int) -> int:
    """Word edits (insert, drop, replace) from a to b, or -1 if over `most`. Equal ends are
    trimmed; the band starts narrow and widens until the edits fit into it."""
    if abs(len(a) - len(b)) > most:
        return -1
    low = min(len(a), len(b))
    head = int(np.argmin(np.append(a[:low] == b[:low], False)))
    a, b = a[head:], b[head:]
    low -= head
    tail = int(np.argmin(np.append(a[::-1][:low] == b[::-1][:low], False)))
    a, b = a[: len(a) - tail], b[: len(b) - tail]
    if len(a) < len(b):
        a, b = b, a
    if not len(b):
        return len(a)
    most = min(most, len(a))
    xs, ys, band = a.tolist(), b.tolist(), max(15, len(a) - len(b))
    while True:
        band = min(band, most, len(a) - 1) if len(a) > 1 else 0
        if band < len(a) - len(b):
            return int(xs[0] not in ys) + len(b) - 1 if len(a) == 1 else -1
        found = _in_band(xs, ys, band)
        if found >= 0 or band >= min(most, len(a) - 1):
            return found if found >= 0 or most < len(a) else len(a)
        band *= 4
