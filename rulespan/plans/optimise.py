"""Objective of a decision set and its maximisers, on the compacted patterns.

Seven terms: few rules, short rules, little overlap within and between classes, predicted classes,
few wrongly covered rows, many rightly covered rows. With H[p, c] = rules of class c covering
pattern p, overlaps and covers are sums over patterns, and the gain of adding or dropping one rule
is a sum over the patterns it covers; no pair of rules is ever formed.

The maximisers are sequential, so they run on the driver over arrays of size patterns x classes,
which do not grow with the rows. `Domain.collect` takes at most `MOST_RULES` rules and `MOST_VALUES` values
of patterns from the cluster, so that they fit a driver of 1 GB, and raises `TooLarge` beyond;
`plans/blocks.py` has no such limit.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from itertools import product

import numpy as np
from pyspark.sql import DataFrame

from ..functions.draws import draw
from ..operators.patterns import merge_untested
from ..operators.prepare import FREE

MOST_CELLS = 100_000_000  # a byte each, thrice while they are made
MOST_RULES = 200_000
MOST_PATTERNS = 2_000_000
MOST_VALUES = 2_000_000  # about 100 bytes each
TERMS = 7


class TooLarge(ValueError):
    """The domain does not fit the driver."""


@dataclass
class Counters:
    objective: int = 0
    marginal: int = 0
    map_hits: int = 0
    map_misses: int = 0


@dataclass
class Domain:
    """Candidate rules and patterns as arrays."""

    features: list
    classes: list
    keys: list
    values: list  # feature values of each rule
    cls: np.ndarray
    length: np.ndarray
    support: np.ndarray
    correct: np.ndarray
    cover: np.ndarray  # rules x patterns
    n: np.ndarray
    n_c: np.ndarray  # patterns x classes
    counters: Counters = field(default_factory=Counters)
    pattern_values: np.ndarray | None = None  # patterns x features
    support_map: dict | None = None  # counts of frequent itemsets by their values, see `support_map`

    @staticmethod
    def collect(rules: DataFrame, patterns: DataFrame, features, merged: bool = False) -> "Domain":
        """merged: patterns that no rule tells apart become one on the cluster, see `merge_untested`."""
        features = list(features)
        # bounded takes: the driver never holds more than the limits, however large the tables are
        rows = rules.select(*features, "cls", "len", "support", "correct", "rule_key").limit(MOST_RULES + 1).toPandas()
        most = min(MOST_PATTERNS, MOST_VALUES // (len(features) + 2))
        if merged and len(rows) <= MOST_RULES:
            patterns = merge_untested(patterns, features, {f: sorted(set(rows[f]) - {FREE}) for f in features})
        cells = patterns.limit(most + 1 if len(rows) <= MOST_RULES else 0).toPandas()
        if len(cells) > most or len(rows) > MOST_RULES or len(rows) * len(cells) > MOST_CELLS:
            raise TooLarge("rules x patterns exceed the driver's limits; use block_double_greedy, raise the support or lower max_len")
        rows = rows.sort_values("rule_key", kind="stable", ignore_index=True)
        classes = sorted(cells.cls.unique())
        grid = cells.pivot_table(index=features, columns="cls", values="n", aggfunc="sum", fill_value=0).reindex(columns=classes)
        values = np.array([list(x) if isinstance(x, tuple) else [x] for x in grid.index], dtype=object)
        cover = np.ones((len(rows), len(values)), bool)
        for j, f in enumerate(features):
            own = rows[f].to_numpy(object)
            cover &= (own[:, None] == FREE) | (own[:, None] == values[None, :, j])
        n_c = grid.to_numpy(np.int64)
        place = {c: i for i, c in enumerate(classes)}
        return Domain(features, classes, rows.rule_key.tolist(), rows[features].values.tolist(), np.array([place[c] for c in rows.cls], np.int64), rows.len.to_numpy(np.int64), rows.support.to_numpy(np.int64), rows.correct.to_numpy(np.int64), cover, n_c.sum(axis=1), n_c, pattern_values=values)

    @property
    def k(self) -> int:
        return len(self.keys)

    def terms(self, chosen) -> np.ndarray:
        """The seven terms of a set of rule numbers."""
        self.counters.objective += 1
        chosen = np.asarray(sorted(chosen), np.int64)
        k, total = self.k, int(self.n.sum())
        h = np.zeros_like(self.n_c)
        for r in chosen:
            h[self.cover[r], self.cls[r]] += 1
        same = (self.n * (h * (h - 1) // 2).sum(axis=1)).sum()
        all_pairs = (self.n * (h.sum(axis=1) * (h.sum(axis=1) - 1) // 2)).sum()
        longest = int(self.length.max()) if k else 0
        return np.array(
            [
                k - len(chosen),
                longest * k - self.length[chosen].sum(),
                total * k * k - same,
                total * k * k - (all_pairs - same),
                len(set(self.cls[chosen])),
                total * k - (self.support - self.correct)[chosen].sum(),
                (self.n_c * (h > 0)).sum(),
            ],
            float,
        )

    def objective(self, chosen, weights) -> float:
        return float(self.terms(chosen) @ np.asarray(weights, float))


class State:
    """Counters of the growing and the shrinking set."""

    def __init__(self, d: Domain):
        self.d = d
        self.grown = np.zeros_like(d.n_c)
        self.left = np.zeros_like(d.n_c)
        for r in range(d.k):
            self.left[d.cover[r], d.cls[r]] += 1
        self.grown_classes = np.zeros(len(d.classes), np.int64)
        self.left_classes = np.bincount(d.cls, minlength=len(d.classes))

    def gains(self, r: int) -> tuple[np.ndarray, np.ndarray]:
        """Seven differences each, of adding rule r to the grown set and of dropping it from the other."""
        d, at, c = self.d, self.d.cover[r], self.d.cls[r]
        d.counters.marginal += 1
        n, own = d.n[at], d.n_c[at, c]
        a, b = self.grown[at], self.left[at]
        wrong = d.support[r] - d.correct[r]
        add = [-1, -d.length[r], -(n * a[:, c]).sum(), -(n * (a.sum(axis=1) - a[:, c])).sum(), float(self.grown_classes[c] == 0), -wrong, own[a[:, c] == 0].sum()]
        drop = [1, d.length[r], (n * (b[:, c] - 1)).sum(), (n * (b.sum(axis=1) - b[:, c])).sum(), -float(self.left_classes[c] == 1), wrong, -own[b[:, c] == 1].sum()]
        return np.array(add, float), np.array(drop, float)

    def keep(self, r: int) -> None:
        self.grown[self.d.cover[r], self.d.cls[r]] += 1
        self.grown_classes[self.d.cls[r]] += 1

    def drop(self, r: int) -> None:
        self.left[self.d.cover[r], self.d.cls[r]] -= 1
        self.left_classes[self.d.cls[r]] -= 1


def visiting_order(d: Domain, order: str, seed: int) -> list[int]:
    if order == "hashed":
        return sorted(range(d.k), key=lambda r: (draw(seed, d.keys[r]), d.keys[r]))
    if order == "support_desc":
        return sorted(range(d.k), key=lambda r: (-d.support[r], d.keys[r]))
    if order == "length_asc":
        return sorted(range(d.k), key=lambda r: (d.length[r], d.keys[r]))
    return list(range(d.k))


def support_map(frequent: DataFrame, features) -> dict:
    """Look-up of itemset counts: {values: n}, from a frame of at most MOST_PATTERNS frequent itemsets."""
    features = list(features)
    rows = frequent.select(*features, "n").limit(MOST_PATTERNS + 1).collect()
    if len(rows) > MOST_PATTERNS:
        raise TooLarge("more frequent itemsets than the driver takes; raise the support")
    return {tuple(r[f] for f in features): r.n for r in rows}


def joint_itemset(a, b) -> tuple | None:
    """Values of the itemset that tests what either one tests; None if they contradict each other."""
    out = []
    for x, y in zip(a, b):
        if x != FREE and y != FREE and x != y:
            return None
        out.append(y if x == FREE else x)
    return tuple(out)


def bounded_overlaps(d: Domain, r: int, chosen, least: float) -> tuple[float, float]:
    """Overlap of rule r with others of its own and of other classes by look-ups: nothing for rules that
    test a feature for different values, the joint itemset's count if the domain's support map has it (it
    holds those of at least `least` rows), else `least` (an upper bound). Counts hits and misses."""
    if d.support_map is None:
        raise ValueError("the domain has no support map: see support_map")
    same = cross = 0.0
    for o in chosen:
        if o == r:
            continue
        joint = joint_itemset(d.values[r], d.values[o])
        if joint is None:
            continue
        n = d.support_map.get(joint)
        if n is None:
            d.counters.map_misses += 1
            n = least
        else:
            d.counters.map_hits += 1
        if d.cls[r] == d.cls[o]:
            same += n
        else:
            cross += n
    return same, cross


def double_greedy(d: Domain, weights=(1,) * TERMS, seed: int = 7, order: str = "hashed", randomized: bool = True, bounded_from: float | None = None, gains: str = "counters"):
    """(chosen rule numbers, trace). Every rule is settled once: kept with probability in proportion to
    its clipped gain of being added against that of being dropped; kept if both are nil.

    gains: "counters" on patterns, or "trees" (`plans/treesuite.py`), with the same outcome."""
    if gains == "trees":
        from .treesuite import TreeState

        state = TreeState(d)
    else:
        state = State(d)
    w, trace = np.asarray(weights, float), []
    grown, left = set(), set(range(d.k))
    for step, r in enumerate(visiting_order(d, order, seed)):
        add, drop = state.gains(r)
        if bounded_from is not None:
            add[2:4] = [-x for x in bounded_overlaps(d, r, grown, bounded_from)]
            drop[2:4] = bounded_overlaps(d, r, left, bounded_from)
        a, b, u = max(float(add @ w), 0.0), max(float(drop @ w), 0.0), draw(seed, d.keys[r])
        kept = a + b == 0 or (u * (a + b) < a if randomized else a >= b)
        if kept:
            state.keep(r)
            grown.add(r)
        else:
            state.drop(r)
            left.discard(r)
        trace.append((step, d.keys[r], a, b, u, kept))
    return sorted(grown), trace


@dataclass
class Limits:
    evaluations: int = 10**9
    seconds: float = 3600.0


class OutOfBudget(Exception):
    pass


def local_search(d: Domain, weights=(1,) * TERMS, seed: int = 7, samples: int = 10, limits: Limits = Limits(), smooth: bool = True, evaluate=None):
    """(chosen, status). Smooth local search: gains are means over random sets biased to the working set;
    rules enter and leave while a gain passes 2 OPT / k^2; two final biases, the better set wins. With
    smooth=False the plain add / remove search. `evaluate` defaults to the counter-based objective
    (`RowEvaluator` gives one on the rows). Out of time or evaluations, the best set evaluated so far is
    returned, with status "timeout"."""
    began, calls, k = time.monotonic(), 0, d.k
    best: tuple = (-np.inf, ())

    def value(chosen) -> float:
        nonlocal calls, best
        calls += 1
        if calls > limits.evaluations or time.monotonic() - began > limits.seconds:
            raise OutOfBudget
        worth = evaluate(chosen) if evaluate else d.objective(chosen, weights)
        if worth > best[0]:
            best = (worth, tuple(sorted(chosen)))
        return worth

    def biased(own, delta, tag):
        return {r for r in range(k) if draw(seed, f"{tag}:{d.keys[r]}") < ((1 + delta) / 2 if r in own else (1 - delta) / 2)}

    def one(delta, final, tag):
        estimate = value(biased(set(), 0.0, f"{tag}:opt"))
        bar, own, turn = 2 * abs(estimate) / max(1, k) ** 2, set(), 0
        gain = lambda r: float(np.mean([value(q | {r}) - value(q - {r}) for q in (biased(own, delta, f"{tag}:{turn}:{s}") for s in range(samples))])) if smooth else value(own | {r}) - value(own - {r})
        while turn <= k * k:
            turn += 1
            move = next((r for r in range(k) if r not in own and gain(r) > bar), None)
            if move is not None:
                own.add(move)
                continue
            move = next((r for r in sorted(own) if gain(r) < -bar), None)
            if move is None:
                break
            own.discard(move)
        return biased(own, final, f"{tag}:final") if smooth else own

    try:
        found = [one(1 / 3, f, f"run{i}") for i, f in enumerate((1 / 3, -1.0))] if smooth else [one(0, 0, "plain")]
        return sorted(max(found, key=value)), "done", calls
    except OutOfBudget:
        return list(best[1]), "timeout", calls


class RowEvaluator:
    """The objective from scratch on the rows themselves: for each pair of chosen rules and each rule's
    cover all rows are scanned again, nothing is kept between calls. The cost profile of the published
    comparator, quadratic in the chosen rules and linear in the rows; for comparisons only."""

    def __init__(self, d: Domain, weights=(1,) * TERMS):
        self.d, self.weights = d, np.asarray(weights, float)
        pattern, cls = np.nonzero(d.n_c)
        counts = d.n_c[pattern, cls]
        self.rows, self.cls = np.repeat(pattern, counts), np.repeat(cls, counts)  # one entry a row

    def _cover(self, r: int) -> np.ndarray:
        return self.d.cover[r][self.rows]

    def terms(self, chosen) -> np.ndarray:
        d, chosen = self.d, sorted(chosen)
        n, k = len(self.rows), d.k
        same = cross = wrong = 0
        for i, a in enumerate(chosen):
            for b in chosen[i + 1 :]:
                both = int(np.count_nonzero(self._cover(a) & self._cover(b)))
                same, cross = (same + both, cross) if d.cls[a] == d.cls[b] else (same, cross + both)
        right = np.zeros(n, bool)
        for r in chosen:
            own = self._cover(r)
            wrong += int(np.count_nonzero(own & (self.cls != d.cls[r])))
            right |= own & (self.cls == d.cls[r])
        longest = int(d.length.max()) if k else 0
        return np.array([k - len(chosen), longest * k - d.length[chosen].sum(), n * k * k - same, n * k * k - cross, len({int(d.cls[r]) for r in chosen}), n * k - wrong, int(right.sum())], float)

    def __call__(self, chosen) -> float:
        return float(self.terms(chosen) @ self.weights)


def greedy_forward(d: Domain, weights=(1,) * TERMS):
    state, chosen, w = State(d), [], np.asarray(weights, float)
    while True:
        best = max(((float(state.gains(r)[0] @ w), -r) for r in range(d.k) if r not in chosen), default=(0, 0))
        if best[0] <= 0:
            return sorted(chosen)
        state.keep(-best[1])
        chosen.append(-best[1])


def brute_force(d: Domain, weights=(1,) * TERMS):
    """(best set, value); up to 16 rules."""
    if d.k > 16:
        raise ValueError("too many rules for exhaustive search")
    return max(((s, d.objective(s, weights)) for s in ([r for r in range(d.k) if bits[r]] for bits in product((0, 1), repeat=d.k))), key=lambda x: x[1])
