"""Search for the seven weights: Parzen estimator, coordinate ascent, random and grid search.

A trial learns on the compacted patterns of the training split and is scored by its AUC on those of the
validation split, both held as arrays, so it scans no rows. `parallel_trials` spreads independent trials
over the cluster.
"""

from __future__ import annotations

from itertools import product

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.candidates import domain_classwise, domain_cross
from .optimise import TERMS, Domain, double_greedy, local_search

LOW, HIGH = 0.0, 3.0  # weights 1..1000, searched on a log10 scale


def weighted_auc(score: np.ndarray, pos: np.ndarray, neg: np.ndarray) -> float:
    order = np.argsort(score, kind="stable")
    s, pos, neg = score[order], pos[order].astype(float), neg[order].astype(float)
    start = np.flatnonzero(np.append(True, s[1:] != s[:-1]))
    p, q = np.add.reduceat(pos, start), np.add.reduceat(neg, start)
    below = np.append(0, np.cumsum(q)[:-1])
    total = p.sum() * q.sum()
    return float((p * (below + q / 2)).sum() / total) if total else 0.5


def pattern_scores(d: Domain, chosen) -> np.ndarray:
    """patterns x classes: best precision of matching rules; priors where none matches."""
    out = np.zeros(d.n_c.shape)
    for r in chosen:
        out[d.cover[r], d.cls[r]] = np.maximum(out[d.cover[r], d.cls[r]], d.correct[r] / d.support[r])
    open_rows = ~d.cover[list(chosen)].any(axis=0) if len(chosen) else np.ones(len(d.n), bool)
    out[open_rows] = d.n_c.sum(axis=0) / d.n.sum()
    return out


def pattern_auc(d: Domain, chosen, held: np.ndarray | None = None) -> float:
    """Micro-averaged one-versus-rest AUC on the domain's patterns or on held-out counts of them."""
    counts = d.n_c if held is None else held
    score = pattern_scores(d, chosen)
    return weighted_auc(score.ravel(), counts.ravel(), (counts.sum(axis=1)[:, None] - counts).ravel())


def validation_domain(train: DataFrame, valid: DataFrame, features, pct: int, domain: str = "classwise", max_len: int | None = None):
    """(domain, held): candidates and counts of the training patterns; the patterns that only the validation
    split has stand in it with no training rows, and held has the validation counts of all of them."""
    features = list(features)
    rules = {"classwise": domain_classwise, "cross": domain_cross}[domain](train, features, pct, max_len)
    marked = train.withColumn("held", F.lit(0).cast("bigint")).unionByName(valid.withColumn("held", F.col("n")).withColumn("n", F.lit(0).cast("bigint")))
    both = marked.groupBy(*features, "cls").agg(F.sum("n").alias("n"), F.sum("held").alias("held")).persist()
    d = Domain.collect(rules, both.drop("held"), features)
    place = {tuple(v): i for i, v in enumerate(d.pattern_values)}
    held = np.zeros_like(d.n_c)
    for r in both.where("held > 0").collect():  # no more rows than the domain has patterns
        held[place[tuple(r[f] for f in features)], d.classes.index(r.cls)] += r.held
    both.unpersist()
    return d, held


def trial(d: Domain, held=None, seed: int = 7, limits=None):
    """Weights -> AUC of the set learnt with them: on `held` counts, else on the training patterns. With
    limits the set is the local search's, else the double greedy's."""
    chosen = lambda weights: double_greedy(d, weights, seed)[0] if limits is None else local_search(d, weights, seed, limits=limits)[0]
    return lambda weights: pattern_auc(d, chosen(weights), held)


def parallel_trials(spark: SparkSession, fn, points) -> list:
    """(weights, target) of independent trials, one task for each few of them."""
    import pandas as pd

    rows = [(i, [float(x) for x in w]) for i, w in enumerate(points)]
    if not rows:
        return []

    def run(batches):
        for b in batches:
            yield pd.DataFrame({"trial": b.trial, "target": [float(fn(np.array(w))) for w in b.weights]})

    frame = spark.createDataFrame(rows, "trial int, weights array<double>").repartition(min(len(rows), max(1, spark.sparkContext.defaultParallelism)), "trial")
    found = {r.trial: r.target for r in frame.mapInPandas(run, "trial int, target double").collect()}
    return [(np.array(w), found[i]) for i, w in rows]


def random_points(n_trials: int = 20, seed: int = 0) -> list:
    rng = np.random.default_rng(seed)
    return [(10 ** rng.uniform(LOW, HIGH, TERMS)) for _ in range(n_trials)]


def tune_random(fn, n_trials: int = 20, seed: int = 0):
    return [(w, fn(w)) for w in random_points(n_trials, seed)]


def tune_grid(fn, values=(1, 100), terms=(0, 2, 6)):
    out = []
    for combo in product(values, repeat=len(terms)):
        w = np.ones(TERMS)
        w[list(terms)] = combo
        out.append((w, fn(w)))
    return out


def _density(x: np.ndarray, points: np.ndarray) -> np.ndarray:
    """Log density of a truncated Gaussian mixture on the points, with one broad component."""
    centres = np.append(points, (LOW + HIGH) / 2)
    spread = np.full(len(centres), max((HIGH - LOW) / max(1, len(points)) ** 0.5, 0.1))
    spread[-1] = HIGH - LOW
    z = (x[:, None] - centres) / spread
    return np.log(np.mean(np.exp(-0.5 * z**2) / spread, axis=1) + 1e-300)


def tune_tpe(fn, n_trials: int = 40, startup: int = 15, gamma: float = 0.25, candidates: int = 24, seed: int = 0):
    """Trials (weights, target). Later trials draw from the density of the best quarter and take the
    candidate with the largest ratio to the density of the others."""
    rng = np.random.default_rng(seed)
    xs, ys = [], []
    for t in range(n_trials):
        if t < startup:
            x = rng.uniform(LOW, HIGH, TERMS)
        else:
            order = np.argsort(-np.array(ys), kind="stable")
            cut = max(2, int(np.ceil(gamma * len(ys))))
            good, bad = np.array(xs)[order[:cut]], np.array(xs)[order[cut:]]
            x = np.empty(TERMS)
            for j in range(TERMS):
                pool = np.clip(rng.choice(good[:, j], candidates) + rng.normal(0, (HIGH - LOW) / len(good) ** 0.5 / 2, candidates), LOW, HIGH)
                x[j] = pool[np.argmax(_density(pool, good[:, j]) - _density(pool, bad[:, j]))]
        xs.append(x)
        ys.append(fn(10**x))
    return [(10**x, y) for x, y in zip(xs, ys)]


def tune_coordinate(fn, grid=(0, 1, 10, 100, 1000), rounds: int = 3):
    w = np.ones(TERMS)
    trials = [(w.copy(), fn(w))]
    for _ in range(rounds):
        before = max(y for _, y in trials)
        for j in range(TERMS):
            own = []
            for g in grid:
                x = w.copy()
                x[j] = g
                own.append((x, fn(x)))
            trials += own
            w = max(own, key=lambda t: t[1])[0]
        if max(y for _, y in trials) <= before:
            break
    return trials
