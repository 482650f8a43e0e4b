"""Experiments: run times, accuracy, rewards, readability, speed-up, feasible sizes and footprint of the
learners and baselines.

    python -m rulespan.plans.experiments SF_DIR [SECONDS]

prints one JSON line for each result (task, method, measure, value) at full scope: all workloads, methods,
supports and ten seeds, with SECONDS (default 3600) as time limit of a comparator's run. `search_P` is the
comparator as published: level-wise mining of the whole table at P %, every class, smooth local search,
objective evaluated on the rows."""

from __future__ import annotations

import resource
import statistics
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import metrics
from ..operators.patterns import compact
from ..operators.prepare import sample_fraction, split
from ..sources.tasks import TASKS
from . import tuning
from .baselines import fit_baseline
from .learners import domain_of, learn
from .optimise import Limits, RowEvaluator, double_greedy, local_search
from .treesuite import TreeState

SCHEMA = "task string, method string, measure string, value double"
WORKLOADS = (("chat_user", 1.0), ("line_value", 0.01), ("line_value", 0.1), ("line_value", 1.0), ("doc_lang", 1.0))
METHODS = ("fast_10", "fast_20", "search_10", "search_20", "lr", "dt", "rf", "gbt", "nn")
SEEDS = tuple(range(10))


def _workload(spark, sf_dir, name: str, fraction: float) -> DataFrame:
    rows = TASKS[name].frame(spark, sf_dir)
    # another seed than the split's: rows sampled and split by the same draw would all be training rows
    return rows if fraction == 1 else sample_fraction(rows, fraction, seed=1000)


def _tuned(train: DataFrame, valid: DataFrame, features, pct: int, trials: int = 25, domain: str = "classwise"):
    """Weights by the Parzen search: learnt on the training patterns, scored by AUC on the validation ones."""
    fn = tuning.trial(*tuning.validation_domain(compact(train, features), compact(valid, features), features, pct, domain))
    return max(tuning.tune_tpe(fn, n_trials=trials), key=lambda t: t[1])[0]


def _mean(values) -> float:
    return round(statistics.mean(values), 5)


def _summary(spark: SparkSession, found: dict) -> DataFrame:
    """found: {(task, method, measure): values over seeds}. Means, and sample deviations as `<measure>_std`."""
    out = [(*key, _mean(v)) for key, v in found.items()]
    out += [(t, m, f"{measure}_std", round(statistics.stdev(v), 5)) for (t, m, measure), v in found.items() if len(v) > 1]
    return spark.createDataFrame(out, SCHEMA)


def _quality(scored: DataFrame, task, classes, column) -> tuple[float, float]:
    """AUC and F1, micro one-versus-rest where there are more than two classes."""
    if len(classes) > 2:
        pairs = scored.select(F.explode(F.array(*(F.struct(column(c).alias("score"), (F.col("cls") == c).cast("int").alias("target"), (F.col("predicted") == c).cast("int").alias("said")) for c in classes))).alias("x")).select("x.*")
        tp, other = pairs.agg(F.sum(F.col("target") * F.col("said")), F.sum("target") + F.sum("said")).first()
        return metrics.auc(pairs).first()[0], 2 * tp / other
    one = scored.select(column(task.positive).alias("score"), (F.col("cls") == task.positive).cast("int").alias("target"))
    return metrics.auc(one).first()[0], metrics.f1(scored, task.positive).first()[0]


def compare(spark: SparkSession, sf_dir: str, workloads=WORKLOADS, methods=METHODS, seeds=(7,), limits: Limits = Limits()) -> DataFrame:
    """Learning time in seconds, AUC and F1 on held-out rows (60 / 20 / 20): mean over the seeds, and with
    several of them the sample deviation as `<measure>_std`.

    `fast_P` learns at P % support with weights searched on the validation split (the search is not in the
    time); `search_P` with all weights 1, its share of runs out of time is the measure `timeout`; the others
    are baselines on the compacted rows."""
    from pyspark.ml.functions import vector_to_array

    found: dict = {}
    for name, fraction in workloads:
        task = TASKS[name]
        for seed in seeds:
            parts = split(_workload(spark, sf_dir, name, fraction), seed=seed).persist()
            train, valid, test = (parts.where(F.col("split") == x) for x in ("train", "valid", "test"))
            classes = sorted(r.cls for r in train.select("cls").distinct().collect())
            for method in methods:
                kind, _, pct = method.partition("_")
                status = "done"
                if kind == "fast":
                    weights = _tuned(train, valid, task.features, int(pct))
                    began = time.perf_counter()
                    model = learn(train, task.features, int(pct), weights, seed)[0]
                elif kind == "search":
                    began = time.perf_counter()
                    model, _, _, status = learn(train, task.features, int(pct), seed=seed, domain="cross", miner="levelwise", maximiser="local_search", evaluator="rows", limits=limits)
                else:
                    began = time.perf_counter()
                    scored = fit_baseline(method, compact(train, task.features), task.features, seed)(test)
                took = time.perf_counter() - began
                if kind in ("fast", "search"):
                    scored, column = model.score(test), lambda c, m=model: F.col(f"score_{m.classes.index(c)}")
                else:
                    column = lambda c, k=classes: vector_to_array("probability")[k.index(c)]
                auc, f1 = _quality(scored, task, classes, column)
                measures = [("seconds", took), ("auc", auc), ("f1", f1)] + ([("timeout", float(status != "done"))] if kind == "search" else [])
                for measure, v in measures:
                    found.setdefault((f"{name}:{fraction:g}", method, measure), []).append(float("nan" if v is None else v))
            parts.unpersist()
    return _summary(spark, found)


def reward(spark: SparkSession, sf_dir: str, name: str = "chat_user", supports=(10, 20), seeds=SEEDS, limits: Limits = Limits()) -> DataFrame:
    """Terms and objective of the fast learner over the comparator's, same weights, each on its own
    candidates: ratio of the means over seeds, and the deviation of the ratios of single seeds."""
    found: dict = {}
    task = TASKS[name]
    patterns = compact(task.frame(spark, sf_dir), task.features).persist()
    for pct in supports:
        own = domain_of(patterns, task.features, pct)
        whole = domain_of(patterns, task.features, pct, "cross", miner="levelwise")
        for seed in seeds:
            fast = own.terms(double_greedy(own, seed=seed)[0])
            chosen, status, _ = local_search(whole, seed=seed, limits=limits, evaluate=RowEvaluator(whole))
            slow = whole.terms(chosen)
            measures = [(f"f{i + 1}", a / b if b else float("nan")) for i, (a, b) in enumerate(zip(fast, slow))] + [("f", fast.sum() / slow.sum()), ("timeout", float(status != "done"))]
            for measure, v in measures:
                found.setdefault((name, f"ratio_{pct}", measure), []).append(float(v))
    patterns.unpersist()
    return _summary(spark, found)


def speedup(spark: SparkSession, sf_dir: str, supports=tuple(range(1, 21)), name: str = "chat_user", limits: Limits = Limits()) -> DataFrame:
    """Seconds of both maximisers, each on its own candidates, at each support, and their ratio (a lower
    bound where the comparator ran out of time); `learner_seconds` includes the Spark jobs of the fast one."""
    out, task = [], TASKS[name]
    rows = task.frame(spark, sf_dir)
    patterns = compact(rows, task.features).persist()
    for pct in supports:
        began = time.perf_counter()
        learn(rows, task.features, pct)
        whole_fast = time.perf_counter() - began
        d, wide = domain_of(patterns, task.features, pct), domain_of(patterns, task.features, pct, "cross", miner="levelwise")
        began = time.perf_counter()
        double_greedy(d)
        fast = time.perf_counter() - began
        began = time.perf_counter()
        status = local_search(wide, limits=limits, evaluate=RowEvaluator(wide))[1]
        slow = time.perf_counter() - began
        measures = (("candidates", float(d.k)), ("comparator_candidates", float(wide.k)), ("fast_seconds", fast), ("learner_seconds", whole_fast), ("search_seconds", slow), ("timeout", float(status != "done")), ("ratio", slow / fast))
        out += [(name, f"support {pct}", m, round(v, 5)) for m, v in measures]
    patterns.unpersist()
    return spark.createDataFrame(out, SCHEMA)


def readability(spark: SparkSession, sf_dir: str, name: str = "chat_user", supports=(10, 20), seeds=SEEDS, limits: Limits = Limits(20_000, 60)) -> DataFrame:
    """The five readability measures: the fast learner with weights of the Parzen search, the comparator
    with those of coordinate ascent (its search evaluates by counters here, `limits` for each run), both
    searched on the validation split of each seed."""
    found: dict = {}
    task = TASKS[name]
    for seed in seeds:
        parts = split(task.frame(spark, sf_dir), seed=seed).persist()
        train, valid = (compact(parts.where(F.col("split") == x), task.features) for x in ("train", "valid"))
        for pct in supports:
            for method, domain in (("fast", "classwise"), ("search", "cross")):
                d, held = tuning.validation_domain(train, valid, task.features, pct, domain)
                if method == "fast":
                    weights = max(tuning.tune_tpe(tuning.trial(d, held, seed), n_trials=25), key=lambda t: t[1])[0]
                    chosen = double_greedy(d, weights, seed)[0]
                else:
                    short = Limits(limits.evaluations // 10, limits.seconds / 10)
                    weights = max(tuning.tune_coordinate(tuning.trial(d, held, seed, short), grid=(1, 100), rounds=1), key=lambda t: t[1])[0]
                    chosen = local_search(d, weights, seed, limits=limits)[0]
                for measure, v in metrics.interpretability(d, chosen).items():
                    found.setdefault((name, f"{method}_{pct}", measure), []).append(float(v))
        parts.unpersist()
    return _summary(spark, found)


def feasible(spark: SparkSession, sf_dir: str, name: str = "line_value", pct: int = 10, start: int = 50, most: int = 1_000_000, limits: Limits = Limits(10**9, 60)) -> DataFrame:
    """Largest number of rows, doubled from `start`, for which the comparator ends within `limits`, and the
    seconds of either learner at each size. The table's own size bounds the search."""
    task, out, largest = TASKS[name], [], 0
    rows = task.frame(spark, sf_dir)
    total = rows.count()
    size = start
    while size <= min(total, most):
        part = sample_fraction(rows, size / total, seed=1000).persist()
        began = time.perf_counter()
        status = learn(part, task.features, pct, domain="cross", miner="levelwise", maximiser="local_search", evaluator="rows", limits=limits)[3]
        slow = time.perf_counter() - began
        began = time.perf_counter()
        learn(part, task.features, pct)
        out += [(name, f"rows {size}", m, round(float(v), 5)) for m, v in (("search_seconds", slow), ("fast_seconds", time.perf_counter() - began), ("timeout", status != "done"))]
        part.unpersist()
        if status != "done":
            break
        largest, size = size, 2 * size
    return spark.createDataFrame([*out, (name, f"search_{pct}", "largest_rows", float(largest))], SCHEMA)


def footprint(spark: SparkSession, sf_dir: str, name: str = "line_value", pct: int = 10) -> DataFrame:
    """Bytes that the learner keeps on the driver, and the peak of its Python process, against the bytes on
    disk of the tables read, rows and patterns; nodes of the four trees of all classes."""
    task = TASKS[name]
    rows = task.frame(spark, sf_dir)
    d = domain_of(compact(rows, task.features), task.features, pct)
    trees = TreeState(d)
    nodes = sum(n for suite in trees.suites for n, _ in suite.sizes().values())
    held = d.cover.nbytes + d.n.nbytes + 3 * d.n_c.nbytes
    disk = sum(int(str(p.stats().sizeInBytes())) for p in _leaves(rows._jdf.queryExecution().optimizedPlan()))
    peak = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss * 1024
    measures = (("rows", d.n.sum()), ("patterns", len(d.n)), ("candidates", d.k), ("bytes", held), ("tree_nodes", nodes), ("process_bytes", peak), ("disk_bytes", disk))
    return spark.createDataFrame([(name, f"fast_{pct}", m, float(v)) for m, v in measures], SCHEMA)


def _leaves(plan):
    children = [plan.children().apply(i) for i in range(plan.children().length())]
    return [plan] if not children else [x for c in children for x in _leaves(c)]


if __name__ == "__main__":
    import json
    import sys

    session = SparkSession.builder.getOrCreate()
    budget = Limits(10**9, float(sys.argv[2]) if len(sys.argv) > 2 else 3600.0)
    for step, options in ((compare, {"seeds": SEEDS, "limits": budget}), (reward, {"limits": budget}), (speedup, {"limits": budget}), (readability, {}), (feasible, {"limits": budget}), (footprint, {})):
        for r in step(session, sys.argv[1], **options).collect():
            print(json.dumps(r.asDict()), flush=True)
