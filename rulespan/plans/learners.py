"""The two learners, their hybrids, and the decision-set model they return."""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.candidates import domain_classwise, domain_cross, global_support_map
from ..operators.patterns import class_counts, compact
from ..operators.prepare import FREE, decoded, encoded
from ..sources.tables import written
from .optimise import TERMS, Domain, Limits, RowEvaluator, TooLarge, double_greedy, greedy_forward, local_search, support_map


@dataclass
class DecisionSetModel:
    features: list
    rules: list  # dicts: values, cls, support, correct, precision; values and classes as encoded in patterns
    classes: list
    priors: dict
    default: str
    rows: int = 0

    def _match(self, rule):
        out = F.lit(True)
        for f, v in zip(self.features, rule["values"]):
            if v != FREE:
                out = out & (encoded(F.col(f)) == v)
        return out

    def _worth(self, rule, policy: str) -> float:
        if policy == "support":
            return float(rule["support"])
        if policy == "f1":
            return round(2.0 * rule["correct"] / (rule["support"] + self.priors[rule["cls"]] * self.rows), 6)
        return 1.0 if policy == "vote" else float(rule["precision"])

    def score(self, df: DataFrame, policy: str = "precision") -> DataFrame:
        """Adds covered, score_<i> for each class and predicted. Rules become columns: no join, no shuffle.
        A class scores its best matching rule's precision (or F1, or support; the number of its matching
        rules under "vote"); 0 if only others match; its prior if none does."""
        covered = F.lit(False)
        for r in self.rules:
            covered = covered | self._match(r)
        out = df.withColumn("covered", covered)
        for i, c in enumerate(self.classes):
            own = [F.when(self._match(r), F.lit(self._worth(r, policy))).otherwise(F.lit(0.0)) for r in self.rules if r["cls"] == c]
            best = sum(own[1:], own[0]) if own and policy == "vote" else F.greatest(*own) if len(own) > 1 else own[0] if own else F.lit(0.0)
            out = out.withColumn(f"score_{i}", F.when(F.col("covered"), best).otherwise(F.lit(float(self.priors[c]))))
        pick = F.lit(self.default)
        best = F.greatest(*(F.col(f"score_{i}") for i in range(len(self.classes)))) if len(self.classes) > 1 else F.col("score_0")
        for i in range(len(self.classes) - 1, -1, -1):
            pick = F.when(F.col(f"score_{i}") == best, F.lit(self.classes[i])).otherwise(pick)
        return out.withColumn("predicted", F.when(F.col("covered"), pick).otherwise(F.lit(self.default)))

    def explain(self, df: DataFrame) -> DataFrame:
        """The matching rules of each row."""
        texts = [F.when(self._match(r), F.lit(self.text(r))) for r in self.rules]
        return df.withColumn("rules", F.array_compact(F.array(*texts)) if texts else F.array().cast("array<string>"))

    def text(self, rule) -> str:
        tests = [f"{f} = {decoded(v)}" for f, v in zip(self.features, rule["values"]) if v != FREE]
        return f"if {' and '.join(tests)} then {decoded(rule['cls'])}"

    def format_rules(self) -> str:
        return "\n".join([*(f"{self.text(r)}  [{r['precision']:.2f}, {r['support']}]" for r in self.rules), f"else {self.default}"])

    def save(self, spark: SparkSession, path: str) -> None:
        spark.createDataFrame([(json.dumps(self.__dict__),)], "model string").coalesce(1).write.mode("overwrite").text(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> "DecisionSetModel":
        return DecisionSetModel(**json.loads(spark.read.text(path).first().value))


def model_of(d: Domain, chosen) -> DecisionSetModel:
    """Default: the commonest class of the uncovered training rows, else of all."""
    hit = d.cover[list(chosen)].any(axis=0) if len(chosen) else d.n < 0
    open_rows, total = d.n_c[~hit].sum(axis=0), d.n_c.sum(axis=0)
    base = open_rows if open_rows.sum() else total
    default = d.classes[max(range(len(d.classes)), key=lambda i: (base[i], -i))]
    rules = [{"values": list(d.values[r]), "cls": d.classes[d.cls[r]], "support": int(d.support[r]), "correct": int(d.correct[r]), "precision": round(float(d.correct[r] / d.support[r]), 6)} for r in chosen]
    return DecisionSetModel(list(d.features), rules, list(d.classes), {c: float(x / total.sum()) for c, x in zip(d.classes, total)}, default, int(total.sum()))


def domain_of(patterns: DataFrame, features, pct: int, domain: str = "classwise", max_len: int | None = None, miner: str = "cube", bounded: bool = False, merged: bool = False) -> Domain:
    """Candidates and patterns on the driver. bounded: with the look-up map of frequent itemsets. merged:
    patterns that no candidate tells apart as one."""
    build = {"classwise": domain_classwise, "cross": domain_cross}[domain]
    d = Domain.collect(build(patterns, features, pct, max_len, miner), patterns, features, merged)
    if bounded:
        d.support_map = support_map(global_support_map(patterns, features, pct), features)
    return d


def bounded_from(patterns: DataFrame, pct: int) -> float:
    """Support from which the bounded overlap charges: half of pct % of the smallest class."""
    return pct / 200 * class_counts(patterns).agg(F.min("n_c")).first()[0]


def learn(
    df: DataFrame,
    features,
    pct: int = 20,
    weights=(1,) * TERMS,
    seed: int = 7,
    domain: str = "classwise",
    maximiser: str = "double_greedy",
    overlap: str = "exact",
    order: str = "hashed",
    limits: Limits = Limits(),
    max_len: int | None = None,
    miner: str = "cube",
    gains: str = "counters",
    evaluator: str = "counters",
    beyond: str = "blocks",
):
    """(model, domain, chosen, status). Defaults are the fast learner. The published comparator is
    domain="cross", miner="levelwise", maximiser="local_search", evaluator="rows"; the rest are hybrids.

    miner: "cube", "levelwise" or "growth" (tens of attributes). gains: "counters" or "trees".
    overlap: "exact", or "bounded" by the map of frequent itemsets. evaluator: of the local searches.
    beyond: what happens to the default maximiser where the domain does not fit the driver: "blocks"
    settles rules over the distributed patterns (domain is None then), "raise" raises TooLarge."""
    # with many attributes there can be about as many patterns as rows: files, read column by column, no cache
    patterns = compact(df, features).persist() if miner == "cube" else written(compact(df, features), "patterns")
    try:
        bound = bounded_from(patterns, pct) if overlap == "bounded" else None
        try:
            d = domain_of(patterns, features, pct, domain, max_len, miner, overlap == "bounded", merged=True)
        except TooLarge:
            if beyond != "blocks" or maximiser != "double_greedy" or overlap != "exact":
                raise
            from .blocks import block_double_greedy

            build = {"classwise": domain_classwise, "cross": domain_cross}[domain]
            model, keys, _ = block_double_greedy(build(patterns, features, pct, max_len, miner), patterns, features, weights, seed, order)
            return model, None, keys, "done in blocks"
    finally:
        patterns.unpersist()
    status = "done"
    if maximiser in ("double_greedy", "deterministic"):
        chosen, _ = double_greedy(d, weights, seed, order, maximiser == "double_greedy", bound, gains)
    elif maximiser == "forward":
        chosen = greedy_forward(d, weights)
    else:
        evaluate = RowEvaluator(d, weights) if evaluator == "rows" else None
        chosen, status, _ = local_search(d, weights, seed, limits=limits, smooth=maximiser == "local_search", evaluate=evaluate)
    return model_of(d, chosen), d, chosen, status
