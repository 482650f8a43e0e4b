"""Accuracy and interpretability measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _running(by: DataFrame, key: str, sums, descending: bool = False, ranges: int = 64) -> DataFrame:
    """Adds `before_<c>`, the sum of c over rows earlier in the order of `key`. Rows are dealt by ranges of
    the key; a range's own running sum is a window in it, the sums of earlier ranges are one small table."""
    cuts = by.agg(F.percentile_approx(key, [i / ranges for i in range(1, ranges)], 1000).alias("cuts"))
    dealt = by.crossJoin(F.broadcast(cuts)).withColumn("_range", F.size(F.filter(F.coalesce("cuts", F.array().cast(f"array<{dict(by.dtypes)[key]}>")), lambda x: x < F.col(key)))).drop("cuts")
    order = lambda c: F.desc(c) if descending else F.asc(c)
    whole = dealt.groupBy("_range").agg(*(F.sum(c).alias(f"_all_{c}") for c in sums))
    earlier = Window.orderBy(order("_range")).rowsBetween(Window.unboundedPreceding, -1)  # at most `ranges` rows
    whole = whole.select("_range", *(F.coalesce(F.sum(f"_all_{c}").over(earlier), F.lit(0)).alias(f"_to_{c}") for c in sums))
    own = Window.partitionBy("_range").orderBy(order(key)).rowsBetween(Window.unboundedPreceding, -1)
    out = dealt.join(F.broadcast(whole), "_range")
    return out.select(*by.columns, *((F.coalesce(F.sum(c).over(own), F.lit(0)) + F.col(f"_to_{c}")).alias(f"before_{c}") for c in sums))


def auc(scored: DataFrame, score: str = "score", target: str = "target", weight: str | None = None) -> DataFrame:
    """Rank statistic, ties half. Rows are summed by distinct score first; the running sum goes by ranges of scores."""
    w = F.col(weight) if weight else F.lit(1)
    by = scored.groupBy(F.col(score).alias("s")).agg(F.sum(F.when(F.col(target) == 1, w).otherwise(0)).alias("pos"), F.sum(F.when(F.col(target) == 1, 0).otherwise(w)).alias("neg"))
    return _running(by, "s", ["neg"]).agg(F.round(F.try_divide(F.sum(F.col("pos") * (F.col("before_neg") + F.col("neg") / 2)), F.sum("pos") * F.sum("neg")), 6).alias("auc"))


def roc(scored: DataFrame, score: str = "score", target: str = "target") -> DataFrame:
    by = scored.groupBy(F.col(score).alias("s")).agg(F.sum(F.when(F.col(target) == 1, 1).otherwise(0)).alias("pos"), F.sum(F.when(F.col(target) == 1, 0).otherwise(1)).alias("neg"))
    run = _running(by, "s", ["pos", "neg"], descending=True)
    return run.select(F.round("s", 6).alias("threshold"), (F.col("before_pos") + F.col("pos")).alias("tp"), (F.col("before_neg") + F.col("neg")).alias("fp"))


def one_versus_rest(scored: DataFrame, classes) -> DataFrame:
    """All (row, class) pairs: score and target."""
    pairs = F.explode(F.array(*(F.struct(F.lit(c).alias("c"), F.col(f"score_{i}").alias("score")) for i, c in enumerate(classes))))
    return scored.select("cls", pairs.alias("p")).select("p.score", F.when(F.col("cls") == F.col("p.c"), 1).otherwise(0).alias("target"))


def auc_micro(scored: DataFrame, classes) -> DataFrame:
    return auc(one_versus_rest(scored, classes))


def f1(scored: DataFrame, positive: str) -> DataFrame:
    t, p = F.col("cls") == positive, F.col("predicted") == positive
    return scored.agg((2 * F.count_if(t & p)).alias("a"), (2 * F.count_if(t & p) + F.count_if(~t & p) + F.count_if(t & ~p)).alias("b")).select(F.round(F.coalesce(F.try_divide("a", "b"), F.lit(0.0)), 6).alias("f1"))


def accuracy(scored: DataFrame) -> DataFrame:
    """Also the micro-averaged one-versus-rest F1 of one predicted class a row."""
    return scored.agg(F.round(F.avg((F.col("cls") == F.col("predicted")).cast("double")), 6).alias("accuracy"))


def confusion(scored: DataFrame, classes) -> DataFrame:
    return scored.groupBy("cls").pivot("predicted", list(classes)).agg(F.count(F.lit(1))).na.fill(0)


def ceiling(patterns: DataFrame, features) -> DataFrame:
    """Best accuracy any classifier can reach on these features."""
    best = patterns.groupBy(*features).agg(F.max("n").alias("best"), F.sum("n").alias("n"))
    return best.agg(F.round(F.sum("best") / F.sum("n"), 6).alias("ceiling"))


def majority(patterns: DataFrame) -> DataFrame:
    by = patterns.groupBy("cls").agg(F.sum("n").alias("n"))
    return by.agg(F.round(F.max("n") / F.sum("n"), 6).alias("majority"))


def interpretability(d, chosen) -> dict[str, float]:
    """The five measures, from a Domain's counters."""
    total, size = int(d.n.sum()), len(chosen)
    h = d.cover[list(chosen)].sum(axis=0) if size else d.n * 0
    pairs = size * (size - 1) / 2
    return {
        "fraction_overlap": float((d.n * (h * (h - 1) // 2)).sum() / pairs / total) if pairs else 0.0,
        "fraction_uncovered": float(d.n[h == 0].sum() / total),
        "average_length": float(d.length[list(chosen)].mean()) if size else 0.0,
        "rule_count": float(size),
        "class_fraction": len(set(d.cls[list(chosen)])) / len(d.classes) if size else 0.0,
    }


def summarise(results: DataFrame) -> DataFrame:
    """Mean and standard deviation of each measure over seeds."""
    keys = [c for c in results.columns if c not in ("seed", "value")]
    return results.groupBy(*keys).agg(F.round(F.avg("value"), 6).alias("mean"), F.round(F.stddev_samp("value"), 6).alias("std"), F.count("*").alias("runs"))


def objective_rows(rows: DataFrame, rules: list[dict], features, k: int, longest: int) -> dict[str, float]:
    """The seven terms of a set, evaluated on the rows themselves instead of patterns: the cost profile
    of an evaluation from scratch. Rules are dicts of feature values, cls, len, support and correct."""
    from .prepare import FREE

    classes = sorted({r["cls"] for r in rules})
    match = lambda r: F.expr(" and ".join(f"`{f}` = '{r[f]}'" for f in features if r[f] != FREE) or "true").cast("bigint")
    out = rows.select("cls", *(sum((match(r) for r in rules if r["cls"] == c), F.lit(0)).cast("bigint").alias(f"h{i}") for i, c in enumerate(classes)))
    h = [F.col(f"h{i}") for i in range(len(classes))]
    same = sum((x * (x - 1) / 2 for x in h), F.lit(0.0))
    every = sum(h[1:], h[0]) if h else F.lit(0)
    right = F.lit(False)
    for x, c in zip(h, classes):
        right = right | ((F.col("cls") == c) & (x > 0))
    n, s, a, hit = out.agg(F.count("*"), F.sum(same), F.sum(every * (every - 1) / 2), F.sum(right.cast("bigint"))).first()
    wrong = sum(r["support"] - r["correct"] for r in rules)
    return {"f1": k - len(rules), "f2": longest * k - sum(r["len"] for r in rules), "f3": n * k * k - (s or 0), "f4": n * k * k - ((a or 0) - (s or 0)), "f5": len(classes), "f6": n * k - wrong, "f7": hit or 0}
