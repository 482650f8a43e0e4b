"""Candidate rules: thresholds, support maps, domains, rule statistics.

A rule key is the encoded feature values joined by '|' ('*' if free), then '=>' and the class.
Thresholds are percentages compared in whole numbers, so no engine rounds them differently.

Itemsets come from one of three miners: "cube" counts every itemset that occurs (2^M - 1 groupings,
for few attributes), "levelwise" and "growth" only frequent ones (for tens of attributes).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import written
from .mining import count_itemsets, mine_growth, mine_levelwise, supports
from .patterns import class_counts

MINERS = ("cube", "levelwise", "growth")


def rule_key(features):
    return F.concat(F.concat_ws("|", *features), F.lit("=>"), F.col("cls"))


def class_support_map(patterns: DataFrame, features, max_len: int | None = None) -> DataFrame:
    """Counts of every itemset in each class, unfiltered: cls, features, n, len."""
    return supports(patterns, features, ("cls",), max_len)


def _frequent(patterns: DataFrame, features, least: float, miner: str, max_len: int | None) -> DataFrame:
    if miner == "cube":
        return supports(patterns, features, (), max_len).where(F.col("n") >= least)
    if miner not in MINERS:
        raise ValueError(f"miner is one of {MINERS}")
    return (mine_levelwise if miner == "levelwise" else mine_growth)(patterns, features, least, max_len)


def mine_per_class(patterns: DataFrame, features, pct: int, max_len: int | None = None, miner: str = "cube") -> DataFrame:
    """Itemsets of each class with 100 n >= pct n_c: cls, features, n, len. All miners give the same rows."""
    if miner == "cube":
        return class_support_map(patterns, features, max_len).join(F.broadcast(class_counts(patterns)), "cls").where(F.col("n") * 100 >= F.col("n_c") * pct).drop("n_c")
    parts = []
    for r in class_counts(patterns).collect():  # one row a class
        own = _frequent(patterns.where(F.col("cls") == r.cls), features, -(-r.n_c * pct // 100), miner, max_len)
        parts.append(own.select(F.lit(r.cls).alias("cls"), *features, "n", "len"))
    return reduce(DataFrame.unionByName, parts) if parts else class_support_map(patterns, features, max_len)


def global_support_map(patterns: DataFrame, features, pct: int, max_len: int | None = None) -> DataFrame:
    """Itemsets with 200 n >= pct min(n_c): every itemset frequent in a class is among them."""
    least = class_counts(patterns).agg(F.min("n_c").alias("least"))
    return supports(patterns, features, (), max_len).crossJoin(F.broadcast(least)).where(F.col("n") * 200 >= F.col("least") * pct).drop("least")


def _with_measures(df: DataFrame, features) -> DataFrame:
    out = df.withColumn("incorrect", F.col("support") - F.col("correct"))
    return out.withColumn("precision", F.round(F.col("correct") / F.col("support"), 6)).withColumn("rule_key", rule_key(features))


def rule_stats(pairs: DataFrame, class_map: DataFrame, features) -> DataFrame:
    """Adds support, correct, incorrect and precision to (features, len, cls)."""
    cover = class_map.groupBy(*features).agg(F.sum("n").alias("support"))
    out = pairs.join(cover, list(features)).join(class_map.select(*features, "cls", F.col("n").alias("correct")), [*features, "cls"], "left")
    return _with_measures(out.withColumn("correct", F.coalesce("correct", F.lit(0).cast("bigint"))), features)


def domain_classwise(patterns: DataFrame, features, pct: int, max_len: int | None = None, miner: str = "cube") -> DataFrame:
    """Every class-frequent itemset with its class."""
    if miner != "cube":
        mined = written(mine_per_class(patterns, features, pct, max_len, miner).select(*features, "len", "cls"), "mined")  # read three times
        return rule_stats(mined, count_itemsets(mined, patterns, features), features)
    # one cube: the counts of an itemset in all classes meet in one window
    every = Window.partitionBy(*features)
    counted = class_support_map(patterns, features, max_len).withColumn("support", F.sum("n").over(every))
    frequent = counted.join(F.broadcast(class_counts(patterns)), "cls").where(F.col("n") * 100 >= F.col("n_c") * pct)
    return _with_measures(frequent.select(*features, "len", "cls", "support", F.col("n").alias("correct")), features)


def domain_cross(patterns: DataFrame, features, pct: int, max_len: int | None = None, miner: str = "cube") -> DataFrame:
    """Every itemset frequent in the whole table with every class."""
    classes = F.broadcast(patterns.select("cls").distinct())
    if miner != "cube":
        total = patterns.agg(F.sum("n")).first()[0] or 0
        frequent = written(_frequent(patterns, features, -(-total * pct // 100), miner, max_len).drop("n"), "mined")
        return rule_stats(frequent.crossJoin(classes), count_itemsets(frequent, patterns, features), features)
    total = patterns.agg(F.sum("n").alias("total"))
    frequent = supports(patterns, features, (), max_len).crossJoin(F.broadcast(total)).where(F.col("n") * 100 >= F.col("total") * pct).drop("total", "n")
    return rule_stats(frequent.crossJoin(classes), class_support_map(patterns, features, max_len), features)


def support_lookup(rules: DataFrame, frequent: DataFrame, features) -> DataFrame:
    """rule_key, found: the count of each rule's itemset in a support map, null if the map has it not."""
    return rules.join(frequent.select(*features, F.col("n").alias("found")), list(features), "left").select("rule_key", "found")


def rule_confidence(rules: DataFrame, patterns: DataFrame) -> DataFrame:
    """rule_key, confidence (a rule's precision) and lift over its class's share of the rows."""
    counts = F.broadcast(class_counts(patterns))
    total = F.broadcast(patterns.agg(F.sum("n").alias("total")))
    share = F.col("correct") / F.col("support")
    return rules.join(counts, "cls").crossJoin(total).select("rule_key", F.round(share, 6).alias("confidence"), F.round(share * F.col("total") / F.col("n_c"), 6).alias("lift"))
