"""Prefix trees of the pattern table, as node tables, and their bookkeeping."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .prepare import FREE, itemise


def prefix_tree(patterns: DataFrame, features, min_count: float = 0) -> DataFrame:
    """cls, path, depth, n: items in falling frequency (ties by text), infrequent ones left out."""
    items = _weighted_items(patterns, features)
    rank = items.where(F.col("n") >= min_count).select("item", F.row_number().over(Window.orderBy(F.desc("n"), "item")).alias("r"))
    ranks = F.broadcast(rank.agg(F.map_from_entries(F.collect_list(F.struct("item", "r"))).alias("ranks")))
    ordered = itemise(patterns, features).crossJoin(ranks).select("cls", "n", F.transform(F.array_sort(F.transform(F.filter("items", lambda x: F.map_contains_key("ranks", x)), lambda x: F.struct(F.element_at("ranks", x).alias("r"), x.alias("item")))), lambda s: s.item).alias("path"))
    nodes = ordered.where(F.size("path") > 0).select("cls", "n", F.explode(F.transform(F.sequence(F.lit(1), F.size("path")), lambda i: F.slice("path", 1, i))).alias("path"))
    return nodes.groupBy("cls", "path").agg(F.sum("n").alias("n")).withColumn("depth", F.size("path"))


def _weighted_items(patterns: DataFrame, features) -> DataFrame:
    return itemise(patterns, features).select(F.explode("items").alias("item"), "n").groupBy("item").agg(F.sum("n").alias("n"))


def prefix_rollup(patterns: DataFrame, features) -> DataFrame:
    """The tree with items in column order: a rollup."""
    return patterns.rollup("cls", *features).agg(F.sum("n").alias("n")).where(F.col("cls").isNotNull() & F.col(features[0]).isNotNull())


def tree_support(tree: DataFrame, items: list[str]) -> DataFrame:
    """Rows holding all items: every branch's first node at which the itemset is complete counts."""
    wanted = F.array(*(F.lit(x) for x in items))
    done = F.size(F.array_except(wanted, "path")) == 0
    last = F.array_contains(wanted, F.element_at("path", -1))
    return tree.where(done & last).groupBy("cls").agg(F.sum("n").alias("n"))


def attach_reference(tree: DataFrame, rules: DataFrame) -> DataFrame:
    """Adds ref: how many of the rules' itemsets (items, cls) each node's path contains."""
    r = F.broadcast(rules.select(F.col("items").alias("rule_items"), F.col("cls").alias("rule_cls")))
    met = tree.join(r, (F.col("cls") == F.col("rule_cls")) & (F.size(F.array_except("rule_items", "path")) == 0), "left")
    return met.groupBy("cls", "path", "n", "depth").agg(F.count("rule_items").alias("ref"))


def drop_reference(tree: DataFrame, items: list[str], cls: str) -> DataFrame:
    """Below the completion nodes of a dropped itemset ref falls by one; nodes at zero leave the tree."""
    wanted = F.array(*(F.lit(x) for x in items))
    hit = (F.col("cls") == cls) & (F.size(F.array_except(wanted, "path")) == 0)
    return tree.withColumn("ref", F.col("ref") - hit.cast("int")).where("ref > 0")


def tree_stats(tree: DataFrame) -> DataFrame:
    """Nodes, rows and compression of each class's tree."""
    return tree.groupBy("cls").agg(F.count("*").alias("nodes"), F.sum(F.when(F.col("depth") == 1, F.col("n")).otherwise(0)).alias("n_rows"), F.max("depth").alias("depth"))


def init_suite(patterns: DataFrame, rules: DataFrame, features) -> DataFrame:
    """The state behind the four trees of each class: every pattern with h_a = 0 rules of its class in the
    growing set and h_b = all candidates of its class that cover it in the shrinking one."""
    test = F.col("r.cls") == F.col("p.cls")
    for f in features:
        test = test & ((F.col(f"r.{f}") == FREE) | (F.col(f"r.{f}") == F.col(f"p.{f}")))
    met = patterns.alias("p").join(F.broadcast(rules.select(*features, "cls")).alias("r"), test, "left")
    return met.groupBy(*(F.col(f"p.{f}") for f in features), "p.cls", "p.n").agg(F.lit(0).cast("bigint").alias("h_a"), F.count("r.cls").alias("h_b"))


def _covered(rule: dict, features):
    out = F.col("cls") == rule["cls"]
    for f in features:
        if rule[f] != FREE:
            out = out & (F.col(f) == rule[f])
    return out


def cover_reference(state: DataFrame, rule: dict, features) -> DataFrame:
    """A rule joins the growing set: the rows it covers move to the covered tree."""
    return state.withColumn("h_a", F.col("h_a") + _covered(rule, features).cast("bigint"))


def release_reference(state: DataFrame, rule: dict, features) -> DataFrame:
    """A rule leaves the shrinking set: rows that no other rule covers move to the uncovered tree."""
    return state.withColumn("h_b", F.col("h_b") - _covered(rule, features).cast("bigint"))


def simulate_drop(state: DataFrame, rule: dict, features) -> DataFrame:
    """n: rows that would lose their last rule of the shrinking set."""
    return state.where(_covered(rule, features) & (F.col("h_b") == 1)).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))


def tree_suite(state: DataFrame) -> DataFrame:
    """cls, tree (a or b, covered or uncovered), n: rows in each of the four trees."""
    trees = F.array(F.concat(F.lit("a_"), F.when(F.col("h_a") > 0, "covered").otherwise("uncovered")), F.concat(F.lit("b_"), F.when(F.col("h_b") > 0, "covered").otherwise("uncovered")))
    return state.select("cls", "n", F.explode(trees).alias("tree")).groupBy("cls", "tree").agg(F.sum("n").alias("n"))
