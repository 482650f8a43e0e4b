"""The pattern table: distinct feature vectors and labels with counts. One shuffle of partial
sums turns any number of rows into at most (feature vectors x classes) rows; all else works on it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .prepare import fill_missing

UNTESTED = "="  # no encoded value has a bare separator


def compact(df: DataFrame, features) -> DataFrame:
    """features, cls, n; values are encoded (`prepare.encoded`)."""
    return fill_missing(df, [*features, "cls"]).groupBy(*features, "cls").agg(F.count("*").alias("n"))


def merge_patterns(a: DataFrame, b: DataFrame) -> DataFrame:
    """Counts are additive: batches and stream increments merge by summing."""
    keys = [c for c in a.columns if c != "n"]
    return a.unionByName(b).groupBy(*keys).agg(F.sum("n").alias("n"))


def merge_untested(patterns: DataFrame, features, tested: dict) -> DataFrame:
    """Patterns in which all values of a feature that are not in tested[feature] are one. An itemset of tested
    values is in the merged pattern if and only if it is in each of its parts, so sums over patterns stay."""
    own = [(F.when(F.col(f).isin(list(tested[f])), F.col(f)).otherwise(F.lit(UNTESTED)) if tested.get(f) else F.lit(UNTESTED)).alias(f) for f in features]
    others = [c for c in patterns.columns if c not in features and c != "n"]
    return patterns.select(*own, *others, "n").groupBy(*features, *others).agg(F.sum("n").alias("n"))


def class_counts(patterns: DataFrame) -> DataFrame:
    return patterns.groupBy("cls").agg(F.sum("n").alias("n_c"))
