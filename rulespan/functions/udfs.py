"""Python forms of a few steps, each equal to a built-in one: for rules that come as data at run time."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType


def best_precision(rules: list[tuple[list, float]]):
    """Scalar: best precision among the rules (values with '*' for free features, precision) that match."""

    @pandas_udf(DoubleType())
    def run(*columns: pd.Series) -> pd.Series:
        best = np.zeros(len(columns[0]))
        for values, precision in rules:
            hit = np.ones(len(best), bool)
            for v, c in zip(values, columns):
                if v != "*":
                    hit &= (c == v).to_numpy()
            best = np.where(hit, np.maximum(best, precision), best)
        return pd.Series(best)

    return run


@pandas_udf(DoubleType())
def weighted_mean(value: pd.Series, weight: pd.Series) -> float:
    """Grouped aggregate. A group is held whole: for small groups only."""
    return float((value * weight).sum() / weight.sum())


@udtf(returnType="feature int, value string")
class RuleTests:
    """The tests of a rule key: number of the feature and the value it asks for."""

    def eval(self, rule_key: str):
        for i, v in enumerate(rule_key.rpartition("=>")[0].split("|")):
            if v != "*":
                yield i, v


def contradictory(a, b):
    """Whether two arrays of feature values ask for different values of a feature."""
    return F.exists(F.zip_with(a, b, lambda x, y: (x != "*") & (y != "*") & (x != y)), lambda x: x)
