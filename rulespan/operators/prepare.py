"""Row-level preparation: bands, nulls, items, splits, samples, one-hot vectors."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.draws import draw_column

MISSING = "∅"
FREE = "*"


def discretise(df: DataFrame, column: str, edges: list[float], prefix: str, out: str) -> DataFrame:
    """Band i holds values below edges[i]; the last one the rest."""
    band = F.lit(f"{prefix}{len(edges)}")
    for i in range(len(edges) - 1, -1, -1):
        band = F.when(F.col(column) < edges[i], f"{prefix}{i}").otherwise(band)
    return df.withColumn(out, band)


def equal_width_edges(df: DataFrame, column: str, bands: int) -> list[float]:
    low, high = df.agg(F.min(column), F.max(column)).first()
    return [low + (high - low) * i / bands for i in range(1, bands)]


def quantile_edges(df: DataFrame, column: str, bands: int) -> list[float]:
    return df.agg(F.percentile_approx(column, [i / bands for i in range(1, bands)])).first()[0]


def encoded(value: Column) -> Column:
    """A category as it stands in pattern tables: null is MISSING, and values that would read as FREE,
    MISSING or a separator of rule keys carry backslashes, so different rules have different keys."""
    text = value.cast("string")
    marked = F.when(text.isin(FREE, MISSING), F.concat(F.lit("\\"), text)).otherwise(F.regexp_replace(text, r"([\\|=])", r"\\$1"))
    return F.coalesce(marked, F.lit(MISSING))


def decoded(value: str) -> str:
    return re.sub(r"\\(.)", r"\1", value)


def fill_missing(df: DataFrame, columns) -> DataFrame:
    """A null category becomes a value of its own, so that cube nulls mean "free" only; see `encoded`."""
    return df.withColumns({c: encoded(F.col(c)) for c in columns})


def itemise(df: DataFrame, features) -> DataFrame:
    return df.withColumn("items", F.array_sort(F.array(*(F.concat(F.lit(f"{f}="), F.col(f)) for f in features))))


def item_dictionary(df: DataFrame, features) -> DataFrame:
    """feature, value, n."""
    return df.select(*features).unpivot([], list(features), "feature", "value").groupBy("feature", "value").agg(F.count("*").alias("n"))


def split(df: DataFrame, key: str = "key", seed: int = 7, fractions=(0.6, 0.2, 0.2)) -> DataFrame:
    u = draw_column(seed, F.col(key))
    return df.withColumn("split", F.when(u < fractions[0], "train").when(u < fractions[0] + fractions[1], "valid").otherwise("test"))


def sample_fraction(df: DataFrame, fraction: float, key: str = "key", seed: int = 7) -> DataFrame:
    """Nested samples: a smaller fraction is part of a larger one."""
    return df.where(draw_column(seed, F.col(key)) < fraction)


def binarise_label(df: DataFrame, cls: str) -> DataFrame:
    return df.withColumn("target", F.when(F.col("cls") == cls, 1).otherwise(0))


def one_hot(df: DataFrame, features):
    """(fitted pipeline, transformed frame) with `features` and `label` columns for MLlib."""
    from pyspark.ml import Pipeline
    from pyspark.ml.feature import OneHotEncoder, StringIndexer, VectorAssembler

    ids, hot = [f"{f}_id" for f in features], [f"{f}_hot" for f in features]
    stages = [StringIndexer(inputCols=list(features), outputCols=ids, handleInvalid="keep"), OneHotEncoder(inputCols=ids, outputCols=hot), VectorAssembler(inputCols=hot, outputCol="features"), StringIndexer(inputCol="cls", outputCol="label", stringOrderType="alphabetAsc", handleInvalid="keep")]
    model = Pipeline(stages=stages).fit(df)
    return model, model.transform(df)
