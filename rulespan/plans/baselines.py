"""Classical baselines on one-hot features, weighted by pattern counts where MLlib can."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..operators.prepare import one_hot

BASELINES = ("lr", "dt", "rf", "gbt", "nn")


def _one_versus_rest(make, data: DataFrame, labels):
    """One binary model for each class; its probability of that class is the class's score."""
    from pyspark.ml.functions import array_to_vector, vector_to_array
    from pyspark.sql import functions as F

    models = []
    for i in range(len(labels)):
        own = data.withColumn("label", (F.col("label") == i).cast("double"))
        models.append(make().fit(own))

    def scored(df: DataFrame) -> DataFrame:
        base = df.columns
        for i, model in enumerate(models):
            df = model.transform(df.drop("rawPrediction", "probability", "prediction")).withColumn(f"_p{i}", vector_to_array("probability")[1])
        each = F.array(*(F.col(f"_p{i}") for i in range(len(models))))
        best = (F.array_position(each, F.array_max(each)) - 1).cast("double")
        return df.select(*base, array_to_vector(each).alias("probability"), best.alias("prediction"))

    return scored


def fit_baseline(kind: str, rows: DataFrame, features, seed: int = 7):
    """A function that adds `predicted` (class name) and `probability` to a frame of features. Logistic
    regression and gradient boosting take several classes one versus the rest."""
    from pyspark.ml import classification as c
    from pyspark.ml.feature import IndexToString

    prep, data = one_hot(rows, features)
    labels = prep.stages[-1].labelsArray[0]
    weights = {"weightCol": "n"} if "n" in rows.columns and kind != "nn" else {}
    if kind == "nn" and "n" in rows.columns:  # it cannot weight: rows as often as they occur
        from pyspark.sql import functions as F

        data = data.withColumn("_copy", F.explode(F.array_repeat(F.lit(True), F.col("n").cast("int"))))
    make = {
        "lr": lambda: c.LogisticRegression(**weights),
        "dt": lambda: c.DecisionTreeClassifier(seed=seed, **weights),
        "rf": lambda: c.RandomForestClassifier(seed=seed, **weights),
        "gbt": lambda: c.GBTClassifier(seed=seed, **weights),
        "nn": lambda: c.MultilayerPerceptronClassifier(layers=[data.first().features.size, 8, 16, 16, 8, len(labels)], seed=seed),
    }[kind]
    if kind in ("lr", "gbt") and len(labels) > 2:
        model = _one_versus_rest(make, data, labels)
    else:
        model = make().fit(data).transform
    back = IndexToString(inputCol="prediction", outputCol="predicted", labels=labels)
    return lambda df: back.transform(model(prep.transform(df)))
