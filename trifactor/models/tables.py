"""Two of the baselines as plain DataFrame plans, for tables that are not gathered in one task."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

KEYS = ("problem", "run")


def knn(sample: DataFrame, k: int = 5, by: Sequence[str] = KEYS) -> DataFrame:
    """by, person_id, y, prediction of the test rows of (by, person_id, split, y, x): majority of the ``k`` nearest training rows.

    Squared distances are rounded to 9 digits, ties go to the smaller id. Training rows are a
    quota of the split, so a test row meets a bounded number of them.
    """
    train = sample.where("split = 'train'").select(*by, F.col("person_id").alias("other"), F.col("y").cast("int").alias("label"), F.col("x").alias("z"))
    gap = F.round(F.aggregate(F.zip_with("x", "z", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, d: s + d), 9)
    pairs = sample.where("split = 'test'").join(train, list(by)).select(*by, "person_id", "y", "label", "other", gap.alias("gap"))
    place = F.row_number().over(Window.partitionBy(*by, "person_id").orderBy("gap", "other"))
    near = pairs.withColumn("place", place).where(F.col("place") <= k)
    return near.groupBy(*by, "person_id", "y").agg((F.avg("label") > 0.5).cast("int").alias("prediction"))


def naive_bayes(sample: DataFrame, width: int, by: Sequence[str] = KEYS) -> DataFrame:
    """by, person_id, y, prediction of the test rows: normal densities of each class, variances raised by 1e-9 of the largest."""
    train = sample.where("split = 'train'")
    spread = train.groupBy(*by).agg(F.count("*").alias("n"), F.greatest(*[F.var_pop(F.col("x")[j]) for j in range(width)]).alias("top"))
    cells = [f(F.col("x")[j]).alias(f"{name}{j}") for j in range(width) for name, f in (("m", F.avg), ("v", F.var_pop))]
    classes = train.groupBy(*by, F.col("y").cast("int").alias("label")).agg(F.count("*").alias("own"), *cells).join(spread, list(by))
    rows = sample.where("split = 'test'").select(*by, "person_id", "y", "x").join(classes, list(by))
    score = F.log(F.col("own") / F.col("n"))
    for j in range(width):
        v = F.col(f"v{j}") + 1e-9 * F.col("top")
        score = score - 0.5 * (F.log(2 * math.pi * v) + (F.col("x")[j] - F.col(f"m{j}")) * (F.col("x")[j] - F.col(f"m{j}")) / v)
    scored = rows.select(*by, "person_id", "y", "label", score.alias("score"))
    best = scored.groupBy(*by, "person_id", "y").agg(F.max(F.when(F.col("label") == 1, F.col("score"))).alias("one"), F.max(F.when(F.col("label") == 0, F.col("score"))).alias("zero"))
    return best.select(*by, "person_id", "y", (F.coalesce(F.col("one"), F.lit(float("-inf"))) > F.coalesce(F.col("zero"), F.lit(float("-inf")))).cast("int").alias("prediction"))


def built_in(train: DataFrame, test: DataFrame, method: str, features: str = "x") -> DataFrame:
    """``test`` with prediction by Spark's own engine: logistic, svm, tree, naive_bayes or perceptron (no Adam, dropout or penalty)."""
    from pyspark.ml import classification as m
    from pyspark.ml.functions import array_to_vector

    own = {"featuresCol": "v_", "labelCol": "l_", "predictionCol": "p_"}
    models = {
        "logistic": lambda w: m.LogisticRegression(regParam=0.0, **own),
        "svm": lambda w: m.LinearSVC(regParam=1e-3, maxIter=100, **own),
        "tree": lambda w: m.DecisionTreeClassifier(maxDepth=5, minInstancesPerNode=2, seed=42, **own),
        "naive_bayes": lambda w: m.NaiveBayes(modelType="gaussian", **own),
        "perceptron": lambda w: m.MultilayerPerceptronClassifier(layers=[w, 8, 2], maxIter=200, seed=42, **own),
    }
    row = train.select(F.size(features).alias("w")).first()
    if row is None:
        return test.withColumn("prediction", F.lit(None).cast("int"))
    ready = lambda df: df.withColumn("v_", array_to_vector(F.col(features).cast("array<double>"))).withColumn("l_", F.col("y").cast("double"))
    fitted = models[method](row["w"]).fit(ready(train).select("v_", "l_"))
    return fitted.transform(ready(test)).withColumn("prediction", F.col("p_").cast("int")).select(*test.columns, "prediction")
