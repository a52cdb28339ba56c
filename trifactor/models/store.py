"""Models as tables: one row a parameter array, Parquet."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession

SCHEMA = "name string, part int, rows int, cols int, value array<double>"


def frame(spark: SparkSession, models: dict[str, list[np.ndarray]]) -> DataFrame:
    """A row for each array of each model; vectors have cols 0."""
    rows = [(name, k, w.shape[0], w.shape[1] if w.ndim == 2 else 0, [float(v) for v in w.ravel()]) for name, params in sorted(models.items()) for k, w in enumerate(params)]
    return spark.createDataFrame(rows, SCHEMA)


def save(spark: SparkSession, models: dict[str, list[np.ndarray]], path: str) -> None:
    frame(spark, models).write.mode("overwrite").parquet(path)


def load(spark: SparkSession, path: str) -> dict[str, list[np.ndarray]]:
    out: dict[str, list[np.ndarray]] = {}
    for r in spark.read.schema(SCHEMA).parquet(path).orderBy("name", "part").collect():  # parameters of models, not data
        w = np.array(r["value"])
        out.setdefault(r["name"], []).append(w.reshape(r["rows"], r["cols"]) if r["cols"] else w)
    return out
