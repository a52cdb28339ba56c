"""The engine's frames by name: temporary views for use from SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession

from .operators import activity, scales
from .plans import cohorts
from .sources.tables import SCHEMAS, read_table


def register(spark: SparkSession, folder: str, prefix: str = "tf_") -> list[str]:
    """Temporary views of the given tables and of the derived frames (lazy, nothing is computed); returns their names."""
    frames = {name: read_table(spark, folder, name) for name in SCHEMAS}
    frames |= {
        "people": cohorts.people(spark, folder),
        "item_key": scales.item_key(spark),
        "scores": cohorts.trait_scores(spark, folder),
        "minutes": activity.time_spent(cohorts.buyer_records(spark, folder)),
        "nominations": cohorts.edges(spark, folder),
    }
    for name, df in frames.items():
        df.createOrReplaceTempView(f"{prefix}{name}")
    return sorted(f"{prefix}{name}" for name in frames)
