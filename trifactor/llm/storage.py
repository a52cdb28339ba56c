"""Shared storage, as everywhere in the library, and the session's number of partitions."""

from __future__ import annotations

from pyspark.sql import SparkSession

from ..sources.shared import cut, shared_dir

__all__ = ["cut", "scale_partitions", "shared_dir"]


def scale_partitions(spark: SparkSession, at_least: int = 1) -> int:
    """The session's number of shuffle partitions."""
    return max(at_least, int(spark.conf.get("spark.sql.shuffle.partitions")))
