"""Reliable lineage cuts in the folder that the cluster shares."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """A new folder name below ``spark.checkpoint.dir``, read from the session.

    Only where that is unset and all tasks run in the driver's own process (tests on one
    machine) a temporary folder is used and remembered in the session; on a cluster each
    executor would write to a disk of its own, so there it is an error.
    """
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("trifactor.scratch", None)
    if not root:
        master = spark.conf.get("spark.master", "local")
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors reach")
        root = "file://" + tempfile.mkdtemp(prefix="trifactor-")
        spark.conf.set("trifactor.scratch", root)
    return f"{root.rstrip('/')}/{uuid.uuid4().hex}"


def cut(df: DataFrame) -> DataFrame:
    """``df`` written once and read again: later failures restart from here, and plans stay short."""
    path = shared_dir(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
