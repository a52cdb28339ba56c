"""The factor matrix: personality, behaviour and network position of each participant."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.shared import cut
from .networks import RELATIONS

P, B = ("n", "e", "o", "a", "c"), ("b1", "b2", "b3")
S = tuple(f"s{k}" for k in range(1, len(RELATIONS) + 1))
COMBOS = ("P", "B", "S", "PB", "PS", "BS", "PBS")
ADDED = {"A": ("gpa",), "G": ("gender",), "E": tuple(f"ethnicity_{k}" for k in range(5))}


def columns(combo: str) -> list[str]:
    """Columns of a combination such as PB or PBSE."""
    parts = {"P": P, "B": B, "S": S} | ADDED
    return [c for letter in combo for c in parts[letter]]


def rank_columns(ranks: DataFrame, relations: Sequence[str] = RELATIONS) -> DataFrame:
    """person_id, s1 .. s11: the rank in each relation (listed values, so one pass)."""
    wide = ranks.groupBy("person_id").pivot("relation", list(relations)).agg(F.first("rank"))
    return wide.select("person_id", *[F.col(f"`{r}`").alias(f"s{k}") for k, r in enumerate(relations, 1)])


def indegree_columns(degrees: DataFrame, relations: Sequence[str] = RELATIONS) -> DataFrame:
    wide = degrees.groupBy("person_id").pivot("relation", list(relations)).agg(F.first("degree"))
    return wide.select("person_id", *[F.col(f"`{r}`").alias(f"d{k}") for k, r in enumerate(relations, 1)])


def assemble(nodes: DataFrame, p: DataFrame, b: DataFrame, s: DataFrame) -> DataFrame:
    """person_id and 19 columns; what is missing is 0."""
    rows = nodes.join(p.select("person_id", *P), "person_id", "left").join(b.select("person_id", *B), "person_id", "left").join(s, "person_id", "left")
    return rows.select(*nodes.columns, *[F.coalesce(F.col(c), F.lit(0.0)).alias(c) for c in (*P, *B, *S)])


def scale(df: DataFrame, cols: Sequence[str], by: Sequence[str] = (), fit_where=None, how: str = "zscore") -> DataFrame:
    """Columns scaled per group by moments of the rows that meet ``fit_where``; constants become 0."""
    fit = df.where(fit_where) if fit_where is not None else df
    a, z = (F.avg, F.stddev_pop) if how == "zscore" else (F.min, lambda c: F.max(c) - F.min(c))
    stats = fit.groupBy(*by).agg(*[a(c).alias(f"{c}_a") for c in cols], *[z(c).alias(f"{c}_z") for c in cols])
    joined = df.join(F.broadcast(stats), list(by)) if by else df.crossJoin(F.broadcast(stats))
    return joined.select(*[c for c in df.columns if c not in cols], *[F.when(F.col(f"{c}_z") > 0, (F.col(c) - F.col(f"{c}_a")) / F.col(f"{c}_z")).otherwise(0.0).alias(c) for c in cols])


def numbered(df: DataFrame, keys: str | Sequence, parts: int | None = None) -> DataFrame:
    """Adds place: 0, 1, ... in the order of ``keys`` (names or Columns), by ranges and prefix sums of their sizes (no global sort in one task)."""
    parts = parts or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keys = [keys] if isinstance(keys, str) else list(keys)
    ranged = df.repartitionByRange(parts, *keys).sortWithinPartitions(*keys)
    rows = cut(ranged.select("*", F.spark_partition_id().alias("range_"), F.monotonically_increasing_id().alias("within_")))
    sizes = rows.groupBy("range_").agg(F.count("*").alias("n_"), F.min("within_").alias("first_"))
    base = sizes.withColumn("base_", F.coalesce(F.sum("n_").over(Window.orderBy("range_").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    joined = rows.join(F.broadcast(base), "range_")  # one row a range
    return joined.select(*df.columns, (F.col("base_") + F.col("within_") - F.col("first_")).cast("long").alias("place"))


def placed(df: DataFrame, group: str, keys: Sequence) -> DataFrame:
    """Adds place: 0, 1, ... within each value of ``group`` (few values) in the order of ``keys``."""
    rows = cut(numbered(df, [F.col(group), *keys]))
    first = rows.groupBy(group).agg(F.min("place").alias("first_"))
    return rows.join(F.broadcast(first), group).withColumn("place", F.col("place") - F.col("first_")).drop("first_")
