"""Questionnaires: scoring of keyed items, rescaling, binary outcomes."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SCALES = ("n", "e", "o", "a", "c")


def keyed_items(items: DataFrame) -> DataFrame:
    """item_id, scale, direction of ``items`` (item_id): scales in turn, every second round of them reversed."""
    item = F.col("item_id").cast("int")
    scale = F.element_at(F.array(*map(F.lit, SCALES)), (item % len(SCALES)) + 1)
    direction = F.when(F.floor(item / len(SCALES)).cast("int") % 2 == 1, -1).otherwise(1)
    return items.select(item.alias("item_id"), scale.alias("scale"), direction.cast("int").alias("direction"))


def item_key(spark: SparkSession, items: int = 80) -> DataFrame:
    """``keyed_items`` of the items 0, 1, ... of a questionnaire."""
    return keyed_items(spark.range(items).select(F.col("id").alias("item_id")))


def score(responses: DataFrame, key: DataFrame, how: str = "mean", lo: float = 1, hi: float = 5, min_items: int = 1, to: tuple[float, float] = (0, 100)) -> DataFrame:
    """person_id, one column a scale, items_answered.

    Answers to reversed items count as lo + hi - answer; a scale with fewer than
    ``min_items`` answers is null. Means are rescaled from [lo, hi] to ``to``.
    """
    value = F.when(F.col("direction") < 0, F.lit(float(lo + hi)) - F.col("response")).otherwise(F.col("response"))
    rows = responses.join(F.broadcast(key), "item_id").withColumn("keyed", value)
    total = rows.groupBy("person_id").agg(
        *[(F.avg if how == "mean" else F.sum)(F.when(F.col("scale") == s, F.col("keyed"))).alias(f"{s}_") for s in SCALES],
        *[F.count(F.when(F.col("scale") == s, 1)).alias(f"{s}_n") for s in SCALES],
        F.count("*").alias("items_answered"),
    )
    scaled = [F.when(F.col(f"{s}_n") >= min_items, (F.col(f"{s}_") - lo) / float(hi - lo) * (to[1] - to[0]) + to[0] if how == "mean" else F.col(f"{s}_")).alias(s) for s in SCALES]
    return total.select("person_id", *scaled, "items_answered")


def t_score(df: DataFrame, columns: Sequence[str]) -> DataFrame:
    """Columns moved to mean 50 and standard deviation 10 over the cohort; a constant column becomes 50."""
    stats = df.agg(*[F.avg(c).alias(f"{c}_m") for c in columns], *[F.stddev_pop(c).alias(f"{c}_s") for c in columns])
    moved = [(F.lit(50.0) + F.when(F.col(f"{c}_s") > 0, 10 * (F.col(c) - F.col(f"{c}_m")) / F.col(f"{c}_s")).otherwise(0.0)).alias(c) for c in columns]
    return df.crossJoin(F.broadcast(stats)).select(*[c for c in df.columns if c not in columns], *moved)


def flag(df: DataFrame, column: str, threshold: float, name: str) -> DataFrame:
    """1 where a score reaches the threshold, 0 below, null where unknown."""
    return df.withColumn(name, F.when(F.col(column).isNotNull(), (F.col(column) >= threshold).cast("int")))


def flag_top_share(df: DataFrame, column: str, id_col: str, positives, name: str, exact: bool = True) -> DataFrame:
    """1 for the ``positives`` (a number or Column) highest scores, ties to the smaller id.

    The exact form ranks one cohort globally; beyond one task's sort use ``exact=False``,
    a quantile cut in one pass with partial aggregation.
    """
    if exact:
        place = F.row_number().over(Window.orderBy(F.col(column).desc(), F.col(id_col)))
        return df.withColumn(name, (place <= positives).cast("int"))
    n = df.count()
    cut = df.agg(F.percentile_approx(column, F.lit(1 - positives / n), F.lit(10000)).alias("cut_"))
    return df.crossJoin(F.broadcast(cut)).withColumn(name, (F.col(column) > F.col("cut_")).cast("int")).drop("cut_")
