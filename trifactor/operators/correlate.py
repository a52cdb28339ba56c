"""Correlations in long form with Student's test."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.dist import TABLE2, stars, t_p_value
from ..sources.shared import cut

#: Correlations in one aggregate at most; more would overflow a generated method.
CHUNK = 120


def pairs(df: DataFrame, left: Sequence[str], right: Sequence[str], by: Sequence[str] = (), method: str = "pearson") -> DataFrame:
    """(by,) left, right, n, r over rows where both are known; one pass. r is null where a column is constant."""
    todo = [(a, b) for a in left for b in right if a != b]
    if method == "spearman":
        df = ranked(df, sorted({c for p in todo for c in p}), by)
    out = None
    for lo in range(0, len(todo), CHUNK):
        part = todo[lo : lo + CHUNK]
        cells = []
        for k, (a, b) in enumerate(part):
            x, y = F.col(a).cast("double"), F.col(b).cast("double")
            both = x.isNotNull() & y.isNotNull()
            x, y = F.when(both, x), F.when(both, y)
            safe = F.try_divide(F.covar_pop(x, y), F.stddev_pop(x) * F.stddev_pop(y))
            cells.append(F.struct(F.lit(a).alias("left"), F.lit(b).alias("right"), F.count(x).alias("n"), safe.alias("r")).alias(f"c{k}"))
        wide = df.groupBy(*by).agg(*cells) if by else df.agg(*cells)
        rows = wide.select(*by, F.explode(F.array(*[f"c{k}" for k in range(len(part))])).alias("c")).select(*by, "c.*")
        out = rows if out is None else out.union(rows)
    return out


def ranked(df: DataFrame, columns: Sequence[str], by: Sequence[str] = ()) -> DataFrame:
    """by and the columns as ranks from 1, ties at their mean (null stays null); without ``by`` over ranges of values, not in one task."""
    if by:
        for c in columns:
            w = Window.partitionBy(*by, F.col(c).isNull()).orderBy(c)
            df = df.withColumn(f"{c}_r", F.when(F.col(c).isNotNull(), F.rank().over(w) + (F.count("*").over(Window.partitionBy(*by, c)) - 1) / 2))
        return df.select(*by, *[F.col(f"{c}_r").alias(c) for c in columns])
    # equal values are counted first, so each of them is one row with its number of rows
    long = df.select(*[F.col(c).cast("double").alias(c) for c in columns]).unpivot([], list(columns), "column", "value").where("value IS NOT NULL")
    counted = cut(long.groupBy("column", "value").agg(F.count("*").alias("m")).repartitionByRange("column", "value").withColumn("range", F.spark_partition_id()))
    sizes = counted.groupBy("column", "range").agg(F.sum("m").alias("m"))
    base = sizes.withColumn("base", F.coalesce(F.sum("m").over(Window.partitionBy("column").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("m")
    inside = F.sum("m").over(Window.partitionBy("column", "range").orderBy("value"))
    ranks = cut(counted.withColumn("upto", inside).join(F.broadcast(base), ["column", "range"]).select("column", "value", (F.col("base") + F.col("upto") - (F.col("m") - 1) / 2).alias("rank")))
    for c in columns:
        own = ranks.where(F.col("column") == c).select(F.col("value").alias(f"{c}_v"), F.col("rank").alias(f"{c}_r"))
        df = df.join(own, F.col(c).cast("double") == F.col(f"{c}_v"), "left").drop(f"{c}_v")
    return df.select(*[F.col(f"{c}_r").alias(c) for c in columns])


def with_t(rows: DataFrame) -> DataFrame:
    """Adds t = r sqrt((n - 2) / (1 - r^2)); infinite for |r| = 1."""
    inside = F.greatest(1 - F.col("r") * F.col("r"), F.lit(0.0))
    t = F.when(inside > 0, F.col("r") * F.sqrt((F.col("n") - 2) / F.when(inside > 0, inside))).when(F.col("r").isNotNull(), F.signum("r") * F.lit(float("inf")))
    return rows.withColumn("t", t)


def tested(rows: DataFrame, cuts: dict[str, float] = TABLE2) -> DataFrame:
    """Adds t, the two-sided p and stars."""
    return with_t(rows).withColumn("p", t_p_value("t", (F.col("n") - 2).cast("double"))).withColumn("stars", stars(F.col("p"), cuts))


def internal(df: DataFrame, columns: Sequence[str], by: Sequence[str] = ()) -> DataFrame:
    """Each pair of one factor's columns once."""
    rows = pairs(df, columns, columns, by)
    order = F.create_map(*[F.lit(x) for k, c in enumerate(columns) for x in (c, k)])
    return rows.where(F.element_at(order, F.col("left")) < F.element_at(order, F.col("right")))


def layout(rows: DataFrame, right: Sequence[str]) -> DataFrame:
    """One row a left variable, one cell "r stars" a right one."""
    cell = F.concat(F.format_number("r", 2), F.col("stars"))
    return rows.groupBy("left").pivot("right", list(right)).agg(F.first(cell))
