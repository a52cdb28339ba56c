"""Descriptive numbers: box plots, moments, histograms, densities, prevalence. Columns come out in long form."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def to_rows(df: DataFrame, keys: Sequence[str], columns: Sequence[str], name: str = "variable", value: str = "value") -> DataFrame:
    """Wide to long; columns become doubles."""
    return df.select(*keys, *[F.col(c).cast("double").alias(c) for c in columns]).unpivot(list(keys), list(columns), name, value)


def _beyond():
    """Whether a value lies beyond its fences; both count to 9 digits, so a mean that is a fence is not pushed over it by the order of its terms."""
    value = F.round("value", 9)
    return (value < F.round("low_fence", 9)) | (value > F.round("high_fence", 9))


def box(df: DataFrame, columns: Sequence[str], exact: bool = True) -> DataFrame:
    """variable, mean, min, q1, median, q3, max, low_fence, high_fence, extremes; quartiles interpolated (exact) or approximate."""
    long = to_rows(df, [], columns).where("value IS NOT NULL")
    quart = F.percentile("value", F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75))) if exact else F.percentile_approx("value", [0.25, 0.5, 0.75], 10000)
    stats = long.groupBy("variable").agg(F.avg("value").alias("mean"), F.min("value").alias("min"), F.max("value").alias("max"), quart.alias("q"))
    stats = stats.select("variable", "mean", "min", F.col("q")[0].alias("q1"), F.col("q")[1].alias("median"), F.col("q")[2].alias("q3"), "max")
    stats = stats.withColumn("low_fence", F.col("q1") - 1.5 * (F.col("q3") - F.col("q1"))).withColumn("high_fence", F.col("q3") + 1.5 * (F.col("q3") - F.col("q1")))
    beyond = long.join(F.broadcast(stats.select("variable", "low_fence", "high_fence")), "variable").where(_beyond())
    count = beyond.groupBy("variable").agg(F.count("*").alias("extremes"))
    return stats.join(count, "variable", "left").withColumn("extremes", F.coalesce("extremes", F.lit(0)))


def outliers(df: DataFrame, key: str, columns: Sequence[str]) -> DataFrame:
    """variable, key, value of everything beyond the fences."""
    fences = box(df, columns).select("variable", "low_fence", "high_fence")
    return to_rows(df, [key], columns).join(F.broadcast(fences), "variable").where(_beyond()).select("variable", key, "value")


def moments(df: DataFrame, columns: Sequence[str]) -> DataFrame:
    """variable, n, mean, sd, skew, kurt."""
    return to_rows(df, [], columns).groupBy("variable").agg(
        F.count("value").alias("n"), F.avg("value").alias("mean"), F.stddev_pop("value").alias("sd"), F.skewness("value").alias("skew"), F.kurtosis("value").alias("kurt")
    )


def histogram(df: DataFrame, columns: Sequence[str], width: float) -> DataFrame:
    """variable, bin_start, frequency; bins without rows between the first and last are there with 0.

    Values count to 6 digits: a sum of doubles that is a bin's border must not fall below it by the order of its terms.
    """
    bins = to_rows(df, [], columns).where("value IS NOT NULL").select("variable", F.floor(F.round("value", 6) / width).cast("long").alias("bin")).groupBy("variable", "bin").agg(F.count("*").alias("frequency"))
    span = bins.groupBy("variable").agg(F.explode(F.sequence(F.min("bin"), F.max("bin"))).alias("bin"))
    return span.join(bins, ["variable", "bin"], "left").select("variable", (F.col("bin") * F.lit(float(width))).alias("bin_start"), F.coalesce("frequency", F.lit(0)).cast("long").alias("frequency"))


def density(df: DataFrame, columns: Sequence[str], width: float, points: int = 101) -> DataFrame:
    """variable, x, density: normal kernel over binned values, bandwidth 0.9 min(sd, IQR / 1.34) n^(-1/5)."""
    long = to_rows(df, [], columns).where("value IS NOT NULL")
    stats = long.groupBy("variable").agg(
        F.count("*").alias("n"), F.stddev_samp("value").alias("sd"), F.min("value").alias("lo"), F.max("value").alias("hi"), F.percentile("value", F.array(F.lit(0.25), F.lit(0.75))).alias("q")
    )
    narrow = F.when((F.col("q")[1] > F.col("q")[0]), F.least("sd", (F.col("q")[1] - F.col("q")[0]) / 1.34)).otherwise(F.col("sd"))
    stats = stats.select("variable", "n", (0.9 * narrow * F.pow(F.col("n"), F.lit(-0.2))).alias("h"), "lo", "hi")
    grid = stats.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(points - 1))))
    grid = grid.withColumn("x", F.col("lo") - 3 * F.col("h") + F.col("k") * (F.col("hi") - F.col("lo") + 6 * F.col("h")) / (points - 1))
    bins = histogram(df, columns, width).where("frequency > 0").select("variable", (F.col("bin_start") + width / 2).alias("mid"), "frequency")
    pairs = grid.join(F.broadcast(bins), "variable")
    bump = F.col("frequency") * F.exp(-0.5 * F.pow((F.col("x") - F.col("mid")) / F.col("h"), F.lit(2.0))) / (F.col("n") * F.col("h") * F.sqrt(2 * F.pi()))
    return pairs.groupBy("variable", "k", "x").agg(F.sum(bump).alias("density"))


def share_below(df: DataFrame, columns: Sequence[str], bounds: Sequence[float]) -> DataFrame:
    """variable, bound, share of values below it."""
    long = to_rows(df, [], columns).where("value IS NOT NULL").withColumn("bound", F.explode(F.array(*[F.lit(float(b)) for b in bounds])))
    return long.groupBy("variable", "bound").agg(F.avg((F.col("value") < F.col("bound")).cast("double")).alias("share"))


def order_by_total(df: DataFrame, columns: Sequence[str]) -> DataFrame:
    """variable, total, place: categories by total."""
    from pyspark.sql import Window

    rows = to_rows(df, [], columns).groupBy("variable").agg(F.sum("value").alias("total"))
    return rows.withColumn("place", F.row_number().over(Window.orderBy(F.desc("total"), "variable")))


def prevalence(df: DataFrame, problems: Sequence[str]) -> DataFrame:
    """problem, abnormal, ordinary, total, share over known outcomes."""
    long = to_rows(df, [], problems, "problem", "y").where("y IS NOT NULL")
    return long.groupBy("problem").agg(
        F.sum(F.col("y").cast("long")).alias("abnormal"), F.sum((1 - F.col("y")).cast("long")).alias("ordinary"), F.count("*").alias("total"), F.avg("y").alias("share")
    )
