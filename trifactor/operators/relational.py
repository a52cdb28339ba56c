"""Relational operators around the methods; each returns a DataFrame and starts no job, unless it says so."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def equi(left: DataFrame, right: DataFrame, on: Sequence[str], how: str = "inner", strategy: str | None = None) -> DataFrame:
    """Join on equal columns; ``strategy`` is a hint (merge, shuffle_hash, broadcast), by default Spark decides by sizes."""
    return left.join(right.hint(strategy) if strategy else right, list(on), how)


def range_join(points: DataFrame, ranges: DataFrame, value: str, lo: str, hi: str, bucket: float) -> DataFrame:
    """Rows whose value lies in [lo, hi): ranges are repeated for each bucket they touch, so the join is an equality."""
    p = points.withColumn("bucket_", F.floor(F.col(value) / bucket))
    last = F.greatest(F.ceil(F.col(hi) / bucket) - 1, F.floor(F.col(lo) / bucket))
    r = ranges.withColumn("bucket_", F.explode(F.sequence(F.floor(F.col(lo) / bucket), last)))
    return p.join(r, "bucket_").where((F.col(value) >= F.col(lo)) & (F.col(value) < F.col(hi))).drop("bucket_")


def asof(left: DataFrame, right: DataFrame, by: str, left_time: str, right_time: str, columns: Sequence[str]) -> DataFrame:
    """Each left row with the latest right row of its key at or before it (columns prefixed ``last_``): one shuffle and sort of both."""
    keep = [c for c in left.columns if c != by]
    a = left.select(F.col(by).alias("k_"), F.col(left_time).alias("t_"), F.lit(1).alias("side_"), F.struct(*keep).alias("row_"), F.lit(None).cast(right.select(F.struct(*columns).alias("x")).schema["x"].dataType).alias("found_"))
    b = right.select(F.col(by).alias("k_"), F.col(right_time).alias("t_"), F.lit(0).alias("side_"), F.lit(None).cast(left.select(F.struct(*keep).alias("x")).schema["x"].dataType).alias("row_"), F.struct(*columns).alias("found_"))
    order = Window.partitionBy("k_").orderBy("t_", "side_", *[F.col(f"found_.{c}") for c in columns]).rowsBetween(Window.unboundedPreceding, 0)
    rows = a.union(b).withColumn("found_", F.last("found_", ignorenulls=True).over(order)).where("side_ = 1")
    return rows.select(F.col("k_").alias(by), "row_.*", *[F.col(f"found_.{c}").alias(f"last_{c}") for c in columns])


def interval_join(rows: DataFrame, start: str, end: str, key: str, bucket: str = "hour") -> DataFrame:
    """a, b of records that overlap in time, each pair once: met in hours, reported in the hour of the later start."""
    hours = F.sequence(F.date_trunc(bucket, F.col("s_").cast("timestamp")), F.date_trunc(bucket, F.col("e_").cast("timestamp")), F.expr("interval 1 hour"))
    spread = rows.select(F.col(key).alias("id_"), F.col(start).alias("s_"), F.col(end).alias("e_")).withColumn("h_", F.explode(hours))
    a, b = spread.select(*[F.col(c).alias(f"{c}a") for c in ("id_", "s_", "e_")], "h_"), spread.select(*[F.col(c).alias(f"{c}b") for c in ("id_", "s_", "e_")], "h_")
    met = a.join(b, "h_").where("id_a < id_b AND s_a < e_b AND s_b < e_a")
    return met.where(F.col("h_") == F.date_trunc(bucket, F.greatest("s_a", "s_b").cast("timestamp"))).select(F.col("id_a").alias("a"), F.col("id_b").alias("b"))


def totals(df: DataFrame, dims: Sequence[str], aggs: Sequence[Column], kind: str = "cube") -> DataFrame:
    """Cube or rollup with grouping_id."""
    grouped = df.cube(*dims) if kind == "cube" else df.rollup(*dims)
    return grouped.agg(F.grouping_id().cast("long").alias("grouping_id"), *aggs)


def top_per(df: DataFrame, by: Sequence[str], order: Sequence[Column], k: int) -> DataFrame:
    """The k first rows of each group; the constant bound lets Spark limit groups before the exchange."""
    place = F.row_number().over(Window.partitionBy(*by).orderBy(*order))
    return df.withColumn("place", place).where(F.col("place") <= k)


def unique(df: DataFrame, keys: Sequence[str], prefer: Sequence[Column]) -> DataFrame:
    """One row a key, chosen by order."""
    return top_per(df, keys, prefer, 1).drop("place")


def combine(a: DataFrame, b: DataFrame, op: str, bag: bool = False) -> DataFrame:
    """Union, intersection or difference, of sets or bags."""
    if op == "union":
        both = a.unionByName(b)
        return both if bag else both.distinct()
    b = b.select(*a.columns)
    if op == "intersect":
        return a.intersectAll(b) if bag else a.intersect(b)
    return a.exceptAll(b) if bag else a.subtract(b)


def reach(edges: DataFrame, start: Sequence[int], hops: int) -> DataFrame:
    """node, hop: the first hop at which nodes are reached from the start nodes."""
    spark = edges.sparkSession
    seen = spark.createDataFrame([(int(s), 0) for s in start], "node long, hop int")
    front = seen
    links = edges.select("src", "dst").distinct()
    for k in range(1, hops + 1):
        front = front.join(links, front["node"] == links["src"]).select(F.col("dst").alias("node")).distinct().join(seen.select("node"), "node", "left_anti").withColumn("hop", F.lit(k))
        seen = seen.union(front)
    return seen
