"""The activity log as a stream: windows, sessions, running totals, deduplication."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.activity import EVENT_CATEGORIES, categorise
from ..sources.tables import SCHEMAS


def events(spark: SparkSession, pattern: str, files_per_trigger: int = 4) -> DataFrame:
    """Event files as they arrive; times become zoned, as watermarks need."""
    rows = spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", files_per_trigger).parquet(pattern)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def records(stream: DataFrame) -> DataFrame:
    rows = stream.select("event_id", "ts", F.col("user_id").alias("person_id"), F.col("event_type").alias("app"), F.col("value").alias("minutes"))
    return categorise(rows, EVENT_CATEGORIES)


def minutes_tumbling(stream: DataFrame, size: str = "1 day", late: str = "1 hour") -> DataFrame:
    """window_start, person_id, category, minutes."""
    rows = records(stream).withWatermark("ts", late).groupBy(F.window("ts", size), "person_id", "category").agg(F.sum("minutes").alias("minutes"))
    return rows.select(F.col("window.start").alias("window_start"), "person_id", "category", "minutes")


def minutes_sliding(stream: DataFrame, size: str = "7 days", slide: str = "1 day", late: str = "1 hour") -> DataFrame:
    rows = records(stream).withWatermark("ts", late).groupBy(F.window("ts", size, slide), "person_id").agg(F.sum("minutes").alias("minutes"))
    return rows.select(F.col("window.start").alias("window_start"), "person_id", "minutes")


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """session_start, session_end, person_id, n."""
    rows = records(stream).withWatermark("ts", late).groupBy(F.session_window("ts", gap), "person_id").agg(F.count("*").alias("n"))
    return rows.select(F.col("session_window.start").alias("session_start"), F.col("session_window.end").alias("session_end"), "person_id", "n")


def deduplicated(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def running_totals(stream: DataFrame) -> DataFrame:
    """person_id, minutes, n: totals so far, in state of bounded size a person."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        minutes, n = state.get if state.exists else (0.0, 0)
        for b in batches:
            minutes, n = minutes + float(b["minutes"].sum()), n + len(b)
        state.update((minutes, n))
        yield pd.DataFrame({"person_id": [key[0]], "minutes": [minutes], "n": [n]})

    rows = records(stream).select("person_id", "minutes")
    return rows.groupBy("person_id").applyInPandasWithState(update, "person_id long, minutes double, n long", "minutes double, n long", "update", "NoTimeout")


def enriched(stream: DataFrame, people: DataFrame) -> DataFrame:
    """Events with the columns of a static table (person_id, ...); events of others are dropped."""
    return records(stream).join(people, "person_id")


def followed(stream: DataFrame, first: str, second: str, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """person_id, first_id, second_id: events of one type with those of another within a time after them (two streams joined by an interval)."""
    one = stream.where(F.col("event_type") == first).select(F.col("user_id").alias("person_id"), F.col("event_id").alias("first_id"), F.col("ts").alias("t1")).withWatermark("t1", late)
    two = stream.where(F.col("event_type") == second).select(F.col("user_id").alias("other"), F.col("event_id").alias("second_id"), F.col("ts").alias("t2")).withWatermark("t2", late)
    near = F.expr(f"person_id = other AND t2 > t1 AND t2 <= t1 + INTERVAL {within}")
    return one.join(two, near).select("person_id", "first_id", "second_id")


def scored(stream: DataFrame, weights: dict[str, float]) -> DataFrame:
    """event_id, person_id, probability: events scored by a fixed logistic rule on category and minutes, as they arrive."""
    rows = records(stream)
    eta = F.lit(weights["bias"]) + F.lit(weights["minutes"]) * F.col("minutes")
    for c in ("game", "social", "video"):
        eta = eta + F.lit(weights[c]) * (F.col("category") == c).cast("double")
    return rows.select("event_id", "person_id", (1 / (1 + F.exp(-eta))).alias("probability"))


def run_once(stream: DataFrame, folder: str, mode: str, checkpoint: str) -> DataFrame:
    """All that is there now, into Parquet files: a folder a batch, so a batch that is run again replaces itself.

    ``complete`` output is whole in each batch, and the last one is read; other modes add up.
    """

    done: list[int] = []

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/{number:08d}")
        done.append(number)

    query = stream.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    spark = stream.sparkSession
    if not done:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(f"{folder}/{max(done):08d}" if mode == "complete" else f"{folder}/*")
