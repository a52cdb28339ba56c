"""Activity logs: records with start and end, categories, time spent."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Categories in the order b1, b2, b3.
CATEGORIES = ("game", "social", "video")
EVENT_CATEGORIES = {"click": "game", "purchase": "social", "view": "video"}
PART_CATEGORIES = {"SMALL": "game", "MEDIUM": "game", "LARGE": "social", "ECONOMY": "video", "STANDARD": "video"}


def from_events(events: DataFrame, end: str = "value", cap_minutes: float = 480.0) -> DataFrame:
    """person_id, start_ts, app, minutes: records end after ``value`` minutes, or at the person's next event, capped; the last one's end is unknown."""
    rows = events.select("event_id", F.col("user_id").alias("person_id"), F.col("ts").alias("start_ts"), F.col("event_type").alias("app"), F.col("value").cast("double").alias("value"))
    if end == "value":
        return rows.select("person_id", "start_ts", "app", F.col("value").alias("minutes"))
    following = F.lead("start_ts").over(Window.partitionBy("person_id").orderBy("start_ts", "event_id"))
    gap = F.timestamp_diff("MICROSECOND", F.col("start_ts"), following) / F.lit(60e6)
    return rows.select("person_id", "start_ts", "app", F.when(gap.isNotNull(), F.least(gap, F.lit(float(cap_minutes)))).alias("minutes"))


def from_orders(orders: DataFrame | None, lineitem: DataFrame, part: DataFrame, invalid: str = "absolute") -> DataFrame:
    """Records of a buyer: from order to shipment, the part's type as application; negative spans turned or dropped. ``orders`` None: the lines carry their order's columns. Parts grow with the data and are not broadcast."""
    rows = lineitem
    if orders is not None:
        heads = orders.select("o_orderkey", "o_custkey", "o_orderdate")
        rows = lineitem.select("l_orderkey", "l_partkey", "l_shipdate").join(heads, F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.join(part.select("p_partkey", "p_type").hint("merge"), F.col("l_partkey") == F.col("p_partkey"))
    span = F.timestamp_diff("MINUTE", F.col("o_orderdate"), F.col("l_shipdate")).cast("double")
    out = rows.select(F.col("o_custkey").alias("person_id"), F.col("o_orderdate").alias("start_ts"), F.col("p_type").alias("app"), span.alias("minutes"))
    return out.where("minutes >= 0") if invalid == "drop" else out.withColumn("minutes", F.abs("minutes"))


def categorise(records: DataFrame, mapping: dict[str, str]) -> DataFrame:
    """Adds category; applications outside the map become other. The map is a literal, so nothing is joined."""
    pairs = F.create_map(*[F.lit(x) for kv in mapping.items() for x in kv])
    return records.withColumn("category", F.coalesce(F.element_at(pairs, F.col("app")), F.lit("other")))


def time_spent(records: DataFrame, per: str = "total") -> DataFrame:
    """person_id, b1, b2, b3: minutes a category, in total or per day, week or active day of the log's span."""
    sums = [F.coalesce(F.sum(F.when(F.col("category") == c, F.col("minutes"))), F.lit(0.0)).alias(f"b{k}") for k, c in enumerate(CATEGORIES, 1)]
    if per == "total":
        return records.groupBy("person_id").agg(*sums)
    days = F.count_distinct(F.to_date("start_ts")) if per == "active_day" else F.date_diff(F.max(F.to_date("start_ts")), F.min(F.to_date("start_ts"))) + 1
    unit = 7.0 if per == "week" else 1.0
    rows = records.groupBy("person_id").agg(*sums, (days / unit).alias("units"))
    return rows.select("person_id", *[(F.col(f"b{k}") / F.col("units")).alias(f"b{k}") for k in (1, 2, 3)])


def record_counts(records: DataFrame) -> DataFrame:
    """Records a person: persons, mean, least, most."""
    each = records.groupBy("person_id").agg(F.count("*").alias("n"))
    return each.agg(F.count("*").alias("persons"), F.avg("n").alias("mean_records"), F.min("n").alias("least"), F.max("n").alias("most"))
