"""Cohorts and derived frames over the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.keyed import uniform
from ..operators import activity, centrality, features, networks, scales
from ..sources.shared import cut
from ..sources.tables import read_table

#: Passes of the ranks that enter the factors; on all given tables the stopping rule (per node) ends before.
PASSES = 30
#: Abnormal counts of the five outcomes among 490 participants.
ABNORMAL = (68, 36, 14, 11, 16)
OF = 490
PROBLEMS = ("m1", "m2", "m3", "m4", "m5")


def people(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "customer", ["c_custkey"]).select(F.col("c_custkey").alias("person_id"))


def demographics(spark: SparkSession, d: str) -> DataFrame:
    """person_id, gpa, gender, ethnicity and its indicators."""
    c = read_table(spark, d, "customer", ["c_custkey", "c_acctbal", "c_mktsegment", "c_nationkey"])
    place = read_table(spark, d, "nation", ["n_nationkey", "n_regionkey"]).join(F.broadcast(read_table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    rows = c.join(F.broadcast(place), F.col("c_nationkey") == F.col("n_nationkey"), "left")
    return rows.select(
        F.col("c_custkey").alias("person_id"), F.col("c_acctbal").alias("gpa"), (F.col("c_mktsegment") == "HOUSEHOLD").cast("double").alias("gender"), F.col("r_name").alias("ethnicity"),
        *[(F.col("r_regionkey") == k).cast("double").alias(f"ethnicity_{k}") for k in range(5)],
    )


def purchases(spark: SparkSession, d: str) -> DataFrame:
    """Lines with their order's columns, joined and written once for the answers, records and hand-offs of one query."""
    lines = read_table(spark, d, "lineitem", ["l_orderkey", "l_partkey", "l_linenumber", "l_quantity", "l_returnflag", "l_shipdate"])
    heads = read_table(spark, d, "orders", ["o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority", "o_orderstatus"])
    heads = networks.known_buyers(heads, people(spark, d))
    return cut(lines.join(heads, F.col("l_orderkey") == F.col("o_orderkey")))


def responses(spark: SparkSession, d: str, lines: DataFrame | None = None) -> DataFrame:
    """person_id, item_id, response: repeats of an item averaged."""
    rows = lines
    if rows is None:
        heads = read_table(spark, d, "orders", ["o_orderkey", "o_custkey"])
        rows = read_table(spark, d, "lineitem", ["l_orderkey", "l_partkey", "l_quantity"]).join(heads, F.col("l_orderkey") == F.col("o_orderkey"))
    answer = (F.floor(F.col("l_quantity") - 1).cast("int") % 5 + 1).cast("double")
    return rows.groupBy(F.col("o_custkey").alias("person_id"), (F.col("l_partkey") % 80).cast("int").alias("item_id")).agg(F.avg(answer).alias("response"))


def trait_scores(spark: SparkSession, d: str, lines: DataFrame | None = None) -> DataFrame:
    return scales.score(responses(spark, d, lines), scales.item_key(spark))


def buyer_records(spark: SparkSession, d: str, lines: DataFrame | None = None) -> DataFrame:
    orders, rows = (read_table(spark, d, "orders"), read_table(spark, d, "lineitem")) if lines is None else (None, lines)
    rows = activity.from_orders(orders, rows, read_table(spark, d, "part"))
    return activity.categorise(rows, activity.PART_CATEGORIES)


def user_records(spark: SparkSession, d: str, end: str = "value") -> DataFrame:
    return activity.categorise(activity.from_events(read_table(spark, d, "events"), end), activity.EVENT_CATEGORIES)


def edges(spark: SparkSession, d: str, lines: DataFrame | None = None) -> DataFrame:
    orders, rows = (networks.known_buyers(read_table(spark, d, "orders"), people(spark, d)), read_table(spark, d, "lineitem")) if lines is None else (None, lines)
    return networks.nominations(networks.handoff_pairs(orders, rows))


def ranks(spark: SparkSession, d: str, lines: DataFrame | None = None, **how) -> DataFrame:
    return centrality.pagerank(people(spark, d), cut(edges(spark, d, lines)), **({"iterations": PASSES} | how))


def factor_matrix(spark: SparkSession, d: str, nodes: DataFrame | None = None) -> DataFrame:
    lines = purchases(spark, d)
    s = features.rank_columns(ranks(spark, d, lines))
    return features.assemble(nodes if nodes is not None else people(spark, d), trait_scores(spark, d, lines), activity.time_spent(buyer_records(spark, d, lines)), s)


def planted_outcomes(spark: SparkSession, d: str, matrix: DataFrame | None = None) -> DataFrame:
    """person_id, m1..m5 by non-linear scores of the factors, and m_obs1..5 of the same counts by keyed order alone.

    The exact counts need a rank over the cohort; that is a choice of the test data, not of a method.
    """
    x = matrix if matrix is not None else cut(factor_matrix(spark, d))
    x = x.withColumn("sbar", sum(F.col(c) for c in features.S) / len(features.S))
    cols = ["n", "e", "o", "a", "c", "b1", "b2", "s1", "s8", "sbar"]
    z = features.scale(x.select("person_id", *cols), cols)
    h = lambda k: F.lit(12.0**0.5) * (uniform(42, k, F.col("person_id")) - 0.5)
    score = {
        "m1": F.col("n") - 0.5 * F.col("e") * F.col("o") + 0.6 * F.col("s1") * F.col("b1") + 0.5 * h(1),
        "m2": F.abs("n") + 0.8 * F.col("sbar") - 0.4 * F.col("e") + 0.5 * h(2),
        "m3": F.greatest(F.col("b1"), F.lit(0.0)) + F.col("n") * F.col("c") + 0.5 * F.col("s8") + 0.3 * h(3),
        "m4": 1.5 * F.col("n") - F.col("a") + 0.2 * h(4),
        "m5": F.col("b1") * F.col("b2") + F.abs("sbar") + 0.3 * h(5),
    }
    # ranks of all ten orders at once: by ranges of (outcome, key), so no task sorts the whole cohort
    keys = {name: -F.round(v, 7) for name, v in score.items()} | {f"m_obs{k}": uniform(7, "null", k, F.col("person_id")) for k in range(1, 6)}
    long = z.select("person_id", *[v.cast("double").alias(k) for k, v in keys.items()]).unpivot(["person_id"], list(keys), "problem", "key")
    n = cut(z.agg(F.count("*").alias("n")))
    quota = F.create_map(*[F.lit(x) for names in (PROBLEMS, [f"m_obs{k}" for k in range(1, 6)]) for name, count in zip(names, ABNORMAL, strict=True) for x in (name, count)])
    rows = features.placed(long, "problem", ["key", "person_id"]).join(F.broadcast(n), F.lit(True))
    rows = rows.withColumn("y", (F.col("place") < F.floor(F.col("n") * quota[F.col("problem")] / OF)).cast("int"))
    return rows.groupBy("person_id").pivot("problem", list(keys)).agg(F.first("y"))
