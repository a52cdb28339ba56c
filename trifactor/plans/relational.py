"""Queries of the relational operators around the methods."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from .. import sql
from ..functions.keyed import uniform
from ..operators import scales
from ..operators import relational as rel
from ..sources.shared import shared_dir
from ..sources.tables import read_csv, read_json, read_table, read_text, write_buckets, write_table
from ..streaming import events as stream
from . import cohorts as c
from .texts import uniform as uniform_sql
from .texts import with_parts

QUERIES, SQL = {}, {}


def query(sql: str | None = None, extra: dict[str, str] | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = with_parts(sql, extra) if extra is not None else sql
        return f

    return add


@query("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '2000-01-01' AND l_returnflag = 'R'")
def op_scan_pruned(spark, d):
    return read_table(spark, d, "lineitem", ["l_orderkey", "l_quantity"], "l_shipdate >= TIMESTAMP_NTZ '2000-01-01' AND l_returnflag = 'R'")


@query("SELECT * FROM nation")
def op_csv_roundtrip(spark, d):
    path = shared_dir(spark)
    write_table(read_table(spark, d, "nation"), path, "csv")
    return read_csv(spark, path, "n_nationkey int, n_name string, n_regionkey int").drop("_corrupt")


@query("SELECT * FROM benchmark")
def op_json_roundtrip(spark, d):
    path = shared_dir(spark)
    write_table(read_table(spark, d, "benchmark"), path, "json")
    return read_json(spark, path, "item_id long, text string").drop("_corrupt")


@query("SELECT replace(text, chr(10), ' ') AS value FROM benchmark")
def op_text_roundtrip(spark, d):
    path = shared_dir(spark)
    write_table(read_table(spark, d, "benchmark").select(F.translate("text", "\n", " ").alias("text")), path, "text")
    return read_text(spark, path)


@query("SELECT * FROM customer")
def op_orc_roundtrip(spark, d):
    path = shared_dir(spark)
    write_table(read_table(spark, d, "customer"), path, "orc")
    return spark.read.orc(path)


@query("SELECT relation, src, dst FROM edges", {})
def op_partitioned_write(spark, d):
    path = shared_dir(spark)
    write_table(c.edges(spark, d).select("relation", "src", "dst"), path, partition_by=["relation"])
    return spark.read.schema("src long, dst long, relation string").parquet(path).select("relation", "src", "dst")


@query("SELECT c_custkey, c_acctbal * 2 AS twice FROM customer WHERE c_acctbal BETWEEN 0 AND 5000 AND c_mktsegment IN ('HOUSEHOLD', 'BUILDING') AND c_name LIKE 'Customer%'")
def op_filter_project(spark, d):
    return read_table(spark, d, "customer").where("c_acctbal BETWEEN 0 AND 5000 AND c_mktsegment IN ('HOUSEHOLD', 'BUILDING') AND c_name LIKE 'Customer%'").select("c_custkey", (F.col("c_acctbal") * 2).alias("twice"))


@query("SELECT src, count(*) FILTER (WHERE relation = 'A') AS a, count(*) FILTER (WHERE relation = 'N') AS n, count(*) FILTER (WHERE relation = 'R') AS r FROM edges GROUP BY 1", {})
def op_pivot_relation(spark, d):
    return c.edges(spark, d).groupBy("src").pivot("relation", ["A", "N", "R"]).agg(F.count(F.lit(1))).select("src", *[F.coalesce(F.col(x), F.lit(0)).alias(x.lower()) for x in "ANR"])


@query("SELECT p_partkey, 'size' AS variable, p_size::DOUBLE AS value FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part")
def op_unpivot_scores(spark, d):
    return read_table(spark, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price")).unpivot("p_partkey", ["size", "price"], "variable", "value")


@query("SELECT o_orderstatus, count(*) AS lines, round(sum(l_quantity), 4) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def op_join_inner(spark, d):
    o = read_table(spark, d, "orders", ["o_orderkey", "o_orderstatus"]).withColumnRenamed("o_orderkey", "k")
    l = read_table(spark, d, "lineitem", ["l_orderkey", "l_quantity"]).withColumnRenamed("l_orderkey", "k")  # noqa: E741
    return rel.equi(l, o, ["k"], strategy="shuffle_hash").groupBy("o_orderstatus").agg(F.count("*").alias("lines"), F.round(F.sum("l_quantity"), 4).alias("quantity"))


@query("SELECT r_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def op_join_broadcast(spark, d):
    return c.demographics(spark, d).where("ethnicity IS NOT NULL").groupBy(F.col("ethnicity").alias("r_name")).agg(F.count("*").alias("customers"))


@query("SELECT doc_id, n_chars, quality, toxic FROM documents FULL JOIN labels USING (doc_id)")
def op_join_outer(spark, d):
    return read_table(spark, d, "documents", ["doc_id", "n_chars"]).join(read_table(spark, d, "labels"), "doc_id", "full")


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT user_id FROM events)")
def op_join_semi(spark, d):
    return read_table(spark, d, "customer", ["c_custkey"]).join(read_table(spark, d, "events", ["user_id"]).withColumnRenamed("user_id", "c_custkey"), "c_custkey", "left_semi")


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT user_id FROM events)")
def op_join_anti(spark, d):
    return read_table(spark, d, "customer", ["c_custkey"]).join(read_table(spark, d, "events", ["user_id"]).withColumnRenamed("user_id", "c_custkey"), "c_custkey", "left_anti")


@query("SELECT a.n_nationkey AS i, b.n_nationkey AS j, (a.n_regionkey = b.n_regionkey)::INT AS same FROM nation a JOIN nation b ON a.n_nationkey <> b.n_nationkey")
def op_dyads(spark, d):
    n = read_table(spark, d, "nation")
    a, b = n.select(F.col("n_nationkey").alias("i"), F.col("n_regionkey").alias("x")), n.select(F.col("n_nationkey").alias("j"), F.col("n_regionkey").alias("y"))
    return a.crossJoin(b).where("i <> j").select("i", "j", (F.col("x") == F.col("y")).cast("int").alias("same"))


@query("SELECT k AS band, count(*) AS n FROM events, (SELECT k, k * 30.0::DOUBLE AS lo, k * 30.0::DOUBLE + 45 AS hi FROM range(10) t(k)) WHERE value >= lo AND value < hi GROUP BY 1")
def op_join_range(spark, d):
    bands = spark.range(10).select(F.col("id").alias("band"), (F.col("id") * 30.0).alias("lo"), (F.col("id") * 30.0 + 45).alias("hi"))
    return rel.range_join(read_table(spark, d, "events", ["event_id", "value"]), bands, "value", "lo", "hi", 15.0).groupBy("band").agg(F.count("*").alias("n"))


@query("SELECT e.user_id, e.event_id, (SELECT max(x.event_id) FROM events x WHERE x.user_id = e.user_id AND x.event_type = 'purchase' AND x.ts = (SELECT max(y.ts) FROM events y WHERE y.user_id = e.user_id AND y.event_type = 'purchase' AND y.ts <= e.ts)) AS last_event_id FROM events e WHERE e.event_type = 'view'")
def op_join_asof(spark, d):
    e = read_table(spark, d, "events", ["user_id", "event_id", "ts", "event_type"])
    found = rel.asof(e.where("event_type = 'view'").drop("event_type"), e.where("event_type = 'purchase'").drop("event_type"), "user_id", "ts", "ts", ["event_id"])
    return found.select("user_id", "event_id", "last_event_id")


@query("SELECT count(*) AS overlaps, CAST(sum(a.event_id + b.event_id) AS BIGINT) AS check_sum FROM ev a JOIN ev b ON a.event_id < b.event_id AND a.s < b.e AND b.s < a.e", {"ev": "SELECT event_id, ts AS s, ts + to_microseconds(CAST(floor(value * 60000000) AS BIGINT)) AS e FROM events WHERE event_type = 'purchase'"})
def op_join_interval(spark, d):
    e = read_table(spark, d, "events", ["event_id", "ts", "value", "event_type"]).where("event_type = 'purchase'")
    e = e.withColumn("stop", F.timestamp_add("MICROSECOND", F.floor(F.col("value") * 60000000).cast("long"), F.col("ts")))
    return rel.interval_join(e, "ts", "stop", "event_id").agg(F.count("*").alias("overlaps"), F.sum(F.col("a") + F.col("b")).alias("check_sum"))


@query("SELECT o_custkey, count(*) AS n, round(sum(o_totalprice), 2) AS total, min(o_orderdate) AS first_order, max(o_totalprice) AS largest FROM orders GROUP BY 1")
def op_agg_basic(spark, d):
    return read_table(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"), F.min("o_orderdate").alias("first_order"), F.max("o_totalprice").alias("largest"))


@query("SELECT user_id, count(DISTINCT ts::DATE) AS days, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1")
def op_agg_distinct(spark, d):
    return read_table(spark, d, "events").groupBy("user_id").agg(F.count_distinct(F.to_date("ts")).alias("days"), F.count_distinct("event_type").alias("kinds"))


@query(None)
def op_agg_approx(spark, d):
    return read_table(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"))


_GROUPS = "SELECT c_mktsegment, n_regionkey, CAST(grouping(c_mktsegment) * 2 + grouping(n_regionkey) AS BIGINT) AS grouping_id, count(*) AS n, round(sum(c_acctbal), 2) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY "


def _customers(spark, d):
    n = read_table(spark, d, "nation", ["n_nationkey", "n_regionkey"])
    return read_table(spark, d, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))


_SUMS = lambda: [F.count("*").alias("n"), F.round(F.sum("c_acctbal"), 2).alias("balance")]


@query(_GROUPS + "CUBE (c_mktsegment, n_regionkey)")
def op_cube(spark, d):
    return rel.totals(_customers(spark, d), ["c_mktsegment", "n_regionkey"], _SUMS())


@query(_GROUPS + "ROLLUP (c_mktsegment, n_regionkey)")
def op_rollup(spark, d):
    return rel.totals(_customers(spark, d), ["c_mktsegment", "n_regionkey"], _SUMS(), "rollup")


@query(_GROUPS + "GROUPING SETS ((c_mktsegment), (n_regionkey), ())")
def op_grouping_sets(spark, d):
    return _customers(spark, d).groupingSets([["c_mktsegment"], ["n_regionkey"], []], "c_mktsegment", "n_regionkey").agg(F.grouping_id().cast("long").alias("grouping_id"), *_SUMS())


@query("SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 8) AS r, round(regr_slope(l_extendedprice, l_quantity), 5) AS slope, round(stddev_samp(l_discount), 8) AS sd, count(*) FILTER (WHERE l_tax > 0.04) AS taxed FROM lineitem GROUP BY 1")
def op_agg_stat(spark, d):
    return read_table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 8).alias("r"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 5).alias("slope"), F.round(F.stddev_samp("l_discount"), 8).alias("sd"), F.count(F.when(F.col("l_tax") > 0.04, 1)).alias("taxed"))


@query("SELECT user_id, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS kinds FROM events GROUP BY 1")
def op_collect(spark, d):
    return read_table(spark, d, "events").groupBy("user_id").agg(F.concat_ws(",", F.array_sort(F.collect_set("event_type"))).alias("kinds"))


@query("SELECT o_orderkey, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER (PARTITION BY o_custkey ORDER BY o_orderdate) AS INTEGER) AS rk, CAST(dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderdate) AS INTEGER) AS dr, CAST(ntile(4) OVER w AS INTEGER) AS nt, round(percent_rank() OVER w, 9) AS pr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def op_window_rank(spark, d):
    w, t = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderdate")
    return read_table(spark, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(t).alias("rk"), F.dense_rank().over(t).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(w), 9).alias("pr"))


@query("SELECT conv_id, turn, role, lead(role) OVER w AS next_role, lag(role) OVER w AS prev_role, first(role) OVER w AS first_role FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")
def op_window_analytic(spark, d):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return read_table(spark, d, "conversations").select("conv_id", "turn", "role", F.lead("role").over(w).alias("next_role"), F.lag("role").over(w).alias("prev_role"), F.first("role").over(w).alias("first_role"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 6 PRECEDING AND CURRENT ROW), 6) AS last7 FROM events")
def op_window_rows(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-6, 0)
    return read_table(spark, d, "events").select("event_id", F.round(F.sum("value").over(w), 6).alias("last7"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 604800000000 PRECEDING AND CURRENT ROW), 6) AS week FROM events")
def op_window_range(spark, d):
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-604800000000, 0)
    return read_table(spark, d, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp"))).select("event_id", F.round(F.sum("value").over(w), 6).alias("week"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def op_topk(spark, d):
    return read_table(spark, d, "orders", ["o_orderkey", "o_totalprice"]).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("SELECT o_custkey, o_orderkey, CAST(place AS INTEGER) AS place FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS place FROM orders) WHERE place <= 3")
def op_topk_group(spark, d):
    return rel.top_per(read_table(spark, d, "orders"), ["o_custkey"], [F.desc("o_totalprice"), F.col("o_orderkey")], 3).select("o_custkey", "o_orderkey", "place")


def _ties(spark, d, r):
    return c.edges(spark, d).where(F.col("relation") == r).select("src", "dst")


for _op, _word in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT")):

    def _set(spark, d, op=_op):
        return rel.combine(_ties(spark, d, "A"), _ties(spark, d, "R"), op)

    QUERIES[f"op_set_{_op}"] = _set
    SQL[f"op_set_{_op}"] = with_parts(f"SELECT src, dst FROM edges WHERE relation = 'A' {_word} SELECT src, dst FROM edges WHERE relation = 'R'")


@query("SELECT l_orderkey, l_linenumber, l_partkey FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY l_partkey, l_shipdate, l_extendedprice) AS k FROM lineitem) WHERE k = 1")
def op_dedupe(spark, d):
    return rel.unique(read_table(spark, d, "lineitem"), ["l_orderkey", "l_linenumber"], [F.col("l_partkey"), F.col("l_shipdate"), F.col("l_extendedprice")]).select("l_orderkey", "l_linenumber", "l_partkey")


@query("SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
def op_subquery(spark, d):
    read_table(spark, d, "customer").createOrReplaceTempView("customer_")
    read_table(spark, d, "orders").createOrReplaceTempView("orders_")
    return spark.sql("SELECT c_custkey FROM customer_ WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer_) AND EXISTS (SELECT 1 FROM orders_ WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")


@query("SELECT node, CAST(min(hop) AS INTEGER) AS hop FROM walk GROUP BY 1", {"walk": "SELECT 1::BIGINT AS node, 0 AS hop UNION ALL SELECT dst, 1 FROM edges WHERE relation = 'A' AND src = 1 UNION ALL SELECT b.dst, 2 FROM edges a JOIN edges b ON a.dst = b.src WHERE a.relation = 'A' AND b.relation = 'A' AND a.src = 1"})
def op_cte(spark, d):
    return rel.reach(_ties(spark, d, "A"), [1], 2)


@query("SELECT page_id, length(html) AS letters, CAST(len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS INTEGER) AS links, upper(substr(url, 1, 12)) AS head FROM pages")
def op_string(spark, d):
    return read_table(spark, d, "pages").select("page_id", F.length("html").cast("long").alias("letters"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("links"), F.upper(F.substring("url", 1, 12)).alias("head"))


@query("SELECT event_id, date_trunc('hour', ts) AS hour, CAST(dayofweek(ts) + 1 AS INTEGER) AS weekday, CAST(date_diff('day', DATE '2024-01-01', ts::DATE) AS INTEGER) AS day FROM events")
def op_date(spark, d):
    return read_table(spark, d, "events").select("event_id", F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour"), F.dayofweek("ts").alias("weekday"), F.date_diff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("day"))


@query("SELECT l_orderkey, l_linenumber, round(exp(-l_discount) + ln(1 + l_quantity) + sqrt(l_tax), 7) AS v, greatest(l_discount, l_tax) AS g FROM lineitem")
def op_math(spark, d):
    return read_table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.exp(-F.col("l_discount")) + F.log1p("l_quantity") + F.sqrt("l_tax"), 7).alias("v"), F.greatest("l_discount", "l_tax").alias("g"))


@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 5) AS square, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS positive FROM embeddings")
def op_array(spark, d):
    e = read_table(spark, d, "embeddings")
    return e.select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 5).alias("square"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"))


@query("SELECT event_id, CASE event_type WHEN 'click' THEN 1.0 WHEN 'view' THEN 2.0 ELSE 0.0 END::DOUBLE AS weight FROM events")
def op_map(spark, d):
    m = F.create_map(F.lit("click"), F.lit(1.0), F.lit("view"), F.lit(2.0))
    return read_table(spark, d, "events").select("event_id", F.coalesce(F.element_at(m, F.col("event_type")), F.lit(0.0)).alias("weight"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def op_json(spark, d):
    return read_table(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("SELECT doc_id, coalesce(quality, -1) AS quality, CASE WHEN toxic IS NULL THEN 'unknown' WHEN toxic = 1 THEN 'toxic' ELSE 'clean' END AS state FROM documents LEFT JOIN labels USING (doc_id)")
def op_null(spark, d):
    rows = read_table(spark, d, "documents", ["doc_id"]).join(read_table(spark, d, "labels"), "doc_id", "left")
    return rows.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.when(F.col("toxic").isNull(), "unknown").when(F.col("toxic") == 1, "toxic").otherwise("clean").alias("state"))


@query(f"SELECT c_custkey, {uniform_sql('42', 'c_custkey')} AS u FROM customer")
def op_keyed_uniform(spark, d):
    return read_table(spark, d, "customer", ["c_custkey"]).select("c_custkey", uniform(42, F.col("c_custkey")).alias("u"))


@query(f"SELECT c_mktsegment, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_mktsegment ORDER BY {uniform_sql('42', 'c_custkey')}, c_custkey) AS k FROM customer) WHERE k <= 15")
def op_stratified(spark, d):
    return rel.top_per(read_table(spark, d, "customer"), ["c_mktsegment"], [uniform(42, F.col("c_custkey")), F.col("c_custkey")], 15).select("c_mktsegment", "c_custkey")


# streams, run to their end and held against the batch form


def _stream(spark, d, make, mode):
    return stream.run_once(make(stream.events(spark, f"{d}/events.parque[t]")), shared_dir(spark), mode, shared_dir(spark))


@query("SELECT date_trunc('day', ts) AS window_start, user_id AS person_id, category, round(sum(value), 6) AS minutes FROM (SELECT *, CASE event_type WHEN 'click' THEN 'game' WHEN 'purchase' THEN 'social' WHEN 'view' THEN 'video' ELSE 'other' END AS category FROM events) GROUP BY 1, 2, 3")
def stream_minutes_tumbling(spark, d):
    df = _stream(spark, d, stream.minutes_tumbling, "complete")
    return df.select(F.col("window_start").cast("timestamp_ntz").alias("window_start"), "person_id", "category", F.round("minutes", 6).alias("minutes"))


@query("SELECT user_id AS person_id, min(ts) AS session_start, max(ts) + INTERVAL 30 MINUTE AS session_end, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s")
def stream_sessions(spark, d):
    df = _stream(spark, d, stream.sessions, "complete")
    return df.select("person_id", F.col("session_start").cast("timestamp_ntz").alias("session_start"), F.col("session_end").cast("timestamp_ntz").alias("session_end"), "n")


@query("SELECT user_id AS person_id, round(sum(value), 5) AS minutes, count(*) AS n FROM events GROUP BY 1")
def stream_running_totals(spark, d):
    df = _stream(spark, d, stream.running_totals, "update")
    last = df.groupBy("person_id").agg(F.max(F.struct("n", "minutes")).alias("x"))
    return last.select("person_id", F.round("x.minutes", 5).alias("minutes"), "x.n")


@query("SELECT count(*) AS n FROM events")
def stream_deduplicated(spark, d):
    return _stream(spark, d, stream.deduplicated, "append").agg(F.count("*").alias("n"))


@query("SELECT window_start, person_id, round(sum(value), 6) AS minutes FROM (SELECT date_trunc('day', ts) - k * INTERVAL 1 DAY AS window_start, user_id AS person_id, value FROM events, range(7) t(k)) GROUP BY 1, 2")
def stream_minutes_sliding(spark, d):
    df = _stream(spark, d, stream.minutes_sliding, "complete")
    return df.select(F.col("window_start").cast("timestamp_ntz").alias("window_start"), "person_id", F.round("minutes", 6).alias("minutes"))


@query("SELECT event_id, user_id AS person_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def stream_enriched(spark, d):
    people = read_table(spark, d, "customer", ["c_custkey", "c_mktsegment"]).withColumnRenamed("c_custkey", "person_id")
    return _stream(spark, d, lambda s: stream.enriched(s, people), "append").select("event_id", "person_id", "c_mktsegment")


@query("SELECT a.user_id AS person_id, a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def stream_followed(spark, d):
    return _stream(spark, d, lambda s: stream.followed(s, "view", "purchase"), "append")


_RULE = {"bias": -1.0, "minutes": 0.01, "game": 0.5, "social": 0.2, "video": -0.3}


@query("SELECT event_id, user_id AS person_id, round(1 / (1 + exp(-(-1.0 + 0.01 * value + CASE event_type WHEN 'click' THEN 0.5 WHEN 'purchase' THEN 0.2 WHEN 'view' THEN -0.3 ELSE 0 END))), 8) AS probability FROM events")
def stream_scored(spark, d):
    rows = _stream(spark, d, lambda s: stream.scored(s, _RULE), "append")
    return rows.select("event_id", "person_id", F.round("probability", 8).alias("probability"))


# functions of the user's own, and names for SQL


@query("SELECT l_returnflag, round(sum(l_extendedprice * l_discount) / sum(l_extendedprice), 8) AS discount FROM lineitem GROUP BY 1")
def op_udaf(spark, d):
    @F.pandas_udf("double")
    def weighted(value: pd.Series, weight: pd.Series) -> float:
        return float((value * weight).sum())

    lines = read_table(spark, d, "lineitem", ["l_returnflag", "l_orderkey", "l_discount", "l_extendedprice"])
    # a grouped-aggregate function has no partial sums, so groups are salted first
    parts = lines.groupBy("l_returnflag", F.pmod("l_orderkey", F.lit(64)).alias("salt")).agg(weighted("l_discount", "l_extendedprice").alias("total"), weighted(F.lit(1.0), "l_extendedprice").alias("weight"))
    return parts.groupBy("l_returnflag").agg(F.round(F.sum("total") / F.sum("weight"), 8).alias("discount"))


@query("SELECT p_partkey, CAST(k AS INTEGER) AS place, string_split(p_name, ' ')[k + 1] AS word FROM part, range(20) t(k) WHERE k < len(string_split(p_name, ' '))")
def op_udtf(spark, d):
    @F.udtf(returnType="place int, word string")
    class Words:
        def eval(self, text: str):
            yield from enumerate(text.split(" ") if text is not None else [])

    spark.udtf.register("trifactor_words", Words)
    read_table(spark, d, "part", ["p_partkey", "p_name"]).createOrReplaceTempView("trifactor_part")
    return spark.sql("SELECT p_partkey, w.place, w.word FROM trifactor_part, LATERAL trifactor_words(p_name) w")


@query("SELECT i AS item_id, ['n','e','o','a','c'][1 + i % 5] AS scale, CASE WHEN (i // 5) % 2 = 1 THEN -1 ELSE 1 END AS direction FROM (SELECT DISTINCT CAST(l_partkey % 80 AS INTEGER) AS i FROM lineitem WHERE l_partkey IS NOT NULL)")
def op_item_key(spark, d):
    """The key of the items that the lines answer."""
    answered = read_table(spark, d, "lineitem", ["l_partkey"], "l_partkey IS NOT NULL")
    return scales.keyed_items(answered.select((F.col("l_partkey") % 80).cast("int").alias("item_id")).distinct())


@query("SELECT relation, count(*) AS ties, count(DISTINCT src) AS namers, round(avg(n), 6) AS mean_n FROM edges LEFT JOIN scores ON person_id = dst GROUP BY 1", {})
def op_sql_surface(spark, d):
    sql.register(spark, d)
    return spark.sql("SELECT relation, count(*) AS ties, count(DISTINCT src) AS namers, round(avg(n), 6) AS mean_n FROM tf_nominations LEFT JOIN tf_scores ON person_id = dst GROUP BY relation")


@query("SELECT c_mktsegment, count(*) AS orders, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def op_join_bucketed(spark, d):
    """Both sides saved in buckets of the key, so the join needs no exchange."""
    write_buckets(read_table(spark, d, "orders", ["o_custkey", "o_totalprice"]), "trifactor_orders_b", "o_custkey", 8, shared_dir(spark))
    write_buckets(read_table(spark, d, "customer", ["c_custkey", "c_mktsegment"]), "trifactor_customer_b", "c_custkey", 8, shared_dir(spark))
    rows = spark.table("trifactor_orders_b").join(spark.table("trifactor_customer_b").hint("merge"), F.col("o_custkey") == F.col("c_custkey"))
    return rows.groupBy("c_mktsegment").agg(F.count("*").alias("orders"), F.round(F.sum("o_totalprice"), 2).alias("total"))
