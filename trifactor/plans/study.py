"""Queries of the study's methods: preparation, description, correlation, graphs, samples, models."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.dist import normal_p_value
from ..models import mlp
from ..operators import activity, centrality, correlate, describe, ergm, evaluate, features, networks, sampling, scales
from ..sources.shared import cut
from ..sources.tables import read_table
from . import cohorts as c
from .texts import keyed, uniform, with_parts

QUERIES, SQL = {}, {}
TRAITS, BEHAVIOUR, RANKS = features.P, features.B, features.S
NUMBERS, CLASSES = (*TRAITS, *BEHAVIOUR), ("m1", "m2", "m3", "m4", "m5")
#: Runs of the splits that SQL repeats, and of the accuracy workloads.
RUNS, ACCURACY_RUNS = 3, 50


def query(sql: str | None = None, extra: dict[str, str] | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = with_parts(sql, extra)
        return f

    return add


def rounded(df, digits: int = 8, skip=()):
    return df.select(*[F.round(x, digits).alias(x) if t == "double" and x not in skip else F.col(x) for x, t in df.dtypes])


def rounds(columns, digits: int = 8) -> str:
    return ", ".join(f"round({x}, {digits}) AS {x}" for x in columns)


# preparation


@query(f"SELECT person_id, {rounds(TRAITS)}, items_answered FROM scores")
def scale_scores(spark, d):
    return rounded(c.trait_scores(spark, d))


@query("SELECT person_id, items_answered, " + ", ".join(f"round(50 + coalesce(10 * ({t} - avg({t}) OVER ()) / nullif(stddev_pop({t}) OVER (), 0), CASE WHEN {t} IS NULL THEN NULL ELSE 0 END), 7) AS {t}" for t in TRAITS) + " FROM scores")
def scale_t_scores(spark, d):
    return rounded(scales.t_score(c.trait_scores(spark, d), TRAITS), 7)


@query("SELECT person_id, CASE WHEN n IS NULL THEN NULL WHEN n >= 60 THEN 1 ELSE 0 END AS abnormal FROM scores")
def symptom_flags(spark, d):
    return scales.flag(c.trait_scores(spark, d), "n", 60.0, "abnormal").select("person_id", "abnormal")


@query("SELECT person_id, m1, m2, m3, m4, m5, m_obs1, m_obs2, m_obs3, m_obs4, m_obs5 FROM outcomes JOIN nulls USING (person_id)")
def planted_outcomes(spark, d):
    return c.planted_outcomes(spark, d)


@query(f"SELECT person_id, {rounds(BEHAVIOUR, 6)} FROM uminutes")
def activity_minutes_user(spark, d):
    return rounded(activity.time_spent(c.user_records(spark, d)), 6)


@query(f"SELECT person_id, {rounds(BEHAVIOUR, 6)} FROM cminutes")
def activity_minutes_customer(spark, d):
    return rounded(activity.time_spent(c.buyer_records(spark, d)), 6)


@query("SELECT person_id, " + ", ".join(f"round(coalesce(sum(minutes) FILTER (WHERE category = '{k}'), 0) / (date_diff('day', min(start_ts)::DATE, max(start_ts)::DATE) + 1), 6) AS {b}" for b, k in zip(BEHAVIOUR, activity.CATEGORIES, strict=True)) + " FROM urecords GROUP BY 1")
def activity_per_day(spark, d):
    return rounded(activity.time_spent(c.user_records(spark, d), "day"), 6)


@query(
    "SELECT person_id, " + ", ".join(f"round(coalesce(sum(gap) FILTER (WHERE category = '{k}'), 0), 9) AS {b}" for b, k in zip(BEHAVIOUR, activity.CATEGORIES, strict=True))
    + " FROM (SELECT *, CASE WHEN later IS NOT NULL THEN least(date_diff('microsecond', start_ts, later) / 60e6::DOUBLE, 480) END AS gap FROM (SELECT *, lead(start_ts) OVER (PARTITION BY person_id ORDER BY start_ts, event_id) AS later FROM urecords)) GROUP BY 1"
)
def activity_gap_minutes(spark, d):
    return rounded(activity.time_spent(c.user_records(spark, d, "next")), 9)


@query("SELECT count(*) AS persons, round(avg(n), 8) AS mean_records, min(n) AS least, max(n) AS most FROM (SELECT person_id, count(*) AS n FROM urecords GROUP BY 1)")
def record_counts(spark, d):
    return rounded(activity.record_counts(c.user_records(spark, d)))


@query("SELECT * FROM edges")
def nominations(spark, d):
    return c.edges(spark, d)


@query("SELECT relation, count(*) AS named, count(*) FILTER (WHERE dst NOT IN (SELECT person_id FROM people WHERE person_id % 2 = 0)) AS outside FROM handoffs WHERE dst IS NOT NULL AND src <> dst GROUP BY 1")
def outsider_drop(spark, d):
    pairs = networks.handoff_pairs(read_table(spark, d, "orders"), read_table(spark, d, "lineitem"))
    return networks.outsiders(pairs, c.people(spark, d).where("person_id % 2 = 0"))


@query(
    "SELECT relation, src, dst, CAST(position AS INTEGER) AS position FROM (SELECT *, row_number() OVER (PARTITION BY relation, src ORDER BY gap, dst) AS position FROM gaps) WHERE position <= 5 + src % 4",
    {
        "slices": "SELECT vec_id, 'v' || k AS relation, list_transform(embedding[1 + (k - 1) * 5 : k * 5], lambda x: x::DOUBLE) AS x FROM embeddings, range(1, 12) t(k)",
        "gaps": "SELECT a.relation, a.vec_id AS src, b.vec_id AS dst, round(" + " + ".join(f"(a.x[{i}] - b.x[{i}]) * (a.x[{i}] - b.x[{i}])" for i in range(1, 6)) + ", 9) AS gap FROM slices a JOIN slices b ON a.relation = b.relation AND a.vec_id <> b.vec_id",
    },
)
def nominations_nearest_vec(spark, d):
    return networks.nearest(read_table(spark, d, "embeddings", ["vec_id", "embedding"]))


def _scaled_ranks(df):
    df = cut(df)
    rows = df.join(F.broadcast(df.agg(F.count("*").alias("n_"))), F.lit(True))
    return rows.select("person_id", *[F.round(x, 6).alias(x) for x in (*TRAITS, *BEHAVIOUR)], *[F.round(F.col(x) * F.col("n_"), 6).alias(x) for x in RANKS])


_MATRIX = f"person_id, {rounds((*TRAITS, *BEHAVIOUR), 6)}, " + ", ".join(f"round({x} * count(*) OVER (), 6) AS {x}" for x in RANKS)


@query(f"SELECT {_MATRIX} FROM matrix")
def factor_matrix(spark, d):
    return _scaled_ranks(c.factor_matrix(spark, d))


@query(f"SELECT m.person_id, gpa, gender, ethnicity, {rounds((*TRAITS, *BEHAVIOUR), 6)} FROM matrix m JOIN demographics USING (person_id)")
def factor_matrix_demographic(spark, d):
    return c.factor_matrix(spark, d, c.demographics(spark, d)).select("person_id", "gpa", "gender", "ethnicity", *[F.round(x, 6).alias(x) for x in (*TRAITS, *BEHAVIOUR)])


# description

_LONG_T = {"long_t": " UNION ALL ".join(f"SELECT '{t}' AS variable, person_id, {t} AS value FROM scores WHERE {t} IS NOT NULL" for t in TRAITS)}
_LONG_B = {"long_b": " UNION ALL ".join(f"SELECT '{t}' AS variable, person_id, {t} AS value FROM uminutes" for t in BEHAVIOUR)}
_FENCES = _LONG_T | {
    "quarts": "SELECT variable, avg(value) AS mean, min(value) AS min, quantile_cont(value, 0.25) AS q1, quantile_cont(value, 0.5) AS median, quantile_cont(value, 0.75) AS q3, max(value) AS max FROM long_t GROUP BY 1",
    "fences": "SELECT *, q1 - 1.5 * (q3 - q1) AS low_fence, q3 + 1.5 * (q3 - q1) AS high_fence FROM quarts",
}


@query(
    f"SELECT variable, {rounds(('mean', 'min', 'q1', 'median', 'q3', 'max', 'low_fence', 'high_fence'), 7)}, (SELECT count(*) FROM long_t l WHERE l.variable = f.variable AND (value < low_fence OR value > high_fence)) AS extremes FROM fences f",
    _FENCES,
)
def box_scores(spark, d):
    return rounded(describe.box(c.trait_scores(spark, d), TRAITS), 7)


@query("SELECT variable, person_id, round(value, 8) AS value FROM long_t JOIN fences USING (variable) WHERE value < low_fence OR value > high_fence", _FENCES)
def box_outliers(spark, d):
    return rounded(describe.outliers(c.trait_scores(spark, d), "person_id", TRAITS))


@query(
    "SELECT variable, count(value) AS n, round(avg(value), 6) AS mean, round(stddev_pop(value), 6) AS sd, round(avg(pow(value - m, 3)) / pow(stddev_pop(value), 3), 6) AS skew, round(avg(pow(value - m, 4)) / pow(stddev_pop(value), 4) - 3, 6) AS kurt FROM (SELECT *, avg(value) OVER (PARTITION BY variable) AS m FROM long_t) GROUP BY 1",
    _LONG_T,
)
def score_moments(spark, d):
    return rounded(describe.moments(c.trait_scores(spark, d), TRAITS), 6)


@query(
    "SELECT s.variable, s.bin * 100.0::DOUBLE AS bin_start, coalesce(b.frequency, 0) AS frequency FROM (SELECT variable, unnest(range(min(bin), max(bin) + 1)) AS bin FROM bins GROUP BY 1) s LEFT JOIN bins b USING (variable, bin)",
    _LONG_B | {"bins": "SELECT variable, CAST(floor(value / 100) AS BIGINT) AS bin, count(*) AS frequency FROM long_b GROUP BY 1, 2"},
)
def minutes_histogram(spark, d):
    return describe.histogram(activity.time_spent(c.user_records(spark, d)), BEHAVIOUR, 100.0)


@query(
    "SELECT variable, k, round(x, 5) AS x, round(sum(frequency * exp(-0.5 * pow((x - mid) / h, 2)) / (n * h * sqrt(2 * pi()))), 9) AS density FROM (SELECT variable, n, h, CAST(k AS INTEGER) AS k, lo - 3 * h + k * (hi - lo + 6 * h) / 100 AS x FROM band, range(101) t(k)) JOIN (SELECT variable, floor(value / 100) * 100 + 50 AS mid, count(*) AS frequency FROM long_b GROUP BY 1, 2) USING (variable) GROUP BY 1, 2, x",
    _LONG_B
    | {
        "spread": "SELECT variable, count(*) AS n, stddev_samp(value) AS sd, quantile_cont(value, 0.75) - quantile_cont(value, 0.25) AS iqr, min(value) AS lo, max(value) AS hi FROM long_b GROUP BY 1",
        "band": "SELECT variable, n, lo, hi, 0.9 * CASE WHEN iqr > 0 THEN least(sd, iqr / 1.34) ELSE sd END * pow(n, -0.2) AS h FROM spread",
    },
)
def minutes_density(spark, d):
    df = describe.density(activity.time_spent(c.user_records(spark, d)), BEHAVIOUR, 100.0)
    return df.select("variable", "k", F.round("x", 5).alias("x"), F.round("density", 9).alias("density"))


@query("SELECT variable, bound, round(avg((value < bound)::INT), 8) AS share FROM long_b, (SELECT unnest([200.0::DOUBLE, 500.0::DOUBLE, 1000.0::DOUBLE]) AS bound) GROUP BY 1, 2", _LONG_B)
def minutes_share_below(spark, d):
    return rounded(describe.share_below(activity.time_spent(c.user_records(spark, d)), BEHAVIOUR, (200, 500, 1000)))


@query("SELECT variable, round(total, 5) AS total, CAST(row_number() OVER (ORDER BY total DESC, variable) AS INTEGER) AS place FROM (SELECT variable, sum(value) AS total FROM long_b GROUP BY 1)", _LONG_B)
def minutes_ranking(spark, d):
    return rounded(describe.order_by_total(activity.time_spent(c.user_records(spark, d)), BEHAVIOUR), 5)


def _degrees(spark, d):
    return networks.degree(c.people(spark, d), c.edges(spark, d))


@query("SELECT * FROM degrees")
def indegree(spark, d):
    return _degrees(spark, d)


@query("SELECT relation, degree, count(*) AS frequency FROM degrees GROUP BY 1, 2")
def indegree_histogram(spark, d):
    return _degrees(spark, d).groupBy("relation", "degree").agg(F.count("*").alias("frequency"))


@query(
    "SELECT relation, round(mean_degree, 8) AS mean_degree, round(share_mid, 8) AS share_mid, max_degree, round(skew, 6) AS skew, mode_degree FROM (SELECT relation, avg(degree) AS mean_degree, avg((degree BETWEEN 2 AND 6)::INT) AS share_mid, max(degree) AS max_degree, avg(pow(degree - m, 3)) / pow(stddev_pop(degree), 3) AS skew FROM (SELECT *, avg(degree) OVER (PARTITION BY relation) AS m FROM degrees) GROUP BY 1) JOIN (SELECT relation, degree AS mode_degree FROM (SELECT relation, degree, row_number() OVER (PARTITION BY relation ORDER BY count(*) DESC, degree) AS k FROM degrees GROUP BY 1, 2) WHERE k = 1) USING (relation)"
)
def indegree_summary(spark, d):
    df = networks.degree_summary(_degrees(spark, d))
    return df.select("relation", F.round("mean_degree", 8).alias("mean_degree"), F.round("share_mid", 8).alias("share_mid"), "max_degree", F.round("skew", 6).alias("skew"), "mode_degree")


@query("SELECT relation, person_id, degree, CAST(place AS INTEGER) AS place FROM (SELECT *, row_number() OVER (PARTITION BY relation ORDER BY degree DESC, person_id) AS place FROM degrees) WHERE place <= 10")
def central_people(spark, d):
    return networks.central(_degrees(spark, d), 10)


@query(" UNION ALL ".join(f"SELECT '{m}' AS problem, CAST(sum({m}) AS BIGINT) AS abnormal, CAST(sum(1 - {m}) AS BIGINT) AS ordinary, count(*) AS total, round(avg({m}), 8) AS share FROM outcomes" for m in CLASSES))
def outcome_prevalence(spark, d):
    return rounded(describe.prevalence(c.planted_outcomes(spark, d), CLASSES))


_MUTUAL = "SELECT a.relation, count(*) AS mutual FROM edges a JOIN edges b ON a.relation = b.relation AND a.src = b.dst AND a.dst = b.src WHERE a.src < a.dst GROUP BY 1"
_TRIADS = "SELECT a.relation, count(*) AS triads FROM edges a JOIN edges b ON a.relation = b.relation AND a.dst = b.src AND a.src <> b.dst JOIN edges x ON x.relation = a.relation AND x.src = a.src AND x.dst = b.dst GROUP BY 1"


@query(
    "SELECT relation, nodes, edges_ AS edges, round(edges_ / (nodes * (nodes - 1))::DOUBLE, 10) AS density, coalesce(mutual, 0) AS mutual, coalesce(triads, 0) AS triads FROM (SELECT relation, count(*) AS edges_, (SELECT count(*) FROM people) AS nodes FROM edges GROUP BY 1) LEFT JOIN mutuals USING (relation) LEFT JOIN triples USING (relation)",
    {"mutuals": _MUTUAL, "triples": _TRIADS},
)
def network_structure(spark, d):
    return rounded(networks.structure(c.people(spark, d), cut(c.edges(spark, d))), 10)


# correlation


def _corr_sql(pairs, table, by=""):
    g = f"{by}, " if by else ""
    return " UNION ALL ".join(
        f"SELECT {g}'{a}' AS \"left\", '{b}' AS \"right\", count(*) FILTER (WHERE {a} IS NOT NULL AND {b} IS NOT NULL) AS n, round(corr({a}, {b}), 6) AS r FROM {table}" + (f" GROUP BY {by}" if by else "") for a, b in pairs
    )


def _corr_t(pairs, table, by=""):
    return f"SELECT *, round(r0 * sqrt((n - 2) / (1 - r0 * r0)), 4) AS t FROM (SELECT *, r AS r0 FROM ({_corr_sql(pairs, table, by)}))".replace("SELECT *, round", "SELECT * EXCLUDE (r0), round")


def _half(cols):
    return [(a, b) for k, a in enumerate(cols) for b in cols[k + 1 :]]


def _tidy(rows):
    rows = rows.withColumn("r", F.round("r", 6))
    return rows.withColumn("t", F.round(F.col("r") * F.sqrt((F.col("n") - 2) / (1 - F.col("r") * F.col("r"))), 4))


@query(_corr_t(_half(TRAITS), "scores"))
def corr_internal_traits(spark, d):
    return _tidy(correlate.internal(c.trait_scores(spark, d), TRAITS))


@query(_corr_t(_half(BEHAVIOUR), "cminutes"))
def corr_internal_behaviour(spark, d):
    return _tidy(correlate.internal(activity.time_spent(c.buyer_records(spark, d)), BEHAVIOUR))


@query(_corr_t(_half(CLASSES), "outcomes"))
def corr_internal_outcomes(spark, d):
    return _tidy(correlate.internal(c.planted_outcomes(spark, d), CLASSES))


_WIDE_D = {"wide_degrees": "SELECT person_id, " + ", ".join(f"max(degree) FILTER (WHERE relation = '{r}') AS d{k}" for k, r in enumerate(networks.RELATIONS, 1)) + " FROM degrees GROUP BY 1"}


@query(_corr_t(_half([f"d{k}" for k in range(1, 12)]), "wide_degrees"), _WIDE_D)
def corr_internal_indegree(spark, d):
    return _tidy(correlate.internal(features.indegree_columns(_degrees(spark, d)), [f"d{k}" for k in range(1, 12)]))


@query(_corr_t([(m, x) for m in CLASSES for x in NUMBERS], "joined"), {"joined": "SELECT * FROM matrix JOIN outcomes USING (person_id)"})
def corr_outcome_factor(spark, d):
    x = cut(c.factor_matrix(spark, d))
    return _tidy(correlate.pairs(x.join(c.planted_outcomes(spark, d, x), "person_id"), CLASSES, NUMBERS))


@query(None)
def corr_outcome_factor_tested(spark, d):
    x = cut(c.factor_matrix(spark, d))
    return correlate.tested(correlate.pairs(x.join(c.planted_outcomes(spark, d, x), "person_id"), CLASSES, NUMBERS))


@query(_corr_t([("degree", x) for x in (*NUMBERS, *CLASSES)], "joined", "relation"), {"joined": "SELECT * FROM degrees JOIN matrix USING (person_id) JOIN outcomes USING (person_id)"})
def corr_indegree_factor(spark, d):
    x = cut(c.factor_matrix(spark, d))
    rows = _degrees(spark, d).join(x.join(c.planted_outcomes(spark, d, x), "person_id"), "person_id")
    return _tidy(correlate.pairs(rows, ["degree"], (*NUMBERS, *CLASSES), ["relation"]))


@query(_corr_t([(b, p) for b in BEHAVIOUR for p in TRAITS], "matrix"))
def corr_behaviour_traits(spark, d):
    return _tidy(correlate.pairs(c.factor_matrix(spark, d), BEHAVIOUR, TRAITS))


_RANKED = {"ranked": "SELECT person_id, " + ", ".join(f"rank() OVER (ORDER BY {b}) + (count(*) OVER (PARTITION BY {b}) - 1) / 2.0::DOUBLE AS {b}" for b in BEHAVIOUR) + " FROM cminutes"}


@query(_corr_sql(_half(BEHAVIOUR), "ranked"), _RANKED)
def corr_spearman(spark, d):
    rows = correlate.pairs(activity.time_spent(c.buyer_records(spark, d)), BEHAVIOUR, BEHAVIOUR, method="spearman")
    return rows.where('left < right').withColumn("r", F.round("r", 6))


# graph models


def _attributes(spark, d):
    x = cut(c.factor_matrix(spark, d))
    return cut(x.select("person_id", *NUMBERS).join(c.planted_outcomes(spark, d, x), "person_id"))


_NODES = {"attr": "SELECT * FROM matrix JOIN outcomes USING (person_id)", "tied": "SELECT e.relation, " + ", ".join(f"i.{x} AS i_{x}, j.{x} AS j_{x}" for x in (*NUMBERS, *CLASSES)) + " FROM edges e JOIN attr i ON i.person_id = e.src JOIN attr j ON j.person_id = e.dst"}
_TERM_SQL = {"edges": "1"} | {f"{k}.{a}": v for a in NUMBERS for k, v in (("sender", f"i_{a}"), ("receiver", f"j_{a}"), ("absdiff", f"abs(i_{a} - j_{a})"))} | {f"match.{m}": f"(i_{m} = j_{m})::INT" for m in CLASSES}


@query(" UNION ALL ".join(f"SELECT relation, '{t}' AS term, round(sum({v})::DOUBLE, 4) AS value FROM tied GROUP BY 1" for t, v in _TERM_SQL.items()), _NODES)
def ergm_statistics(spark, d):
    return rounded(ergm.statistics(_attributes(spark, d), c.edges(spark, d), NUMBERS, CLASSES), 4)


@query("SELECT * FROM mutuals", {"mutuals": _MUTUAL})
def ergm_mutual(spark, d):
    return networks.mutual_ties(c.edges(spark, d))


@query("SELECT * FROM triples", {"triples": _TRIADS})
def ergm_ttriads(spark, d):
    return networks.transitive_triads(cut(c.edges(spark, d)))


@query("SELECT relation, ties, pairs, round(ln(ties / (pairs - ties)::DOUBLE), 8) AS estimate, round(1 / sqrt(pairs * (ties / pairs::DOUBLE) * (1 - ties / pairs::DOUBLE)), 8) AS se FROM (SELECT relation, count(*) AS ties, (SELECT count(*) * (count(*) - 1) FROM people) AS pairs FROM edges GROUP BY 1)")
def ergm_null_model(spark, d):
    n = c.people(spark, d).agg((F.count("*") * (F.count("*") - 1)).alias("pairs"))
    rows = c.edges(spark, d).groupBy("relation").agg(F.count("*").alias("ties")).crossJoin(F.broadcast(n))
    q = F.col("ties") / F.col("pairs")
    return rows.select("relation", "ties", "pairs", F.round(F.log(F.col("ties") / (F.col("pairs") - F.col("ties"))), 8).alias("estimate"), F.round(1 / F.sqrt(F.col("pairs") * q * (1 - q)), 8).alias("se"))


@query(
    "SELECT relation, t.term, round(t.value - 0.5 * a.value, 2) AS score FROM (" + " UNION ALL ".join(f"SELECT relation, '{t}' AS term, sum({v})::DOUBLE AS value FROM tied GROUP BY 1" for t, v in _TERM_SQL.items() if t in ("edges", "sender.n", "receiver.e", "absdiff.o", "match.m1"))
    + ") t JOIN (" + " UNION ALL ".join(f"SELECT '{t}' AS term, sum({v})::DOUBLE AS value FROM dyads" for t, v in _TERM_SQL.items() if t in ("edges", "sender.n", "receiver.e", "absdiff.o", "match.m1")) + ") a USING (term)",
    _NODES | {"dyads": "SELECT " + ", ".join(f"i.{x} AS i_{x}, j.{x} AS j_{x}" for x in ("n", "e", "o", "m1")) + " FROM attr i JOIN attr j ON i.person_id <> j.person_id"},
)
def ergm_score_at_zero(spark, d):
    """Gradient of the log-likelihood at zero weights: observed minus half of all pairs' changes."""
    nodes, want = _attributes(spark, d), ("edges", "sender.n", "receiver.e", "absdiff.o", "match.m1")
    whole = ergm.pair_totals(nodes, ("n", "e", "o"), ("m1",)).where(F.col("term").isin(*want))
    seen = ergm.statistics(nodes, c.edges(spark, d), NUMBERS, CLASSES).join(F.broadcast(whole), "term")
    return seen.select("relation", "term", F.round(F.col("value") - 0.5 * F.col("whole"), 2).alias("score"))


def _table(spark, d, sampled):
    nodes, edges = _attributes(spark, d), cut(c.edges(spark, d))
    frame = ergm.sampled_frame(nodes, edges, NUMBERS, CLASSES) if sampled else ergm.change_frame(nodes, edges, NUMBERS, CLASSES)
    return spark.createDataFrame(ergm.fit(frame, ergm.term_names(NUMBERS, CLASSES), counts=not sampled))


@query(None)
def ergm_sampled(spark, d):
    return _table(spark, d, True)


@query(None)
def ergm_report(spark, d):
    n = c.people(spark, d).count()
    return ergm.report(_table(spark, d, n * (n - 1) > ergm.MAX_DYADS))


@query(None)
def ergm_gof(spark, d):
    return ergm.goodness_of_fit(c.people(spark, d), cut(c.edges(spark, d)), 20)


# ranks


@query("SELECT relation, person_id, round(rank * n, 7) AS rank FROM rank30 JOIN cohort USING (relation, person_id)")
def pagerank_fixed(spark, d):
    nodes = c.people(spark, d)
    return c.ranks(spark, d, engine="join").join(F.broadcast(nodes.agg(F.count("*").alias("n_"))), F.lit(True)).select("relation", "person_id", F.round(F.col("rank") * F.col("n_"), 7).alias("rank"))


@query("SELECT relation, person_id, round(rank * n, 7) AS rank FROM drank30 JOIN cohort USING (relation, person_id)")
def pagerank_redistribute(spark, d):
    nodes = c.people(spark, d)
    return c.ranks(spark, d, dangling="redistribute").join(F.broadcast(nodes.agg(F.count("*").alias("n_"))), F.lit(True)).select("relation", "person_id", F.round(F.col("rank") * F.col("n_"), 7).alias("rank"))


@query(None)
def pagerank_converged(spark, d):
    return c.ranks(spark, d, iterations=None, tol_mode="per_node")


# samples

_LABELLED = {
    "samples0": " UNION ALL ".join(f"SELECT '{m}' AS problem, person_id, {m} AS y FROM outcomes" for m in CLASSES),
    "sizes": "SELECT problem, sum(y) AS pos, sum(1 - y) AS neg FROM samples0 GROUP BY 1",
    "placed": f"SELECT problem, CAST(run AS INTEGER) AS run, person_id, y, CAST(ceil(pos / 2) AS BIGINT) AS n_train, CAST(floor(pos / 2) AS BIGINT) AS n_test, least(200, neg - floor(pos / 2)) AS quota, row_number() OVER (PARTITION BY problem, run, y ORDER BY {keyed('42', 'run', 'problem', 'person_id')}, person_id) AS place FROM samples0 JOIN sizes USING (problem), range({RUNS}) t(run)",
    "splits": "SELECT problem, run, person_id, CASE WHEN y = 1 AND place <= n_train THEN 'train' WHEN y = 1 THEN 'test' WHEN place <= quota THEN 'train' WHEN place <= quota + n_test THEN 'test' END AS split, y FROM placed",
}


def _split(spark, d, x=None):
    return sampling.split(c.planted_outcomes(spark, d, x), CLASSES, RUNS, prefilter=False)


@query("SELECT * FROM splits WHERE split IS NOT NULL", _LABELLED)
def split_assignment(spark, d):
    return _split(spark, d)


@query("SELECT problem, run, split, y, count(*) AS n FROM splits WHERE split IS NOT NULL GROUP BY 1, 2, 3, 4", _LABELLED)
def balance_audit(spark, d):
    return sampling.audit(_split(spark, d))


_POINTS = _LABELLED | {
    "trained": "SELECT s.problem, s.run, s.person_id, [" + ", ".join(f"m.{t}" for t in TRAITS) + "] AS x FROM splits s JOIN matrix m USING (person_id) WHERE split = 'train' AND y = 1",
    "near": "SELECT problem, run, base_id, partner_id FROM (SELECT a.problem, a.run, a.person_id AS base_id, b.person_id AS partner_id, row_number() OVER (PARTITION BY a.problem, a.run, a.person_id ORDER BY round(" + " + ".join(f"(a.x[{k}] - b.x[{k}]) * (a.x[{k}] - b.x[{k}])" for k in range(1, 6)) + ", 9), b.person_id) AS place FROM trained a JOIN trained b ON a.problem = b.problem AND a.run = b.run AND a.person_id <> b.person_id) WHERE place = 1",
}


def _points(spark, d):
    x = cut(c.factor_matrix(spark, d))
    return cut(_split(spark, d, x).join(x.select("person_id", F.array(*TRAITS).alias("x")), "person_id"))


@query("SELECT * FROM near", _POINTS)
def smote_partners(spark, d):
    return sampling.partners(_points(spark, d)).drop("place")


@query(
    f"SELECT b.problem, b.run, CAST(t AS INTEGER) AS dummy_no, b.person_id AS base_id, near.partner_id, round({uniform('42', 'b.run', 'b.problem', 't')}, 9) AS u, " + ", ".join(f"round(b.x[{k}] + {uniform('42', 'b.run', 'b.problem', 't')} * (p.x[{k}] - b.x[{k}]), 7) AS x{k}" for k in range(1, 6))
    + " FROM (SELECT *, row_number() OVER (PARTITION BY problem, run ORDER BY person_id) AS turn, count(*) OVER (PARTITION BY problem, run) AS n FROM trained) b JOIN range(1, 201) g(t) ON (t - 1) % n + 1 = turn JOIN near ON near.problem = b.problem AND near.run = b.run AND near.base_id = b.person_id JOIN trained p ON p.problem = b.problem AND p.run = b.run AND p.person_id = near.partner_id",
    _POINTS,
)
def smote_dummies(spark, d):
    rows = sampling.smote(_points(spark, d))
    return rows.select("problem", "run", "dummy_no", "base_id", "partner_id", F.round("u", 9).alias("u"), *[F.round(F.col("x")[k - 1], 7).alias(f"x{k}") for k in range(1, 6)])


# models

FIXED = mlp.start(5, mlp.Settings(hidden=3), "fixed")


@query(
    "SELECT person_id, round(1 / (1 + exp(z0 - z1)), 8) AS probability, CASE WHEN z1 > z0 THEN 1 ELSE 0 END AS prediction FROM (SELECT person_id, " + ", ".join("(" + " + ".join(f"h{j} * {float(FIXED[2][j, k])!r}" for j in range(3)) + f") AS z{k}" for k in range(2)) + " FROM (SELECT person_id, "
    + ", ".join("greatest(0, " + " + ".join(f"{t} / 100 * {float(FIXED[0][i, j])!r}" for i, t in enumerate(TRAITS)) + f") AS h{j}" for j in range(3)) + " FROM matrix))"
)
def mlp_score_fixed(spark, d):
    """Fixed weights: the forward pass as column arithmetic."""
    x = c.factor_matrix(spark, d)
    hidden = [F.greatest(F.lit(0.0), sum((F.col(t) / 100 * float(FIXED[0][i, j]) for i, t in enumerate(TRAITS)), F.lit(0.0))) for j in range(3)]
    rows = x.select("person_id", *[h.alias(f"h{j}") for j, h in enumerate(hidden)])
    z = [sum((F.col(f"h{j}") * float(FIXED[2][j, k]) for j in range(3)), F.lit(0.0)) for k in range(2)]
    rows = rows.select("person_id", z[0].alias("z0"), z[1].alias("z1"))
    return rows.select("person_id", F.round(1 / (1 + F.exp(F.col("z0") - F.col("z1"))), 8).alias("probability"), (F.col("z1") > F.col("z0")).cast("int").alias("prediction"))


def _sample(spark, d, outcomes=CLASSES, cols=(*TRAITS, *BEHAVIOUR, *RANKS), nodes=None, runs=ACCURACY_RUNS):
    x = cut(c.factor_matrix(spark, d, nodes))
    return cut(evaluate.scaled_sample(x, c.planted_outcomes(spark, d, x), outcomes, runs, cols)), list(cols)


@query(None)
def mlp_train_predict(spark, d):
    sample, cols = _sample(spark, d, ("m2",), runs=RUNS)
    return evaluate.grid(sample, cols, ["PBS"])


@query(None)
def combo_accuracy(spark, d):
    sample, cols = _sample(spark, d)
    return evaluate.mean_over_runs(evaluate.accuracy(evaluate.grid(sample, cols, features.COMBOS)))


@query(None)
def combo_order(spark, d):
    sample, cols = _sample(spark, d)
    return evaluate.order_checks(cut(evaluate.mean_over_runs(evaluate.accuracy(evaluate.grid(sample, cols, features.COMBOS)))))


@query(None)
def demographic_accuracy(spark, d):
    cols = (*TRAITS, *BEHAVIOUR, *RANKS, "gpa", "gender", *features.ADDED["E"])
    sample, cols = _sample(spark, d, CLASSES, cols, c.demographics(spark, d).drop("ethnicity"))
    return evaluate.robustness(evaluate.delta_points(evaluate.mean_over_runs(evaluate.accuracy(evaluate.grid(sample, cols, ["PBS", "PBSA", "PBSG", "PBSE"])))))


@query(None)
def baseline_accuracy(spark, d):
    sample, cols = _sample(spark, d)
    methods = ["network", "logistic", "svm", "knn", "tree", "naive_bayes", "chance"]
    return evaluate.delta_points(cut(evaluate.mean_over_runs(evaluate.accuracy(evaluate.grid(sample, cols, ["PBS"], methods)))))


@query(None)
def baseline_gains(spark, d):
    return evaluate.gains(baseline_accuracy(spark, d))


@query(None)
def ablation_accuracy(spark, d):
    sample, cols = _sample(spark, d)
    return evaluate.mean_over_runs(evaluate.accuracy(evaluate.grid(sample, cols, ["PBS"], list(mlp.variants()))))


@query(None)
def balance_accuracy(spark, d):
    sample, cols = _sample(spark, d)
    rows = None
    for how in ("smote", "duplicate", "weight", "none"):
        own = evaluate.mean_over_runs(evaluate.accuracy(evaluate.grid(sample, cols, ["PBS"], balance=how))).withColumn("balance", F.lit(how))
        rows = own if rows is None else rows.union(own)
    return rows


@query(None)
def null_control_accuracy(spark, d):
    sample, cols = _sample(spark, d, ("m_obs1", "m_obs2", "m_obs3", "m_obs4", "m_obs5"))
    return evaluate.mean_over_runs(evaluate.accuracy(evaluate.grid(sample, cols, ["PBS"])))


@query(None)
def confusion(spark, d):
    sample, cols = _sample(spark, d)
    return evaluate.confusion(evaluate.grid(sample, cols, ["PBS"], ["knn", "naive_bayes"]))


@query(None)
def z_p_values(spark, d):
    return c.trait_scores(spark, d).select("person_id", normal_p_value((F.col("n") - 50) / 10).alias("p"))


def flagship(spark, d):
    return mlp_train_predict(spark, d)

