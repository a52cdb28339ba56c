"""Further queries of the study: baselines and fixed models as tables, graph models beyond Table-like fits, other cohorts, findings."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..models import mlp, store, tables
from ..operators import activity, centrality, describe, ergm, evaluate, features, networks, sampling
from ..sources.shared import cut, shared_dir
from ..sources.tables import read_table
from . import cohorts as c
from . import study
from .study import BEHAVIOUR, CLASSES, FIXED, NUMBERS, RUNS, TRAITS
from .texts import with_parts

QUERIES, SQL = {}, {}


def query(sql: str | None = None, extra: dict[str, str] | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = with_parts(sql, extra)
        return f

    return add


# baselines as tables, on the five traits as they are

_GAP = " + ".join(f"(a.x[{k}] - b.x[{k}]) * (a.x[{k}] - b.x[{k}])" for k in range(1, 6))
_BAYES = " - 0.5 * (".join(["ln(own / n::DOUBLE)"] + [f"ln(2 * pi() * (v{k} + 1e-9 * top)) + (x[{k}] - m{k}) * (x[{k}] - m{k}) / (v{k} + 1e-9 * top))" for k in range(1, 6)])
_TABLES = study._LABELLED | {
    "featured": "SELECT s.problem, s.run, s.person_id, s.split, s.y, [" + ", ".join(f"m.{t}" for t in TRAITS) + "] AS x FROM splits s JOIN matrix m USING (person_id) WHERE split IS NOT NULL",
    "votes": f"SELECT problem, run, person_id, y, label FROM (SELECT a.problem, a.run, a.person_id, a.y, b.y AS label, row_number() OVER (PARTITION BY a.problem, a.run, a.person_id ORDER BY round({_GAP}, 9), b.person_id) AS place FROM featured a JOIN featured b ON a.problem = b.problem AND a.run = b.run AND a.split = 'test' AND b.split = 'train') WHERE place <= 5",
    "knns": "SELECT problem, run, person_id, y, (avg(label) > 0.5)::INT AS prediction FROM votes GROUP BY 1, 2, 3, 4",
    "spreads": "SELECT problem, run, count(*) AS n, greatest(" + ", ".join(f"var_pop(x[{k}])" for k in range(1, 6)) + ") AS top FROM featured WHERE split = 'train' GROUP BY 1, 2",
    "densities": "SELECT problem, run, y AS label, count(*) AS own, " + ", ".join(f"avg(x[{k}]) AS m{k}, var_pop(x[{k}]) AS v{k}" for k in range(1, 6)) + " FROM featured WHERE split = 'train' GROUP BY 1, 2, 3",
    "bayes": f"SELECT problem, run, person_id, y, (max(score) FILTER (WHERE label = 1) > max(score) FILTER (WHERE label = 0))::INT AS prediction FROM (SELECT f.problem, f.run, f.person_id, f.y, label, {_BAYES} AS score FROM featured f JOIN densities USING (problem, run) JOIN spreads USING (problem, run) WHERE split = 'test') GROUP BY 1, 2, 3, 4",
    "both_": "SELECT 'knn' AS method, * FROM knns UNION ALL SELECT 'naive_bayes', * FROM bayes",
    "accuracies": "SELECT method, problem, avg(accuracy) AS accuracy FROM (SELECT method, problem, run, avg((prediction = y)::INT) AS accuracy FROM both_ GROUP BY 1, 2, 3) GROUP BY 1, 2",
}


def _points(spark, d):
    x = cut(c.factor_matrix(spark, d))
    return cut(study._split(spark, d, x).join(x.select("person_id", F.array(*TRAITS).alias("x")), "person_id"))


def _both(spark, d):
    points = _points(spark, d)
    knn, bayes = tables.knn(points).withColumn("method", F.lit("knn")), tables.naive_bayes(points, len(TRAITS)).withColumn("method", F.lit("naive_bayes"))
    return knn.unionByName(bayes)


@query("SELECT * FROM knns", _TABLES)
def knn_predict(spark, d):
    return tables.knn(_points(spark, d))


@query("SELECT * FROM bayes", _TABLES)
def gaussian_nb_predict(spark, d):
    return tables.naive_bayes(_points(spark, d), len(TRAITS))


def _means(spark, d):
    return evaluate.mean_over_runs(evaluate.accuracy(_both(spark, d).withColumn("combo", F.lit("P"))))


@query("SELECT problem, method, round(accuracy, 8) AS accuracy FROM accuracies", _TABLES)
def table_accuracy(spark, d):
    return _means(spark, d).select("problem", "method", F.round("accuracy", 8).alias("accuracy"))


@query("SELECT a.problem, a.method, round(100 * (a.accuracy - b.accuracy), 6) AS delta_points FROM accuracies a JOIN accuracies b ON a.problem = b.problem AND b.method = 'knn'", _TABLES)
def accuracy_delta(spark, d):
    return evaluate.delta_points(cut(_means(spark, d)), "knn", "P").select("problem", "method", F.round("delta_points", 6).alias("delta_points"))


@query(
    "SELECT *, round(tp / nullif(tp + fn, 0), 8) AS recall, round(tn / nullif(tn + fp, 0), 8) AS recall_ordinary, round(tp / nullif(tp + fp, 0), 8) AS \"precision\", round(2 * tp / nullif(2 * tp + fp + fn, 0), 8) AS f1 FROM (SELECT problem, method, CAST(sum((y = 1 AND prediction = 1)::INT) AS BIGINT) AS tp, CAST(sum((y = 0 AND prediction = 1)::INT) AS BIGINT) AS fp, CAST(sum((y = 1 AND prediction = 0)::INT) AS BIGINT) AS fn, CAST(sum((y = 0 AND prediction = 0)::INT) AS BIGINT) AS tn FROM both_ GROUP BY 1, 2)",
    _TABLES,
)
def confusion_table(spark, d):
    return study.rounded(evaluate.confusion(_both(spark, d), ("problem", "method")))


@query("SELECT problem, combo, round(accuracy, 8) AS accuracy, round(100 * (accuracy - next), 6) AS margin FROM (SELECT problem, method AS combo, accuracy, row_number() OVER w AS place, lead(accuracy) OVER w AS next FROM accuracies WINDOW w AS (PARTITION BY problem ORDER BY accuracy DESC, method)) WHERE place = 1", _TABLES)
def best_method(spark, d):
    rows = evaluate.best_combo(_means(spark, d).drop("combo").withColumnRenamed("method", "combo"))
    return rows.select("problem", "combo", F.round("accuracy", 8).alias("accuracy"), F.round("margin", 6).alias("margin"))


@query(None)
def baseline_engines(spark, d):
    """problem, method, own, spark: accuracy of the first run by this package's and by Spark's own classifier."""
    sample, cols = study._sample(spark, d, ("m2", "m4"), runs=1)
    rows = None
    methods = ("logistic", "svm", "tree", "naive_bayes")
    own = evaluate.accuracy(evaluate.grid(sample, cols, ["PBS"], methods, "none")).select("problem", "method", F.col("accuracy").alias("own"))
    for problem in ("m2", "m4"):
        part = sample.where(F.col("problem") == problem).withColumn("x", F.col("x"))
        train, test = part.where("split = 'train'"), part.where("split = 'test'")
        for method in (*methods, "perceptron"):
            hit = tables.built_in(train, test, method).agg(F.avg((F.col("prediction") == F.col("y")).cast("double")).alias("spark")).select(F.lit(problem).alias("problem"), F.lit(method).alias("method"), "spark")
            rows = hit if rows is None else rows.union(hit)
    return rows.join(own, ["problem", "method"], "left").select("problem", "method", "own", "spark")


def _one_method(name):
    def run(spark, d):
        sample, cols = study._sample(spark, d)
        return evaluate.mean_over_runs(evaluate.accuracy(evaluate.grid(sample, cols, ["PBS"], [name])))

    run.__name__ = f"{name}_accuracy"
    return query(None)(run)


logistic_accuracy, svm_accuracy, tree_accuracy = map(_one_method, ("logistic", "svm", "tree"))


@query(None)
def network_auc(spark, d):
    sample, cols = study._sample(spark, d)
    return evaluate.auc(evaluate.grid(sample, cols, ["PBS"]))


# the network with fixed weights

_PENALTY = float(0.5 * 0.05 * sum((w * w).sum() for w in FIXED))


@query(
    f"SELECT count(*) AS rows, round(sum(-ln(CASE WHEN m1 = 1 THEN 1 / (1 + exp(z0 - z1)) ELSE 1 / (1 + exp(z1 - z0)) END)) + {_PENALTY!r}, 5) AS loss FROM (SELECT person_id, " + ", ".join("(" + " + ".join(f"h{j} * {float(FIXED[2][j, k])!r}" for j in range(3)) + f") AS z{k}" for k in range(2)) + " FROM (SELECT person_id, "
    + ", ".join("greatest(0, " + " + ".join(f"{t} / 100 * {float(FIXED[0][i, j])!r}" for i, t in enumerate(TRAITS)) + f") AS h{j}" for j in range(3)) + " FROM matrix)) JOIN outcomes USING (person_id)"
)
def mlp_loss_fixed(spark, d):
    """Loss of the fixed weights over all people: rows are scored by the model's own forward pass, sums meet, the penalty comes once."""
    x = cut(c.factor_matrix(spark, d))
    rows = x.select("person_id", F.array(*[F.col(t) / 100 for t in TRAITS]).alias("x")).join(c.planted_outcomes(spark, d, x).select("person_id", F.col("m1").cast("double").alias("y")), "person_id")
    settings = mlp.Settings(hidden=3, reg="none")

    def run(batches):
        for b in batches:
            if len(b):
                yield pd.DataFrame({"n": [len(b)], "part": [float(mlp.loss(FIXED, np.stack(b["x"].to_numpy()), b["y"].to_numpy(float), settings))]})

    return rows.select("x", "y").mapInPandas(run, "n long, part double").agg(F.sum("n").alias("rows"), F.round(F.sum("part") + _PENALTY, 5).alias("loss"))


@query(None)
def mlp_loss_trace(spark, d):
    """epoch, loss: a network fitted on all people at once, a scan of them an epoch."""
    x = cut(c.factor_matrix(spark, d))
    scaled = features.scale(x.select("person_id", *TRAITS, *BEHAVIOUR), (*TRAITS, *BEHAVIOUR))
    rows = cut(scaled.join(c.planted_outcomes(spark, d, x).select("person_id", F.col("m4").alias("y")), "person_id").select(F.array(*TRAITS, *BEHAVIOUR).alias("x"), "y"))
    _, trace = mlp.fit_distributed(rows, mlp.Settings(epochs=20, lr=0.05, reduction="mean"))
    return spark.createDataFrame([(k + 1, v) for k, v in enumerate(trace)], "epoch int, loss double")


@query(None)
def model_store(spark, d):
    """Parameters of a network fitted on the vectors (label 0 against the rest), written, read again and listed; to 9 digits, as sums meet in any order."""
    vectors = read_table(spark, d, "embeddings", ["embedding", "label"]).where("label IS NOT NULL AND size(embedding) = 64 AND NOT exists(embedding, x -> x IS NULL OR NOT abs(x) < double('inf'))")
    rows = cut(vectors.select(F.col("embedding").cast("array<double>").alias("x"), (F.col("label") == 0).cast("int").alias("y")))
    fitted, _ = mlp.fit_distributed(rows, mlp.Settings(hidden=3, epochs=5, reduction="mean"))
    path = shared_dir(spark)
    store.save(spark, {"fitted": fitted}, path)
    return store.frame(spark, store.load(spark, path)).withColumn("value", F.transform("value", lambda v: F.round(v, 9)))


# graph models

_CELLS_SQL = {
    "reversed_": "SELECT e.relation, e.src, e.dst, count(b.src) AS mutual FROM edges e LEFT JOIN edges b ON b.relation = e.relation AND b.src = e.dst AND b.dst = e.src GROUP BY 1, 2, 3",
    "legs": "SELECT e.relation, e.src, e.dst FROM edges e JOIN edges a ON a.relation = e.relation AND a.src = e.src JOIN edges b ON b.relation = e.relation AND b.src = a.dst AND b.dst = e.dst"
    " UNION ALL SELECT e.relation, e.src, e.dst FROM edges e JOIN edges a ON a.relation = e.relation AND a.src = e.src JOIN edges b ON b.relation = e.relation AND b.dst = a.dst AND b.src = e.dst WHERE a.dst <> e.dst"
    " UNION ALL SELECT e.relation, e.src, e.dst FROM edges e JOIN edges a ON a.relation = e.relation AND a.dst = e.src JOIN edges b ON b.relation = e.relation AND b.src = a.src AND b.dst = e.dst",
    "closed": "SELECT relation, src, dst, count(*) AS ttriad FROM legs GROUP BY 1, 2, 3",
}


@query("SELECT relation, src, dst, mutual, coalesce(ttriad, 0) AS ttriad FROM reversed_ LEFT JOIN closed USING (relation, src, dst)", _CELLS_SQL)
def ergm_change_dependent(spark, d):
    edges = cut(c.edges(spark, d))
    return ergm.dependent_change(edges.select("relation", "src", "dst"), edges)


_CHOSEN = ("edges", "sender.n", "receiver.e", "absdiff.o", "match.m1")
_FEW = {"few": "SELECT e.relation, e.src, e.dst, " + ", ".join(f"i.{x} AS i_{x}, j.{x} AS j_{x}" for x in (*NUMBERS, *CLASSES)) + " FROM edges e JOIN attr i ON i.person_id = e.src JOIN attr j ON j.person_id = e.dst"}


@query("SELECT src, dst, CAST(sum(1 << CASE relation " + " ".join(f"WHEN '{r}' THEN {k}" for k, r in enumerate(networks.RELATIONS)) + " END) AS INTEGER) AS mask, " + ", ".join(f"round(any_value({study._TERM_SQL[t]})::DOUBLE, 6) AS {t.replace('.', '_')}" for t in _CHOSEN) + " FROM few GROUP BY 1, 2", study._NODES | _FEW)
def ergm_change_frame(spark, d):
    """The frame's rows at the observed ties: changes and the bits of the relations that hold them."""
    names = ergm.term_names(NUMBERS, CLASSES)
    frame = ergm.tie_frame(study._attributes(spark, d), c.edges(spark, d), NUMBERS, CLASSES)
    return frame.select("src", "dst", "mask", *[F.round(F.col("change")[names.index(t)], 6).alias(t.replace(".", "_")) for t in _CHOSEN])


_COEF = {"edges": -4.0, "sender.n": 0.01, "receiver.e": 0.015, "absdiff.o": -0.008, "match.m1": -0.2}


@query("SELECT DISTINCT src, dst, round(1 / (1 + exp(-(" + " + ".join(f"({v!r}) * ({study._TERM_SQL[t]})" for t, v in _COEF.items()) + "))), 8) AS probability FROM few", study._NODES | _FEW)
def ergm_tie_probability(spark, d):
    names = ergm.term_names(NUMBERS, CLASSES)
    frame = ergm.tie_frame(study._attributes(spark, d), c.edges(spark, d), NUMBERS, CLASSES)
    return ergm.tie_probability(frame, [_COEF.get(t, 0.0) for t in names]).select("src", "dst", F.round("probability", 8).alias("probability"))


@query("SELECT relation, round(sum(value * weight), 3) AS log_weight FROM (" + " UNION ALL ".join(f"SELECT relation, {_COEF[t]!r} AS weight, sum({study._TERM_SQL[t]})::DOUBLE AS value FROM tied GROUP BY 1" for t in _COEF) + ") GROUP BY 1", study._NODES)
def ergm_log_weight(spark, d):
    stats = ergm.statistics(study._attributes(spark, d), c.edges(spark, d), NUMBERS, CLASSES)
    weights = spark.createDataFrame([(r, t, v) for r in networks.RELATIONS for t, v in _COEF.items()], "relation string, term string, estimate double")
    return ergm.log_weight(stats, weights).select("relation", F.round("log_weight", 3).alias("log_weight"))


@query(None)
def ergm_table(spark, d):
    """The full model on all ordered pairs where they can be built, else on the weighted sample."""
    n = c.people(spark, d).count()
    return study._table(spark, d, n * (n - 1) > ergm.MAX_DYADS)


@query(None)
def ergm_cells(spark, d):
    """A model of two binned traits and one outcome on cells of equal attributes: all pairs, at any number of people."""
    numbers, classes = ("n", "e"), ("m1",)
    frame = ergm.cell_frame(study._attributes(spark, d), cut(c.edges(spark, d)), numbers, classes)
    return spark.createDataFrame(ergm.fit(frame, ergm.term_names(numbers, classes), counts=True))


@query(None)
def ergm_simulated(spark, d):
    """Edges and mutual ties by simulation; triads are followed, so their fit shows what the model leaves out."""
    return ergm.simulated_fit(c.people(spark, d), cut(c.edges(spark, d)), ("edges", "mutual"), draws=30, rounds=8)


# ranks

_LINKS = {
    "links": "SELECT DISTINCT CAST('0x' || substr(md5(url), 1, 15) AS BIGINT) AS src, CAST('0x' || substr(md5(target), 1, 15) AS BIGINT) AS dst FROM (SELECT url, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages)",
    "members": "SELECT src AS person_id FROM links UNION SELECT dst FROM links",
    "sized": "SELECT person_id, (SELECT count(*) FROM members) AS n FROM members",
    "fan": "SELECT src, count(*) AS o FROM links GROUP BY 1",
    "page0": "SELECT person_id, 1.0::DOUBLE / n AS rank FROM sized",
}
for _k in range(1, 5):
    _LINKS[f"page{_k}"] = f"SELECT s.person_id, 0.15::DOUBLE / n + 0.85 * coalesce(got, 0) AS rank FROM sized s LEFT JOIN (SELECT dst AS person_id, sum(p.rank / o) AS got FROM links JOIN fan USING (src) JOIN page{_k - 1} p ON p.person_id = src GROUP BY 1) g USING (person_id)"


@query("SELECT person_id AS node, round(rank * n, 7) AS rank FROM page4 JOIN sized USING (person_id)", _LINKS)
def pagerank_pages(spark, d):
    """Pages and the targets of their links as one graph; four passes."""
    name = lambda x: F.conv(F.substring(F.md5(x), 1, 15), 16, 10).cast("long")
    pages = read_table(spark, d, "pages", ["url", "html"])
    links = pages.select("url", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("target"))
    links = cut(links.select(F.lit("links").alias("relation"), name(F.col("url")).alias("src"), name(F.col("target")).alias("dst")).distinct())
    nodes = cut(links.select(F.explode(F.array("src", "dst")).alias("person_id")).distinct())
    n = nodes.agg(F.count("*").alias("n_"))
    return centrality.pagerank(nodes, links, iterations=4).join(F.broadcast(n), F.lit(True)).select(F.col("person_id").alias("node"), F.round(F.col("rank") * F.col("n_"), 7).alias("rank"))


@query(None)
def pagerank_trace(spark, d):
    """relation, pass, change, total: largest change and total rank of each pass until it stops."""
    return centrality.trace(c.people(spark, d), cut(c.edges(spark, d)), tol_mode="per_node")


# other cohorts


def _documents(spark, d):
    """doc_id, eight style measures, quality and toxic (null where unlabelled)."""
    docs = read_table(spark, d, "documents", ["doc_id", "text", "n_chars"])
    labels = read_table(spark, d, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality"), F.max("toxic").alias("toxic"))
    text = F.coalesce("text", F.lit(""))
    chars = F.greatest(F.length(text), F.lit(1))
    words = F.size(F.split(text, r"\s+"))
    share = lambda pattern: (chars - F.length(F.regexp_replace(text, pattern, ""))) / chars
    cols = {"q1": F.log1p(words.cast("double")), "q2": chars / words, "q3": share(r"[A-Z]"), "q4": share(r"[0-9]"), "q5": share(r"[.,;:!?]"), "q6": share(r"[#*$%&|<>]"), "q7": share(r"\n"), "q8": share(r"[^\x00-\x7F]")}
    rows = docs.select("doc_id", *[v.alias(k) for k, v in cols.items()])
    return rows.join(labels, "doc_id", "left"), list(cols)


@query(None)
def partial_labels(spark, d):
    """problem, labelled, unlabelled, equal, accuracy: networks on documents of which only some are labelled.

    ``equal``: the parameters are the same with and without the unlabelled rows in the training table.
    """
    docs, cols = _documents(spark, d)
    docs = cut(features.scale(docs, cols))
    rows = docs.select(F.col("doc_id").alias("person_id"), F.array(*cols).alias("x"), (1 - F.col("quality")).alias("quality"), "toxic")
    problems = ("quality", "toxic")
    samples = sampling.split(rows, problems, RUNS).join(rows.select("person_id", "x"), "person_id")
    # a bounded draw of unlabelled rows joins every training table
    spare = rows.where("quality IS NULL").orderBy(F.md5(F.col("person_id").cast("string")), "person_id").limit(200).select("person_id", "x")
    more = spare.crossJoin(F.broadcast(samples.select("problem", "run").distinct())).select("person_id", "problem", "run", F.lit("train").alias("split"), F.lit(None).cast("int").alias("y"), "x")

    def run(key, table: pd.DataFrame) -> pd.DataFrame:
        table = table.sort_values("person_id")
        x, y = np.stack(table["x"].to_numpy()), table["y"].to_numpy(float)
        train = (table["split"] == "train").to_numpy()
        known = train & ~np.isnan(y)
        whole, only = mlp.fit(x[train], y[train]), mlp.fit(x[known], y[known])
        pred = mlp.predict(whole, x[~train])[0]
        same = all(np.array_equal(a, b) for a, b in zip(whole, only, strict=True))
        return pd.DataFrame({"problem": [key[0]], "run": [key[1]], "labelled": [int(known.sum())], "unlabelled": [int((train & ~known).sum())], "equal": [same], "accuracy": [float((pred == y[~train]).mean()) if (~train).any() else None]})

    fits = samples.select("person_id", "problem", "run", "split", "y", "x").union(more).groupBy("problem", "run").applyInPandas(run, "problem string, run int, labelled long, unlabelled long, equal boolean, accuracy double")
    return fits.groupBy("problem").agg(F.max("labelled").alias("labelled"), F.max("unlabelled").alias("unlabelled"), F.min("equal").alias("equal"), F.avg("accuracy").alias("accuracy"))


@query(None)
def document_accuracy(spark, d):
    """The network and the baselines on documents: quality (rare: bad) and toxic from eight style measures."""
    docs, cols = _documents(spark, d)
    names = dict(zip(cols, (*TRAITS, *BEHAVIOUR), strict=True))
    x = cut(docs.select(F.col("doc_id").alias("person_id"), *[F.col(a).alias(b) for a, b in names.items()], (1 - F.col("quality")).alias("bad"), "toxic"))
    sample = cut(evaluate.scaled_sample(x.drop("bad", "toxic"), x.select("person_id", "bad", "toxic"), ("bad", "toxic"), 10, list(names.values())))
    return evaluate.mean_over_runs(evaluate.accuracy(evaluate.grid(sample, list(names.values()), ["PB"], ["network", "logistic", "svm", "knn", "tree", "naive_bayes", "chance"])))


@query(None)
def vector_accuracy(spark, d):
    """Vectors as a cohort: label 0 against the rest from eight elements (P, B) and their ranks in eleven nomination networks (S)."""
    vectors = read_table(spark, d, "embeddings")
    edges = cut(networks.nearest(vectors.select("vec_id", "embedding")))
    names = {f"v{k}": r for k, r in enumerate(networks.RELATIONS, 1)}
    relation = F.create_map(*[F.lit(x) for kv in names.items() for x in kv])
    edges = edges.withColumn("relation", relation[F.col("relation")])
    nodes = vectors.select(F.col("vec_id").alias("person_id")).distinct()
    s = features.rank_columns(centrality.pagerank(nodes, edges, iterations=c.PASSES))
    own = vectors.select(F.col("vec_id").alias("person_id"), *[F.element_at("embedding", 57 + k).cast("double").alias(x) for k, x in enumerate((*TRAITS, *BEHAVIOUR)) if k < 8], (F.col("label") == 0).cast("int").alias("zero"))
    x = cut(own.join(s, "person_id"))
    cols = [*TRAITS, *BEHAVIOUR, *features.S]
    sample = cut(evaluate.scaled_sample(x.drop("zero"), x.select("person_id", "zero"), ("zero",), 10, cols))
    return evaluate.mean_over_runs(evaluate.accuracy(evaluate.grid(sample, cols, features.COMBOS)))


# findings

_FOUND = "SELECT 'F{0}' AS finding, {1} AS holds"


@query(
    "SELECT 'F1' AS finding, (avg(n) > greatest(avg(e), avg(o), avg(a), avg(c)) AND avg(n) > 50 AND avg(o) < least(avg(n), avg(e), avg(a), avg(c))) AS holds FROM scores"
    " UNION ALL SELECT 'F3', sum(b3) > sum(b2) AND sum(b2) > sum(b1) FROM cminutes"
    " UNION ALL SELECT 'F5', abs(avg((degree BETWEEN 2 AND 6)::INT) - 0.75) < 0.1 AND mode = 3 FROM degrees, (SELECT degree AS mode FROM degrees GROUP BY 1 ORDER BY count(*) DESC, 1 LIMIT 1) GROUP BY mode"
    " UNION ALL SELECT 'F6', sum(m1) = greatest(sum(m1), sum(m2), sum(m3), sum(m4), sum(m5)) AND sum(m4) = least(sum(m1), sum(m2), sum(m3), sum(m4), sum(m5)) FROM outcomes"
)
def findings_description(spark, d):
    """Which of the printed descriptive findings hold for the given tables (they need not: the data are synthetic)."""
    scores = c.trait_scores(spark, d).agg(*[F.avg(t).alias(t) for t in TRAITS])
    rows = [("F1", scores.select(((F.col("n") > F.greatest("e", "o", "a", "c")) & (F.col("n") > 50) & (F.col("o") < F.least("n", "e", "a", "c"))).alias("holds")))]
    minutes = activity.time_spent(c.buyer_records(spark, d)).agg(*[F.sum(b).alias(b) for b in BEHAVIOUR])
    rows.append(("F3", minutes.select(((F.col("b3") > F.col("b2")) & (F.col("b2") > F.col("b1"))).alias("holds"))))
    degree = cut(networks.degree(c.people(spark, d), c.edges(spark, d)))
    mode = degree.groupBy("degree").count().agg(F.max(F.struct("count", (-F.col("degree")).alias("d"))).alias("m")).select((-F.col("m.d")).alias("mode"))
    rows.append(("F5", degree.agg(F.avg(F.col("degree").between(2, 6).cast("double")).alias("s")).crossJoin(F.broadcast(mode)).select(((F.abs(F.col("s") - 0.75) < 0.1) & (F.col("mode") == 3)).alias("holds"))))
    sums = c.planted_outcomes(spark, d).agg(*[F.sum(m).alias(m) for m in CLASSES])
    rows.append(("F6", sums.select(((F.col("m1") == F.greatest(*CLASSES)) & (F.col("m4") == F.least(*CLASSES))).alias("holds"))))
    out = None
    for name, df in rows:
        own = df.select(F.lit(name).alias("finding"), "holds")
        out = own if out is None else out.union(own)
    return out


@query(None)
def findings_models(spark, d):
    """finding, problem, holds: the printed order of factor subsets (F14), the small moves by demographics (F15), the win over all baselines (F16)."""
    order = study.combo_order(spark, d)
    rows = order.select(F.lit("F14").alias("finding"), "problem", (F.col("p_over_s") & F.col("s_over_b") & F.col("pairs_over_parts") & F.col("all_best")).alias("holds"))
    moves = study.demographic_accuracy(spark, d).where("combo <> 'PBS'").groupBy("problem").agg(F.min("robust").alias("holds"))
    wins = study.baseline_accuracy(spark, d).where("method <> 'network'").groupBy("problem").agg((F.max("delta_points") < 0).alias("holds"))
    return rows.union(moves.select(F.lit("F15"), "problem", "holds")).union(wins.select(F.lit("F16"), "problem", "holds"))
