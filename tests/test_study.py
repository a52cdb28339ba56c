"""Hand-worked fixtures and invariants of the study's methods."""

import math

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from trifactor.functions import dist
from trifactor.models import baselines, mlp
from trifactor.operators import activity, centrality, correlate, describe, ergm, evaluate, features, networks, relational, sampling, scales
from trifactor.sources.tables import pseudonymise, require


def frame(spark, rows, schema):
    return spark.createDataFrame(rows, schema)


EDGES = "relation string, src long, dst long"


def ranks(spark, edges, n, **how):
    nodes = frame(spark, [(k,) for k in range(1, n + 1)], "person_id long")
    rows = frame(spark, [("A", a, b) for a, b in edges], EDGES)
    return {r.person_id: r for r in centrality.pagerank(nodes, rows, **how).collect()}


@pytest.mark.parametrize("engine", ["local", "join"])
def test_pagerank_fixtures(spark, engine):
    cycle = ranks(spark, [(1, 2), (2, 3), (3, 1)], 3, engine=engine)
    assert all(r.rank == pytest.approx(1 / 3) and r.passes == 1 for r in cycle.values())
    star = ranks(spark, [(2, 1), (3, 1), (1, 2)], 3, engine=engine, tol=1e-10)
    assert [round(star[k].rank, 6) for k in (1, 2, 3)] == [0.486486, 0.463514, 0.05]
    drop = ranks(spark, [(1, 2)], 2, engine=engine, tol=1e-10)
    assert [drop[k].rank for k in (1, 2)] == pytest.approx([0.075, 0.13875])
    share = ranks(spark, [(1, 2)], 2, engine=engine, dangling="redistribute", tol=1e-10)
    assert [share[k].rank for k in (1, 2)] == pytest.approx([0.350877, 0.649123], abs=1e-6)


def test_reversed_item_and_rescaling(spark):
    key = frame(spark, [(0, "n", 1), (1, "n", -1)], "item_id int, scale string, direction int")
    got = scales.score(frame(spark, [(1, 0, 2.0), (1, 1, 5.0)], "person_id long, item_id int, response double"), key).first()
    assert got.n == pytest.approx(12.5) and got.e is None and got.items_answered == 2
    assert scales.item_key(spark).count() == 80


def test_top_share_forms_agree(spark):
    df = frame(spark, [(k, float(k)) for k in range(100)], "person_id long, s double")
    for exact in (True, False):
        assert scales.flag_top_share(df, "s", "person_id", 10, "y", exact).where("y = 1").count() == 10


def test_nominations_cap_and_outsiders(spark):
    pairs = frame(spark, [("A", 1, k) for k in range(1, 30)] + [("A", 1, 5)], EDGES)
    nodes = frame(spark, [(k,) for k in range(1, 20)], "person_id long")
    got = networks.nominations(pairs, nodes).orderBy("position").collect()
    assert len(got) == 5 + 1 % 4 and got[0].dst == 5 and all(r.dst != 1 and r.dst < 20 for r in got)
    assert networks.outsiders(pairs, nodes).first().outside == 10


def test_structure_fixture(spark):
    nodes = frame(spark, [(k,) for k in (1, 2, 3)], "person_id long")
    got = networks.structure(nodes, frame(spark, [("A", 1, 2), ("A", 2, 1), ("A", 2, 3), ("A", 1, 3)], EDGES)).first()
    assert (got.mutual, got.triads, got.edges, got.density) == (1, 2, 4, pytest.approx(4 / 6))


def test_correlation_fixture(spark):
    df = frame(spark, list(zip(map(float, range(1, 6)), [2.0, 1.0, 4.0, 3.0, 5.0], [1.0] * 5)), "x double, y double, z double")
    got = {(r.left, r.right): r for r in correlate.tested(correlate.pairs(df, ["x"], ["y", "z"])).collect()}
    assert got["x", "y"].r == pytest.approx(0.8) and got["x", "y"].t == pytest.approx(2.309, abs=1e-3) and got["x", "z"].r is None
    assert got["x", "y"].p == pytest.approx(dist.t_two_sided(2.3094, 3), abs=1e-4)


def test_tails():
    assert dist.t_two_sided(2.228, 10) == pytest.approx(0.05, abs=1e-4)
    assert dist.normal_two_sided(1.959964) == pytest.approx(0.05, abs=1e-6)
    for r, p in ((0.08, 0.076), (0.11, 0.015), (0.13, 0.004)):
        assert dist.t_two_sided(r * math.sqrt(488 / (1 - r * r)), 488) == pytest.approx(p, abs=1.5e-3)


def test_published_differences():
    ours = {"delusion": 0.791, "suicidal": 0.767, "inferiority": 0.861, "hostility": 0.904, "addiction": 0.893}
    svm = {"delusion": 0.744, "suicidal": 0.727, "inferiority": 0.800, "hostility": 0.883, "addiction": 0.866}
    assert max(100 * (ours[k] - svm[k]) for k in ours) == pytest.approx(6.1)


@pytest.mark.parametrize("reg", ["l2", "l1", "none"])
@pytest.mark.parametrize("orientation", ["consistent", "literal"])
@pytest.mark.parametrize("hidden", [4, 0])
def test_gradient_by_differences(reg, orientation, hidden):
    draw = np.random.default_rng(1)
    s = mlp.Settings(hidden=hidden, reg=reg, orientation=orientation)
    x, y = draw.normal(size=(9, 3)), np.array([0, 1, np.nan, 1, 0, 0, 1, np.nan, 1.0])
    params = [w + 0.1 * draw.normal(size=w.shape) for w in mlp.start(3, s, "a")]
    grads = mlp.gradient(params, x, y, s)
    for k, w in enumerate(params):
        for at in np.ndindex(w.shape):
            up, low = [p.copy() for p in params], [p.copy() for p in params]
            up[k][at] += 1e-6
            low[k][at] -= 1e-6
            assert grads[k][at] == pytest.approx((mlp.loss(up, x, y, s) - mlp.loss(low, x, y, s)) / 2e-6, rel=1e-4, abs=1e-6)


def test_loss_and_masking():
    z = math.log(0.8 / 0.2)
    params = [np.zeros((1, 2)), np.array([0.0, z])]
    for orientation, want in (("consistent", 0.223144), ("literal", 1.609438)):
        assert mlp.loss(params, np.zeros((1, 1)), np.ones(1), mlp.Settings(hidden=0, reg="none", orientation=orientation)) == pytest.approx(want, abs=1e-6)
    draw = np.random.default_rng(2)
    x, y = draw.normal(size=(30, 4)), (draw.random(30) > 0.5).astype(float)
    more = np.vstack([x, draw.normal(size=(100, 4))]), np.r_[y, np.full(100, np.nan)]
    s = mlp.Settings(epochs=15)
    for a, b in zip(mlp.fit(x, y, s, "k"), mlp.fit(*more, s, "k"), strict=True):
        assert np.allclose(a, b)
    assert np.allclose(mlp.forward(mlp.fit(x, y, s, "k"), x)[1].sum(1), 1)


def test_network_beats_lines_on_an_even_function():
    draw = np.random.default_rng(4)
    x = draw.normal(size=(600, 3))
    y = (np.abs(x[:, 0]) > 0.67).astype(float)
    acc = lambda p: (p == y[300:]).mean()
    net = acc(mlp.predict(mlp.fit(x[:300], y[:300], mlp.Settings(), "k"), x[300:])[0])
    assert net > acc(baselines.logistic(x[:300], y[:300], x[300:])) + 0.1 and net > 0.8


@pytest.mark.parametrize("name", list(baselines.METHODS))
def test_baselines_on_separable_data(name):
    draw = np.random.default_rng(5)
    y = np.repeat([0.0, 1.0], 60)
    x = draw.normal(size=(120, 3)) + 4 * y[:, None]
    got = (baselines.METHODS[name](x, y, x) == y).mean()
    assert got == 0.5 if name == "chance" else got > 0.95


def test_split_and_smote(spark):
    df = frame(spark, [(k, int(k < 11)) for k in range(490)], "person_id long, m1 int")
    for gate in (True, False):
        s = sampling.split(df, ["m1"], 2, prefilter=gate)
        n = {(r.run, r.split, r.y): r.n for r in sampling.audit(s).collect()}
        assert [n[0, *k] for k in (("train", 1), ("train", 0), ("test", 1), ("test", 0))] == [6, 200, 5, 5]
    assert s.groupBy("run", "person_id").count().where("count > 1").isEmpty()
    short = sampling.split(frame(spark, [(k, int(k < 3)) for k in range(150)], "person_id long, m1 int"), ["m1"], 1)
    assert {(r.split, r.y): r.n for r in sampling.audit(short).collect()}["train", 0] == 146
    two = frame(spark, [("m1", 0, 1, "train", 1, [0.0, 0.0]), ("m1", 0, 2, "train", 1, [2.0, 4.0])], "problem string, run int, person_id long, split string, y int, x array<double>")
    got = sampling.smote(two, target=3).collect()
    assert len(got) == 3 and all(r.x[1] == pytest.approx(2 * r.x[0]) and 0 <= r.x[0] <= 2 for r in got)
    assert sampling.smote(two, target=5, smote_target="total").count() == 3
    assert sampling.smote(two, target=4, k=1).select("partner_id").distinct().count() == 2


def test_graph_model(spark):
    draw = np.random.default_rng(6)
    n = 60
    a = draw.normal(size=n)
    ties = [("A", i, j) for i in range(n) for j in range(n) if i != j and draw.random() < 1 / (1 + np.exp(2.0 - 0.8 * a[j] + 0.5 * abs(a[i] - a[j])))]
    nodes = frame(spark, [(k, float(a[k]), k % 2) for k in range(n)], "person_id long, n double, m1 int")
    edges = frame(spark, ties, EDGES)
    terms = ergm.term_names(["n"], ["m1"])
    full = ergm.fit(ergm.change_frame(nodes, edges, ["n"], ["m1"], ["A"]), terms, ["A"]).set_index("term")
    assert full.converged.all()
    for t, truth in (("receiver.n", 0.8), ("absdiff.n", -0.5), ("sender.n", 0.0), ("match.m1", 0.0)):
        assert abs(full.estimate[t] - truth) < 4 * full.se[t]
    # at the optimum the expected statistics equal the observed ones
    p = ergm.tie_probability(ergm.change_frame(nodes, edges, ["n"], ["m1"], ["A"]), full.estimate[terms].tolist())
    expected = p.agg(*[F.sum(F.col("probability") * F.col("change")[k]).alias(t.replace(".", "_")) for k, t in enumerate(terms)]).first()
    for r in ergm.statistics(nodes, edges, ["n"], ["m1"]).collect():
        assert expected[r.term.replace(".", "_")] == pytest.approx(r.value, rel=1e-4, abs=1e-3)
    null = ergm.fit(ergm.change_frame(frame(spark, [(k,) for k in range(4)], "person_id long"), frame(spark, [("A", 0, 1), ("A", 1, 2), ("A", 2, 3)], EDGES), [], [], ["A"]), ["edges"], ["A"]).iloc[0]
    assert null.estimate == pytest.approx(-1.098612, abs=1e-5) and null.se == pytest.approx(0.666667, abs=1e-4)
    some = ergm.fit(ergm.sampled_frame(nodes, edges, ["n"], ["m1"], m=3, relations=["A"]), terms, ["A"]).set_index("term")
    assert all(abs(some.estimate[t] - full.estimate[t]) < 4 * some.se[t] for t in terms)


def test_grid_and_measures(spark):
    draw = np.random.default_rng(7)
    rows = [("m1", 0, k, "train" if k % 2 else "test", int(k % 4 > 1), (draw.normal(size=19) + 3 * (k % 4 > 1)).tolist()) for k in range(80)]
    sample = frame(spark, rows, "problem string, run int, person_id long, split string, y int, x array<double>")
    cols = [*features.P, *features.B, *features.S]
    means = evaluate.mean_over_runs(evaluate.accuracy(evaluate.grid(sample, cols, ["P", "PBS"], ["network", "knn", "logistic"]))).cache()
    assert means.count() == 6 and means.where("accuracy < 0.85").isEmpty()
    assert evaluate.delta_points(means).where("method = 'network' AND combo = 'PBS'").first().delta_points == 0
    pred = frame(spark, [("a", "b", "c", 1, 1), ("a", "b", "c", 1, 0), ("a", "b", "c", 0, 0)], "problem string, method string, combo string, y int, prediction int")
    got = evaluate.confusion(pred).first()
    assert (got.tp, got.fn, got.fp, got.tn, got.recall, got.precision) == (1, 1, 0, 1, 0.5, 1.0)


def test_density_integrates_to_one(spark):
    df = frame(spark, [(float(x),) for x in np.random.default_rng(8).gamma(2, 50, 500)], "v double")
    rows = describe.density(df, ["v"], 10.0).orderBy("k").toPandas()
    assert np.trapezoid(rows.density, rows.x) == pytest.approx(1, abs=0.02)


def test_activity_forms(spark):
    day = "TIMESTAMP_NTZ '2024-01-01 {}'"
    ev = spark.sql(f"SELECT * FROM VALUES (1L, {day.format('10:00:00')}, 7L, 'click', 5.0D, ''), (2L, {day.format('10:30:00')}, 7L, 'view', 9.0D, '') AS t(event_id, ts, user_id, event_type, value, props)")
    assert [r.minutes for r in activity.from_events(ev, "next").orderBy("start_ts").collect()] == [30.0, None]
    total = activity.time_spent(activity.categorise(activity.from_events(ev), activity.EVENT_CATEGORIES)).first()
    assert (total.b1, total.b2, total.b3) == (5.0, 0.0, 9.0)


def test_relational_helpers(spark):
    edges = frame(spark, [("A", 1, 2), ("A", 2, 3), ("A", 3, 1)], EDGES)
    assert {(r.node, r.hop) for r in relational.reach(edges, [1], 2).collect()} == {(1, 0), (2, 1), (3, 2)}
    got = features.numbered(frame(spark, [(k * 7 % 50,) for k in range(50)], "k long"), "k", 4).collect()
    assert sorted((r.k, r.place) for r in got) == [(k, k) for k in range(50)]
    assert pseudonymise(edges, "src", "s").first().src != 1
    with pytest.raises(TypeError):
        require(edges, "relation string, missing long")


def test_plans(spark):
    wide = frame(spark, [(1.0, 2.0, 3.0)], "a double, b double, c double")
    text = correlate.pairs(wide, ["a"], ["b", "c"])._jdf.queryExecution().executedPlan().toString()
    assert text.count("Scan") <= 2 and "CartesianProduct" not in text
