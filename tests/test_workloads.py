"""Methods beside the main tables: graph models beyond independent pairs, fits over scans, measures, exact blocks."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from trifactor.models import mlp, store, tables
from trifactor.operators import centrality, correlate, describe, ergm, evaluate, features, networks, sampling
from trifactor.plans import cohorts
from trifactor.sources import shared

EDGES = "relation string, src long, dst long"


def graph(spark, n=40, seed=3, p=0.12):
    draw = np.random.default_rng(seed)
    ties = [("A", i, j) for i in range(n) for j in range(n) if i != j and draw.random() < p] + [("B", 0, 1), ("B", 1, 0), ("B", 1, 2)]
    nodes = [(k, float(draw.integers(0, 3)), float(draw.normal()), int(k % 3 == 0)) for k in range(n)]
    return spark.createDataFrame(nodes, "person_id long, n double, e double, m1 int"), spark.createDataFrame(ties, EDGES), ties


def test_dependent_change_equals_adding_the_tie(spark):
    nodes, edges, ties = graph(spark, 12)
    have = {(r, i, j) for r, i, j in ties}

    def counts(es):
        mutual = sum((j, i) in es for i, j in es) / 2
        return mutual, sum((i, k) in es for i, j in es for k in range(12) if (j, k) in es and k != i)

    pairs = spark.createDataFrame([("A", i, j) for i in range(12) for j in range(12) if i != j], EDGES)
    for r in ergm.dependent_change(pairs, edges).collect():
        own = {(i, j) for q, i, j in have if q == "A"} - {(r.src, r.dst)}
        with_, without = counts(own | {(r.src, r.dst)}), counts(own)
        assert (r.mutual, r.ttriad) == (with_[0] - without[0], with_[1] - without[1])


def test_cells_equal_all_pairs_of_binned_attributes(spark):
    nodes, edges, _ = graph(spark)
    terms = ergm.term_names(["n"], ["m1"])
    cells = ergm.fit(ergm.cell_frame(nodes, edges, ["n"], ["m1"], bins=20, relations=["A"]), terms, ["A"], counts=True).set_index("term")
    pairs = ergm.fit(ergm.change_frame(nodes, edges, ["n"], ["m1"], ["A"]), terms, ["A"], counts=True).set_index("term")
    for t in terms:
        assert cells.estimate[t] == pytest.approx(pairs.estimate[t], abs=1e-6) and cells.se[t] == pytest.approx(pairs.se[t], rel=1e-5)


def test_simulation_finds_density_and_reciprocity(spark):
    draw = np.random.default_rng(1)
    n, ties = 30, set()
    for i in range(n):
        for j in range(i):
            if draw.random() < 0.12:
                ties.add((i, j))
                if draw.random() < 0.6:
                    ties.add((j, i))
    nodes = spark.range(n).select(F.col("id").alias("person_id"))
    edges = spark.createDataFrame([("A", i, j) for i, j in sorted(ties)], EDGES)
    got = ergm.simulated_fit(nodes, edges, ("edges", "mutual"), draws=60, rounds=12).toPandas().set_index("term")
    assert got.estimate["mutual"] > 1 and got.estimate["edges"] < -2 and not got.degenerate.any()
    for t in ("edges", "mutual"):
        assert abs(got["mean"][t] - got.observed[t]) < got.sd[t]


def test_log_weight(spark):
    stats = spark.createDataFrame([("A", "edges", 3.0), ("A", "mutual", 1.0), ("B", "edges", 2.0)], "relation string, term string, value double")
    weights = spark.createDataFrame([("A", "edges", -1.0), ("A", "mutual", 0.5), ("B", "edges", 2.0)], "relation string, term string, estimate double")
    assert {r.relation: r.log_weight for r in ergm.log_weight(stats, weights).collect()} == {"A": -2.5, "B": 4.0}


def test_distributed_fit_equals_one_task(spark):
    draw = np.random.default_rng(5)
    x = draw.normal(size=(60, 4))
    y = (x[:, 0] > 0).astype(float)
    settings = mlp.Settings(keep=1.0, epochs=5)
    rows = [(x[k].tolist(), float(y[k])) for k in range(60)] + [([0.0] * 4, None)]
    params, trace = mlp.fit_distributed(spark.createDataFrame(rows, "x array<double>, y double").repartition(3), settings)
    want = mlp.fit(x, y, settings)
    assert all(np.allclose(a, b, atol=1e-9) for a, b in zip(params, want, strict=True)) and len(trace) == 5 and trace[-1] < trace[0]
    assert mlp.fit_distributed(spark.createDataFrame([], "x array<double>, y double"), settings) == ([], [])


def test_class_weights_balance(spark):
    y = np.array([1.0, 0, 0, 0, np.nan])
    w = mlp.class_weights(y)
    assert w[0] == 2.0 and w[1:4].sum() == 2.0
    x = np.random.default_rng(0).normal(size=(5, 3))
    params = mlp.start(3, mlp.Settings(), "a")
    twice = mlp.gradient(params, np.vstack([x, x[:1]]), np.r_[y, 1.0], mlp.Settings())
    assert all(np.allclose(a, b) for a, b in zip(twice, mlp.gradient(params, x, y, mlp.Settings(), weights=np.array([2.0, 1, 1, 1, 1])), strict=True))


def test_store_round_trip(spark, tmp_path):
    params = mlp.start(4, mlp.Settings(), "s")
    store.save(spark, {"a": params, "b": params[:2]}, str(tmp_path / "m"))
    back = store.load(spark, str(tmp_path / "m"))
    assert list(back) == ["a", "b"] and all(np.array_equal(p, q) and p.shape == q.shape for p, q in zip(params, back["a"], strict=True))


def test_auc_counts_pairs(spark):
    draw = np.random.default_rng(2)
    rows = [("m1", "network", "P", int(k % 2), int(draw.integers(0, 2)), float(draw.integers(0, 5))) for k in range(60)]
    pred = spark.createDataFrame(rows, "problem string, method string, combo string, run int, y int, probability double")
    parts = []
    for run in (0, 1):
        one, zero = ([p for *_, r, y, p in rows if r == run and y == c] for c in (1, 0))
        parts.append(np.mean([(a > b) + 0.5 * (a == b) for a in one for b in zero]))
    assert evaluate.auc(pred).first()["auc"] == pytest.approx(np.mean(parts))


def test_grid_and_query_draw_the_same_dummies(spark):
    draw = np.random.default_rng(4)
    x = draw.normal(size=(7, 3))
    train = spark.createDataFrame([("m1", 0, k, "train", 1, x[k].tolist()) for k in range(7)], "problem string, run int, person_id long, split string, y int, x array<double>")
    want = {r.dummy_no: r.x for r in sampling.smote(train, target=20).collect()}
    got = evaluate.smote_rows(x, 20, "42|0|m1")
    assert all(np.allclose(got[k - 1], want[k]) for k in range(1, 21))
    hashed = {r.base_id: r.partner_id for r in sampling.partners_hashed(train, width=100.0).collect()}
    assert hashed == {r.base_id: r.partner_id for r in sampling.partners(train).collect()}


def test_gate_keeps_the_sample(spark):
    rows = [(k, int(k < 6)) for k in range(3000)]
    outcomes = spark.createDataFrame(rows, "person_id long, m1 int")
    whole, gated = (sorted(map(tuple, sampling.split(outcomes, ("m1",), 2, 20, prefilter=f).collect())) for f in (False, True))
    assert whole == gated and whole


def test_tables_equal_numpy(spark):
    from trifactor.models import baselines

    draw = np.random.default_rng(8)
    x, y = draw.normal(size=(80, 3)), draw.integers(0, 2, 80)
    x[y == 1] += 0.8
    rows = [("m1", 0, k, "train" if k < 50 else "test", int(y[k]), x[k].tolist()) for k in range(80)]
    sample = spark.createDataFrame(rows, "problem string, run int, person_id long, split string, y int, x array<double>")
    for got, method in ((tables.knn(sample), baselines.knn), (tables.naive_bayes(sample, 3), baselines.naive_bayes)):
        assert [r.prediction for r in got.orderBy("person_id").collect()] == method(x[:50], y[:50], x[50:]).tolist()


def test_nearest_in_blocks(spark):
    x = np.random.default_rng(9).normal(size=(90, 12)).astype(np.float32)
    vectors = spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(x)] + [(200, None), (201, [1.0])], "vec_id long, embedding array<float>")
    got = {(r.relation, r.src, r.position): r.dst for r in networks.nearest(vectors, 2, 5, block=25).collect()}
    for s in range(2):
        part = x[:, 5 * s : 5 * s + 5].astype(float)
        for i in range(90):
            d = np.round(((part - part[i]) ** 2).sum(1), 9)
            d[i] = np.inf
            best = np.argsort(d, kind="stable")[: 5 + i % 4]
            assert [got[f"v{s + 1}", i, k + 1] for k in range(5 + i % 4)] == best.tolist()


def test_ranks_of_large_ids(spark):
    a, b = (1 << 59) + 1, (1 << 59) + 2  # equal as doubles
    nodes = spark.createDataFrame([(a,), (b,), (5,)], "person_id long")
    edges = spark.createDataFrame([("A", 5, a)], EDGES)
    got = {r.person_id: r.rank for r in centrality.pagerank(nodes, edges, iterations=3).collect()}
    assert got[a] > got[b] and got[b] == pytest.approx(0.05)
    rows = centrality.trace(nodes, edges).collect()
    assert [r["pass"] for r in rows] == list(range(1, len(rows) + 1)) and rows[-1].change < 1e-6


def test_ranks_and_places_over_ranges(spark):
    values = [3.0, 1.0, None, 3.0, 2.0, 7.0]
    df = spark.createDataFrame([(k, v, float(k)) for k, v in enumerate(values)], "id long, a double, b double").repartition(3)
    got = sorted((r.b, r.a) for r in correlate.ranked(df, ["a", "b"]).collect())
    assert [r for _, r in got] == [3.5, 1.0, None, 3.5, 2.0, 5.0]
    long = spark.createDataFrame([("x", k % 7, k) for k in range(50)] + [("y", -k, k) for k in range(20)], "g string, v long, id long").repartition(4)
    want = {("x", k): p for p, (_, k) in enumerate(sorted((k % 7, k) for k in range(50)))} | {("y", k): p for p, (_, k) in enumerate(sorted((-k, k) for k in range(20)))}
    assert {(r.g, r.id): r.place for r in features.placed(long, "g", ["v", "id"]).collect()} == want


def test_a_cluster_needs_a_shared_folder(monkeypatch):
    class Session:
        class conf:
            @staticmethod
            def get(key, default=None):
                return "spark://host:7077" if key == "spark.master" else default

    with pytest.raises(RuntimeError):
        shared.shared_dir(Session)


def test_built_in_engines_agree_on_separable_data(spark):
    draw = np.random.default_rng(3)
    y = np.arange(60) % 2
    x = draw.normal(size=(60, 2)) + 6 * y[:, None]
    df = spark.createDataFrame([(x[k].tolist(), int(y[k])) for k in range(60)], "x array<double>, y int")
    for method in ("logistic", "svm", "tree", "naive_bayes"):
        rows = tables.built_in(df, df, method).toPandas()
        assert (rows.prediction == rows.y).mean() > 0.95


def test_fit_from_a_part_ends_at_the_same_place(spark, monkeypatch):
    nodes, edges, _ = graph(spark, 60)
    terms = ergm.term_names(["n", "e"], ["m1"])
    frame = ergm.change_frame(nodes, edges, ["n", "e"], ["m1"], ["A"])
    plain = ergm.fit(frame, terms, ["A"])
    monkeypatch.setattr(ergm, "START", 500)
    started = ergm.fit(frame, terms, ["A"])
    assert np.allclose(plain.estimate, started.estimate, atol=1e-7) and np.allclose(plain.se, started.se, rtol=1e-5)


def test_points_and_neighbours_in_bounded_memory():
    import tracemalloc

    from trifactor.models import baselines

    draw = np.random.default_rng(5)
    x, z, y = draw.normal(size=(2500, 12)), draw.normal(size=(2500, 12)), draw.integers(0, 2, 2500).astype(float)
    gap = ((x[:30, None] - x[None]) ** 2).sum(2)
    np.fill_diagonal(gap, np.inf)
    tracemalloc.start()
    made, found = evaluate.smote_rows(x, 200, "s"), baselines.knn(x, y, z)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 250e6  # all differences at once are 600 MB
    ends = made[:30] - x[:30]
    assert np.allclose(np.cross(ends[:, :3], (x[gap.argmin(1)] - x[:30])[:, :3]), 0, atol=1e-9)
    near = np.argsort(((z[:40, None] - x[None]) ** 2).sum(2), axis=1, kind="stable")[:, :5]
    assert found[:40].tolist() == (y[near].mean(1) > 0.5).astype(int).tolist()


def test_ranks_go_to_a_task_a_relation(spark, monkeypatch):
    draw = np.random.default_rng(6)
    edges = spark.createDataFrame([(r, int(a), int(b)) for r in "xy" for a, b in draw.integers(-4, 16, (60, 2)) if a != b], "relation string, src long, dst long").distinct().repartition(3).cache()
    nodes = spark.range(-4, 17).select(F.col("id").alias("person_id"))
    want = {(r.relation, r.person_id): (r.rank, r.passes) for r in centrality.pagerank(nodes, edges, iterations=4, dangling="redistribute", engine="join").collect()}
    monkeypatch.setattr(centrality, "LOCAL_EDGES", max(r["count"] for r in edges.groupBy("relation").count().collect()))
    monkeypatch.setattr(centrality, "_joined", None)  # edges of all relations together do not count
    monkeypatch.setattr(centrality, "PACK", 7, raising=False)
    got = {(r.relation, r.person_id): (r.rank, r.passes) for r in centrality.pagerank(nodes, edges, iterations=4, dangling="redistribute").collect()}
    assert got.keys() == want.keys() and all(got[k] == pytest.approx(want[k]) for k in want)


def test_sums_at_a_border_stay_in_their_bin(spark):
    terms = [37.48, 22.81, 19.74, 9.37, 10.6]  # 100 exactly, below it as doubles in this order
    low = 0.0
    for x in terms:
        low += x
    assert low < 100
    rows = spark.createDataFrame([(low,), (100.0,), (250.0,)], "b1 double")
    got = {r.bin_start: r.frequency for r in describe.histogram(rows, ["b1"], 100.0).collect()}
    assert got == {100.0: 2, 200.0: 1}


def test_queries_follow_their_tables(spark, tmp_path):
    from trifactor.plans import relational, workloads

    spark.createDataFrame([(1, 7), (2, 87), (3, 11), (4, None)], "l_orderkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert sorted(map(tuple, relational.op_item_key(spark, str(tmp_path)).collect())) == [(7, "o", -1), (11, "e", 1)]
    draw = np.random.default_rng(1)
    vectors = [(k, draw.normal(size=64).tolist(), k % 2) for k in range(40)] + [(90, None, 0), (91, [1.0], 1), (92, [float("nan")] * 64, 1)]
    spark.createDataFrame(vectors, "vec_id long, embedding array<float>, label int").repartition(3).write.parquet(f"{tmp_path}/embeddings.parquet")
    got = {r.part: (r.rows, r.cols, r.value) for r in workloads.model_store(spark, str(tmp_path)).collect()}
    assert [got[k][:2] for k in range(4)] == [(64, 3), (3, 0), (3, 2), (2, 0)]
    assert all(np.isfinite(v).all() for *_, v in got.values())


def test_a_value_that_is_a_fence_is_not_beyond_it(spark):
    # quartiles 40.625 and 59.375, fences 12.5 and 87.5; the means at both ends miss them by their last bits
    rows = spark.createDataFrame([(k, v) for k, v in enumerate([12.499999999999996, 40.625, 50.0, 59.375, 87.50000000000001])], "person_id long, n double")
    assert describe.box(rows, ["n"]).first()["extremes"] == 0
    assert describe.outliers(rows, "person_id", ["n"]).count() == 0
    far = rows.withColumn("n", F.when(F.col("person_id") == 0, 12.4999).otherwise(F.col("n")))
    assert [r.person_id for r in describe.outliers(far, "person_id", ["n"]).collect()] == [0]


def test_growing_tables_are_not_broadcast(spark):
    d = "/root/testdata/sf0.001"
    for frame, key in ((cohorts.edges(spark, d), "o_custkey"), (cohorts.buyer_records(spark, d), "l_partkey")):
        assert f"SortMergeJoin [{key}#" in frame._jdf.queryExecution().executedPlan().toString()


def test_only_buyers_of_the_cohort_are_named(spark):
    orders = spark.createDataFrame([(1, 10, 1, "h", "O"), (2, 20, 2, "h", "O"), (3, 10, 3, "h", "O"), (4, None, 4, "h", "O")], "o_orderkey long, o_custkey long, o_orderdate int, o_orderpriority string, o_orderstatus string")
    lines = spark.createDataFrame([(k, 7, 1, "A") for k in (1, 2, 3, 4)], "l_orderkey long, l_partkey long, l_linenumber int, l_returnflag string")
    people = spark.createDataFrame([(10,), (10,)], "person_id long")
    pairs = networks.handoff_pairs(networks.known_buyers(orders, people), lines)
    # 20 names 10; 10 would name 20, who is no member; the unknown buyer names 10
    assert sorted((r.relation, r.src or 0, r.dst) for r in pairs.collect()) == [(t, s, 10) for t in ("A", "O", "h") for s in (0, 20)]
    whole = networks.nominations(networks.handoff_pairs(orders, lines), people)
    assert sorted(map(tuple, networks.nominations(pairs).collect()), key=str) == sorted(map(tuple, whole.collect()), key=str)
