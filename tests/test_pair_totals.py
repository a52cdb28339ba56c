import numpy as np
import pytest
from pyspark.sql import functions as F

from trifactor.operators import ergm
from trifactor.plans import study


def test_pair_totals_equal_all_pairs(spark):
    draw = np.random.default_rng(4)
    rows = [(k, float(draw.integers(0, 9)), float(draw.normal()), int(k % 3 == 0)) for k in range(57)]
    nodes = spark.createDataFrame(rows, "person_id long, n double, e double, m1 int").repartition(3)
    edges = spark.createDataFrame([("A", 0, 1)], "relation string, src long, dst long")
    terms = ergm.term_names(["n", "e"], ["m1"])
    pairs = ergm.change_frame(nodes, edges, ["n", "e"], ["m1"], ["A"])
    want = pairs.agg(*[F.sum(F.col("change")[k]).alias(f"a{k}") for k in range(len(terms))]).first()
    got = {r.term: r.whole for r in ergm.pair_totals(nodes, ["n", "e"], ["m1"]).collect()}
    assert got == {t: pytest.approx(want[k], abs=1e-8) for k, t in enumerate(terms)}


def test_pair_totals_beyond_the_bound_of_pairs(spark):
    nodes = spark.range(20_000).select(F.col("id").alias("person_id"), F.col("id").cast("double").alias("n"), (F.col("id") % 2).cast("int").alias("m1"))
    with pytest.raises(ValueError):
        ergm.change_frame(nodes, spark.createDataFrame([], "relation string, src long, dst long"), ["n"], ["m1"])
    n = 20_000
    got = {r.term: r.whole for r in ergm.pair_totals(nodes, ["n"], ["m1"]).collect()}
    assert got == {"edges": n * (n - 1), "sender.n": (n - 1) * n * (n - 1) / 2, "receiver.n": (n - 1) * n * (n - 1) / 2, "absdiff.n": (n**3 - n) / 3, "match.m1": 2 * (n // 2) * (n // 2 - 1)}


@pytest.mark.parametrize(("limit", "sampled"), [(ergm.MAX_DYADS, False), (10, True)])
def test_report_fits_all_pairs_where_they_can_be_built(spark, monkeypatch, limit, sampled):
    seen = []
    monkeypatch.setattr(ergm, "MAX_DYADS", limit)
    monkeypatch.setattr(study, "_table", lambda spark, d, s: seen.append(s) or spark.createDataFrame([("A", "edges", -1.0, "***")], "relation string, term string, estimate double, stars string"))
    assert study.ergm_report(spark, "/root/testdata/sf0.001").count() == 1 and seen == [sampled]
