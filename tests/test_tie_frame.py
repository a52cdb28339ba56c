import math

from trifactor.operators import ergm
from trifactor.plans import cohorts, study, workloads

EDGES = "relation string, src long, dst long"


def test_tie_frame_holds_the_ties_of_all_pairs(spark):
    nodes = spark.createDataFrame([(k, float(k * k % 7), k % 2) for k in range(9)], "person_id long, n double, m1 int")
    edges = spark.createDataFrame([("A", 0, 1), ("B", 0, 1), ("A", 1, 0), ("B", 3, 8), ("C", 4, 5), ("A", 2, 99)], EDGES)
    want = ergm.change_frame(nodes, edges, ["n"], ["m1"], ["A", "B"]).where("mask > 0")
    got = ergm.tie_frame(nodes, edges, ["n"], ["m1"], ["A", "B"])
    assert got.columns == want.columns and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_ties_where_no_pair_is_left_to_draw(spark, monkeypatch):
    names = [*workloads.NUMBERS, *workloads.CLASSES]
    nodes = spark.createDataFrame([(k, *[float(k)] * len(names)) for k in (1, 2)], "person_id long, " + ", ".join(f"{x} double" for x in names))
    edges = spark.createDataFrame([("F", 1, 2), ("F", 2, 1)], EDGES)
    monkeypatch.setattr(study, "_attributes", lambda spark, d: nodes)
    monkeypatch.setattr(cohorts, "edges", lambda spark, d: edges)
    rows = sorted(map(tuple, workloads.ergm_change_frame(spark, "").collect()))
    assert rows == [(1, 2, 32, 1.0, 1.0, 2.0, 1.0, 0.0), (2, 1, 32, 1.0, 2.0, 1.0, 1.0, 0.0)]
    found = {(r.src, r.dst): r.probability for r in workloads.ergm_tie_probability(spark, "").collect()}
    assert found == {(1, 2): round(1 / (1 + math.exp(3.968)), 8), (2, 1): round(1 / (1 + math.exp(3.973)), 8)}
