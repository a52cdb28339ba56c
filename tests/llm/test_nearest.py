import numpy as np
import pytest
from pyspark.sql import functions as F

pytest.importorskip("trifactor.llm")
from trifactor.llm import ann, components  # noqa: E402


def table(spark, n=1500, dim=24, seed=5):
    draw = np.random.default_rng(seed)
    x = draw.normal(size=(n, dim))
    x[:200] = x[0] + 0.01 * draw.normal(size=(200, dim))
    x[7] = x[8]
    return x, [(k, v.tolist(), 1) for k, v in enumerate(x)]


def test_recall_and_exact_scores(spark):
    x, rows = table(spark)
    odd = [(2000, None, 0), (2001, [], 0), (2002, [0.0] * 24, 0), (2003, [float("nan")] * 24, 0), (2004, [1.0] * 23 + [None], 0), (2005, [1.0] * 5, 0), (None, [1.0] * 24, 0), (3, x[3].tolist(), 1)]
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<double>, query_id int").repartition(3)
    got = ann.nearest(df, "vec_id", "embedding", F.col("vec_id") % 100 == 0).collect()
    found = {}
    for q, rank, v, s in sorted(map(tuple, got)):
        assert s == pytest.approx(np.sqrt(((x[q] - x[v]) ** 2).sum()), abs=1e-12) and q != v
        found.setdefault(q, []).append((rank, s, v))
    hit = 0
    for q in range(0, 1500, 100):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        d[q] = np.inf
        best = np.argsort(d, kind="stable")[:10]
        own = found[q]
        assert [r for r, _, _ in own] == list(range(1, 11)) and [(s, v) for _, s, v in own] == sorted((s, v) for _, s, v in own)
        hit += len({v for _, _, v in own} & set(best.tolist()))
    assert hit / 150 >= 0.9


def test_hot_buckets_are_dealt_and_lose_nothing(spark, monkeypatch):
    x, rows = table(spark, 600)
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    plain = sorted(map(tuple, ann.nearest(df, "vec_id", "embedding", F.col("vec_id") % 100 == 0).collect()))
    monkeypatch.setattr(ann, "BUCKET_ROWS", 20)
    monkeypatch.setattr(ann, "SLOT_ROWS", 100)
    monkeypatch.setattr(ann, "QUERY_ROWS", 2)
    assert sorted(map(tuple, ann.nearest(df, "vec_id", "embedding", F.col("vec_id") % 100 == 0).collect())) == plain


def test_few_and_no_rows(spark):
    df = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.9, 0.1]), (2, [1.0, 0.0])], "vec_id long, embedding array<double>")
    got = ann.nearest(df, "vec_id", "embedding", F.col("vec_id") % 100 == 0, probes=4).collect()
    assert [(r.rank, r.vec_id) for r in sorted(got)] == [(1, 2), (2, 1)]
    assert ann.nearest(df.limit(0), "vec_id", "embedding", F.col("vec_id") % 100 == 0).count() == 0


@pytest.mark.parametrize("n", [1, 2, 5, 9, 11])
def test_few_rows_give_all_candidates(spark, n):
    x = np.random.default_rng(n).normal(size=(n, 64))
    x[-1] = -x[0] if n > 1 else x[-1]
    rows = [(k, v.tolist()) for k, v in enumerate(x)] + [(1, x[min(1, n - 1)].tolist())] * (20 * (n > 1)) + [(50, [0.0] * 64), (100, None)]
    got = ann.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), "vec_id", "embedding", F.col("vec_id") % 100 == 0).collect()
    d = np.sqrt(((x - x[0]) ** 2).sum(1))
    want = [int(k) for k in np.argsort(d, kind="stable") if k][:10]
    assert [(r.query_id, r.rank, r.vec_id) for r in sorted(got)] == [(0, k + 1, v) for k, v in enumerate(want)]
    assert [r.score for r in sorted(got)] == pytest.approx([d[k] for k in want])


@pytest.mark.parametrize("hashes", [1, 2, 3])
def test_recall_holds_with_more_hashes(spark, hashes):
    rows = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").select("vec_id", "embedding").toPandas()
    ids, x = rows.vec_id.to_numpy(), np.stack(rows.embedding.to_numpy()).astype(float)
    family = ann.CrossPolytope(x.shape[1], hashes=hashes)
    stored, asked = family.buckets(ann._units(x)), np.flatnonzero(ids % 100 == 0)
    probed, hit = family.probed(ann._units(x[asked])), 0
    for q, own in zip(asked, probed, strict=True):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        d[q] = np.inf
        seen = np.any([np.isin(stored[:, t], own[t]) for t in range(family.tables)], axis=0)
        hit += seen[np.argsort(d, kind="stable")[:10]].sum()
    print(hashes, family.probes, hit / (10 * len(asked)))
    assert hit >= 0.9 * 10 * len(asked)


def test_components_equal_union_find(spark):
    draw = np.random.default_rng(2)
    edges = [(int(a), int(b)) for a, b in draw.integers(0, 400, (300, 2))] + [(k, k + 1) for k in range(1000, 1040)] + [(5, 5), (None, 3)]
    parent = {}

    def top(v):
        while parent.setdefault(v, v) != v:
            v = parent[v]
        return v

    for a, b in edges:
        if a is not None and a != b:
            a, b = top(a), top(b)
            parent[max(a, b)] = min(a, b)
    want = {(v, top(v)) for v in list(parent) if top(v) != v}
    assert {tuple(r) for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()} == want
