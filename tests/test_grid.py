"""The model grid against fits made one by one."""

import numpy as np
from trifactor.models import baselines, mlp
from trifactor.operators import evaluate, features


def test_grid_ships_a_split_once_and_equals_single_fits(spark):
    draw = np.random.default_rng(3)
    cols = [*features.P, *features.B, *features.S]
    rows = [("m1", run, k, "train" if k % 2 else "test", int(k % 6 > 3), (draw.normal(size=19) + 2 * (k % 6 > 3)).tolist()) for run in range(2) for k in range(60)]
    rows.append(("m2", 0, 5, "train", 1, [0.0] * 19))  # nothing to predict
    sample = spark.createDataFrame(rows[::-1], "problem string, run int, person_id long, split string, y int, x array<double>").repartition(3)
    methods, combos = ["network", "knn", "tree"], ["P", "PB"]
    found = evaluate.grid(sample, cols, combos, methods, target=30)
    assert "Generate" not in found._jdf.queryExecution().toString()  # no copy of the rows for each method and combination
    got = {(r.problem, r.method, r.combo, r.run, r.person_id): (r.y, r.prediction, r.probability) for r in found.collect()}
    assert len(got) == 3 * 2 * 2 * 30
    for run in range(2):
        own = sorted(r for r in rows if r[0] == "m1" and r[1] == run)
        train, y = np.array([r[3] == "train" for r in own]), np.array([float(r[4]) for r in own])
        for combo in combos:
            x = np.array([r[5] for r in own])[:, : len(features.columns(combo))]
            a = np.vstack([x[train], evaluate.smote_rows(x[train][y[train] == 1], 30, f"42|{run}|m1")])
            b = np.r_[y[train], np.ones(30)]
            for method in methods:
                if method == "network":
                    pred, p = mlp.predict(mlp.fit(a, b, mlp.Settings(), f"42|m1|{combo}|{run}"), x[~train])
                else:
                    pred = baselines.METHODS[method](a, b, x[~train])
                    p = pred.astype(float)
                for r, one, chance in zip([r for r in own if r[3] == "test"], pred.tolist(), p.tolist(), strict=True):
                    assert got["m1", method, combo, run, r[2]] == (r[4], one, chance)
