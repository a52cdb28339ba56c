"""The model grid in one grouped job, and the measures over it."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..models import baselines, mlp
from . import features
from .sampling import split

#: Numbers in a block of differences, at most (one row of them at least).
BLOCK = 1 << 20
RESULT = "problem string, method string, combo string, run int, person_id long, y int, prediction int, probability double"
_NAMES = [c.split()[0] for c in RESULT.split(", ")]
_TYPES = [pa.string()] * 3 + [pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.float64()]


def scaled_sample(matrix: DataFrame, outcomes: DataFrame, problems: Sequence[str], runs: int, cols: Sequence[str], seed: int = 42, n_neg: int = 200) -> DataFrame:
    """problem, run, person_id, split, y, x: the split's rows with features scaled on its training rows.

    Ordinary training rows have a quota; abnormal rows and their test partners grow with the rare class; Spark broadcasts them if they are small enough.
    """
    samples = split(outcomes, problems, runs, n_neg, seed)
    rows = samples.join(matrix.select("person_id", *[F.col(c).cast("double").alias(c) for c in cols]), "person_id")
    rows = features.scale(rows, cols, ["problem", "run"], "split = 'train'")
    return rows.select("problem", "run", "person_id", "split", "y", F.array(*cols).alias("x"))


def smote_rows(x: np.ndarray, target: int, seed: str) -> np.ndarray:
    """Points between each row (in turn) and its nearest other row, ``target`` of them: what sampling.smote gives for rows in order of id."""
    if len(x) < 2:
        return np.repeat(x, target, axis=0)[:target]
    turn = np.arange(target) % len(x)
    bases = min(target, len(x))  # rows after these have no turn
    near, step = np.empty(bases, np.int64), max(1, BLOCK // x.size)
    for lo in range(0, bases, step):
        d = np.round(((x[lo : min(lo + step, bases), None] - x[None]) ** 2).sum(2), 9)
        d[np.arange(len(d)), np.arange(lo, lo + len(d))] = np.inf
        near[lo : lo + len(d)] = d.argmin(1)
    import hashlib

    u = np.array([int(hashlib.md5(f"{seed}|{t + 1}".encode()).hexdigest()[:8], 16) for t in range(target)]) / 2**32
    return x[turn] + u[:, None] * (x[near[turn]] - x[turn])


def grid(sample: DataFrame, cols: Sequence[str], combos: Sequence[str], methods: Sequence[str] = ("network",), balance: str = "smote", target: int = 200, seed: int = 42) -> DataFrame:
    """Predictions of test rows for every (problem, method, combo, run): all fits in one job, one group a split.

    ``balance``: smote, duplicate, weight (classes weigh the same, networks only) or none. A group holds one
    split's rows as arrays, once for all methods and combinations.
    """
    place = {c: k for k, c in enumerate(cols)}
    use = {c: [place[x] for x in features.columns(c)] for c in combos}
    settings = mlp.variants()

    def run(table: pa.Table) -> pa.Table:
        problem, number = (table.column(c)[0].as_py() for c in ("problem", "run"))
        person = table.column("person_id").to_numpy()
        order = np.argsort(person, kind="stable")
        train = pc.equal(table.column("split"), "train").to_numpy()[order]
        whole = table.column("x").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(len(order), -1)[order]
        y = table.column("y").to_numpy()[order]
        person, own, label = person[order][~train], y[~train], y[train].astype(float)
        found = []
        for combo in combos:
            x = whole[:, use[combo]]
            a, b, name = x[train], label, f"{seed}|{problem}|{combo}|{number}"
            pos = a[b == 1]
            if balance == "smote" and len(pos):  # the same points for all methods
                a, b = np.vstack([a, smote_rows(pos, target, f"{seed}|{number}|{problem}")]), np.r_[b, np.ones(target)]
            elif balance == "duplicate" and len(pos):
                a, b = np.vstack([a, pos[np.arange(target) % len(pos)]]), np.r_[b, np.ones(target)]
            for method in methods:
                if method in settings:
                    weights = mlp.class_weights(b) if balance == "weight" else None
                    pred, p = mlp.predict(mlp.fit(a, b, settings[method], name, weights=weights), x[~train], settings[method])
                else:
                    pred = baselines.METHODS[method](a, b, x[~train])
                    p = pred.astype(float)
                n = len(own)
                columns = [[problem] * n, [method] * n, [combo] * n, np.full(n, number, np.int32), person.astype(np.int64), own.astype(np.int32), pred.astype(np.int32), p]
                found.append(pa.table([pa.array(c, t) for c, t in zip(columns, _TYPES, strict=True)], names=_NAMES))
        return pa.concat_tables(found)

    # a number of its own, so that few bytes of rows don't put many fits into few tasks
    parts = int(sample.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return sample.select("problem", "run", "person_id", "split", "y", "x").repartition(parts, "problem", "run").groupBy("problem", "run").applyInArrow(run, RESULT)


def accuracy(pred: DataFrame) -> DataFrame:
    """problem, method, combo, run, n_test, accuracy."""
    return pred.groupBy("problem", "method", "combo", "run").agg(F.count("*").alias("n_test"), F.avg((F.col("prediction") == F.col("y")).cast("double")).alias("accuracy"))


def mean_over_runs(acc: DataFrame) -> DataFrame:
    """problem, method, combo, runs, accuracy, sd, se."""
    rows = acc.groupBy("problem", "method", "combo").agg(F.count("*").alias("runs"), F.avg("accuracy").alias("accuracy"), F.coalesce(F.stddev("accuracy"), F.lit(0.0)).alias("sd"))
    return rows.withColumn("se", F.col("sd") / F.sqrt("runs"))


def delta_points(means: DataFrame, method: str = "network", combo: str = "PBS") -> DataFrame:
    """Adds delta_points: 100 * (accuracy - the base's accuracy) of the same problem."""
    base = means.where((F.col("method") == method) & (F.col("combo") == combo)).select("problem", F.col("accuracy").alias("base"))
    return means.join(F.broadcast(base), "problem").withColumn("delta_points", 100 * (F.col("accuracy") - F.col("base"))).drop("base")


def best_combo(means: DataFrame) -> DataFrame:
    """problem, combo, accuracy, margin (points above the second best)."""
    w = Window.partitionBy("problem").orderBy(F.desc("accuracy"), "combo")
    rows = means.withColumn("place", F.row_number().over(w)).withColumn("next", F.lead("accuracy").over(w))
    return rows.where("place = 1").select("problem", "combo", "accuracy", (100 * (F.col("accuracy") - F.col("next"))).alias("margin"))


def order_checks(means: DataFrame) -> DataFrame:
    """problem, p_over_s, s_over_b, pairs_over_parts, all_best: the published order of factor subsets, as it holds here."""
    wide = means.groupBy("problem").pivot("combo", list(features.COMBOS)).agg(F.first("accuracy"))
    pair = lambda ab: (F.col(ab) >= F.col(ab[0])) & (F.col(ab) >= F.col(ab[1]))
    return wide.select("problem", (F.col("P") > F.col("S")).alias("p_over_s"), (F.col("S") > F.col("B")).alias("s_over_b"), (pair("PB") & pair("PS") & pair("BS")).alias("pairs_over_parts"), (F.col("PBS") >= F.greatest("PB", "PS", "BS")).alias("all_best"))


def robustness(deltas: DataFrame, limit: float = 0.5) -> DataFrame:
    """Adds robust: whether an added demographic moves accuracy by less than ``limit`` points."""
    return deltas.withColumn("robust", F.abs("delta_points") < limit)


def gains(means: DataFrame, method: str = "network") -> DataFrame:
    """method, largest_gain of the network over it, and whether that is the least of the largest gains."""
    own = means.where(F.col("method") == method).select("problem", F.col("accuracy").alias("own"))
    rows = means.where(F.col("method") != method).join(F.broadcast(own), "problem").groupBy("method").agg(F.max(100 * (F.col("own") - F.col("accuracy"))).alias("largest_gain"))
    return rows.withColumn("least_of_largest", F.col("largest_gain") == F.min("largest_gain").over(Window.partitionBy()))


def auc(pred: DataFrame, by: Sequence[str] = ("problem", "method", "combo")) -> DataFrame:
    """by, auc: the chance that an abnormal test row of a run has a higher probability than an ordinary one (ties count half), mean over runs.

    Runs hold a quota of test rows, so their ranks are bounded windows.
    """
    w = Window.partitionBy(*by, "run")
    place = F.rank().over(w.orderBy("probability")) + (F.count("*").over(Window.partitionBy(*by, "run", "probability")) - 1) / 2
    rows = pred.withColumn("place", place).groupBy(*by, "run").agg(F.sum("y").alias("one"), F.sum(1 - F.col("y")).alias("zero"), F.sum(F.col("place") * F.col("y")).alias("s"))
    area = (F.col("s") - F.col("one") * (F.col("one") + 1) / 2) / (F.col("one") * F.col("zero"))
    return rows.where("one > 0 AND zero > 0").withColumn("area", area).groupBy(*by).agg(F.avg("area").alias("auc"))


def confusion(pred: DataFrame, by: Sequence[str] = ("problem", "method", "combo")) -> DataFrame:
    """True and false positives and negatives, recall of each class, precision, F1."""
    hit = lambda y, p: F.sum(((F.col("y") == y) & (F.col("prediction") == p)).cast("long"))
    rows = pred.groupBy(*by).agg(hit(1, 1).alias("tp"), hit(0, 1).alias("fp"), hit(1, 0).alias("fn"), hit(0, 0).alias("tn"))
    safe = lambda a, b: F.when(b > 0, a / b)
    rows = rows.withColumn("recall", safe(F.col("tp"), F.col("tp") + F.col("fn"))).withColumn("recall_ordinary", safe(F.col("tn"), F.col("tn") + F.col("fp")))
    return rows.withColumn("precision", safe(F.col("tp"), F.col("tp") + F.col("fp"))).withColumn("f1", safe(2 * F.col("tp"), 2 * F.col("tp") + F.col("fp") + F.col("fn")))
