"""Balanced samples: halves of the rare class, quotas of the common one, SMOTE."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keyed import digest, uniform


def split(outcomes: DataFrame, problems: Sequence[str], runs: int, n_neg: int = 200, seed: int = 42, prefilter: bool = True) -> DataFrame:
    """problem, run, person_id, split, y.

    Per problem and run the abnormal are halved by a keyed order (train gets the
    odd one); ``quota`` = min(n_neg, ordinaries - test size) ordinaries train, as
    many as abnormal ones test. Where ordinaries are many, only those first in the
    keyed order (about three times the need, cut by value) are ranked, or all where
    chance lets too few through; the sample is the same.
    """
    long = outcomes.select("person_id", *[F.col(p).cast("double").alias(p) for p in problems]).unpivot(["person_id"], list(problems), "problem", "y").where("y IS NOT NULL")
    long = long.withColumn("y", F.col("y").cast("int"))
    sizes = long.groupBy("problem").agg(F.sum("y").alias("pos"), F.sum(1 - F.col("y")).alias("neg"))
    sizes = sizes.withColumn("n_train", F.ceil(F.col("pos") / 2)).withColumn("n_test", F.floor(F.col("pos") / 2)).withColumn("quota", F.least(F.lit(n_neg), F.col("neg") - F.col("n_test")))
    rows = long.join(F.broadcast(sizes), "problem").withColumn("run", F.explode(F.sequence(F.lit(0), F.lit(runs - 1))))
    need = F.col("quota") + F.col("n_test")
    key = digest(seed, F.col("run"), F.col("problem"), F.col("person_id"))
    if prefilter:
        # the digest's first eight digits are a uniform in the rank's own order
        u = F.conv(F.substring(key, 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
        gate = rows.withColumn("through", (F.col("y") == 1) | (F.col("neg") <= 20 * need) | (u < 3 * need / F.col("neg")))
        enough = gate.where("y = 0 AND through").groupBy("problem", "run").agg(F.count("*").alias("passed"))
        gate = gate.join(F.broadcast(enough), ["problem", "run"], "left")
        rows = gate.where(F.col("through") | (F.coalesce("passed", F.lit(0)) < need)).drop("through", "passed")
    rows = rows.withColumn("place", F.row_number().over(Window.partitionBy("problem", "run", "y").orderBy(key, "person_id")))
    part = (
        F.when((F.col("y") == 1) & (F.col("place") <= F.col("n_train")), "train")
        .when(F.col("y") == 1, "test")
        .when(F.col("place") <= F.col("quota"), "train")
        .when(F.col("place") <= F.col("quota") + F.col("n_test"), "test")
    )
    return rows.withColumn("split", part).where("split IS NOT NULL").select("problem", "run", "person_id", "split", "y")


def audit(samples: DataFrame) -> DataFrame:
    """problem, run, split, y, n."""
    return samples.groupBy("problem", "run", "split", "y").agg(F.count("*").alias("n"))


def partners(train: DataFrame, features: str = "x", k: int = 1) -> DataFrame:
    """problem, run, base_id, partner_id, place: the k nearest other abnormal ones by squared distance, ties to the smaller id.

    Groups hold half of a rare class; their size is a quota of the split, not the data's.
    """
    pos = train.where("split = 'train' AND y = 1")
    one = pos.select("problem", "run", F.col("person_id").alias("base_id"), F.col(features).alias("x"))
    two = pos.select("problem", "run", F.col("person_id").alias("partner_id"), F.col(features).alias("z"))
    gap = F.aggregate(F.zip_with("x", "z", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, d: s + d)
    pairs = one.join(two, ["problem", "run"]).where("base_id <> partner_id").withColumn("gap", F.round(gap, 9))
    place = F.row_number().over(Window.partitionBy("problem", "run", "base_id").orderBy("gap", "partner_id"))
    near = pairs.withColumn("place", place).where(F.col("place") <= k).select("problem", "run", "base_id", "partner_id", "place")
    alone = pos.groupBy("problem", "run").agg(F.count("*").alias("n"), F.min("person_id").alias("base_id")).where("n = 1")
    return near.union(alone.select("problem", "run", "base_id", F.col("base_id").alias("partner_id"), F.lit(1)))


def partners_hashed(train: DataFrame, features: str = "x", width: float = 2.0, tables: int = 5, seed: int = 42) -> DataFrame:
    """As partners with k = 1, for rare classes that are large themselves: random projections choose whom to compare.

    Those whose buckets hold nobody else get themselves as partner.
    """
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    pos = train.where("split = 'train' AND y = 1").select("problem", "run", "person_id", array_to_vector(F.col(features).cast("array<double>")).alias("v"))
    if pos.isEmpty():
        return pos.select("problem", "run", F.col("person_id").alias("base_id"), F.col("person_id").alias("partner_id"), F.lit(1).alias("place"))
    model = BucketedRandomProjectionLSH(inputCol="v", outputCol="h", bucketLength=width, numHashTables=tables, seed=seed).fit(pos)
    met = model.approxSimilarityJoin(pos, pos, float("inf"), "gap").where("datasetA.problem = datasetB.problem AND datasetA.run = datasetB.run AND datasetA.person_id <> datasetB.person_id")
    own = met.groupBy(F.col("datasetA.problem").alias("problem"), F.col("datasetA.run").alias("run"), F.col("datasetA.person_id").alias("base_id")).agg(F.min(F.struct(F.round("gap", 9).alias("gap"), F.col("datasetB.person_id").alias("partner_id"))).alias("near"))
    base = pos.select("problem", "run", F.col("person_id").alias("base_id"))
    return base.join(own, ["problem", "run", "base_id"], "left").select("problem", "run", "base_id", F.coalesce("near.partner_id", "base_id").alias("partner_id"), F.lit(1).alias("place"))


def smote(train: DataFrame, features: str = "x", target: int = 200, k: int = 1, smote_target: str = "dummies", seed: int = 42) -> DataFrame:
    """problem, run, dummy_no, base_id, partner_id, u, x: points between an abnormal one and its partner, ``target`` of them.

    Bases take turns in order of id; ``smote_target`` total counts the true ones in.
    """
    pos = train.where("split = 'train' AND y = 1")
    base = pos.withColumn("turn", F.row_number().over(Window.partitionBy("problem", "run").orderBy("person_id")))
    base = base.withColumn("n", F.count("*").over(Window.partitionBy("problem", "run")))
    last = F.lit(target) if smote_target == "dummies" else F.lit(target) - F.col("n")
    rows = base.withColumn("dummy_no", F.explode(F.filter(F.sequence(F.lit(1), F.greatest(last.cast("int"), F.lit(1))), lambda t: (t <= last) & ((t - 1) % F.col("n") + 1 == F.col("turn")))))
    rows = rows.select("problem", "run", "dummy_no", F.col("person_id").alias("base_id"), F.col(features).alias("x"))
    pick = F.floor(uniform(seed, "pick", F.col("run"), F.col("problem"), F.col("dummy_no")) * k).cast("int") + 1 if k > 1 else F.lit(1)
    rows = rows.withColumn("place", pick).join(partners(train, features, k), ["problem", "run", "base_id", "place"])
    other = pos.select("problem", "run", F.col("person_id").alias("partner_id"), F.col(features).alias("z"))
    rows = rows.join(other, ["problem", "run", "partner_id"]).withColumn("u", uniform(seed, F.col("run"), F.col("problem"), F.col("dummy_no")))
    return rows.select("problem", "run", "dummy_no", "base_id", "partner_id", "u", F.zip_with("x", "z", lambda a, b: a + F.col("u") * (b - a)).alias("x"))
