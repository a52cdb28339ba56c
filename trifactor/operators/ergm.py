"""Exponential random graph models of tie formation, all relations at once.

Terms are edges, sender(a), receiver(a), absdiff(a) and match(m), which do not
depend on other ties; for these the likelihood is that of a logistic regression
over ordered pairs, so the estimate is exact: on all pairs, on cells of equal
attributes, or on a weighted sample. Mutual ties and transitive triads depend on
other ties; their weights are estimated by simulating graphs (``simulated_fit``).
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.dist import TABLE3, normal_two_sided
from ..functions.keyed import uniform
from ..sources.shared import cut
from .features import numbered
from .networks import RELATIONS, mutual_ties, transitive_triads

#: Pairs beyond which a fit starts from a part of them.
START = 2_000_000
#: Ordered pairs beyond which all of them are not built; use sampled pairs there.
MAX_DYADS = 50_000_000


def term_names(numbers: Sequence[str], classes: Sequence[str]) -> list[str]:
    """edges, then sender, receiver and absdiff of each number, then match of each class."""
    return ["edges", *[f"{k}.{a}" for a in numbers for k in ("sender", "receiver", "absdiff")], *[f"match.{m}" for m in classes]]


def _change(numbers: Sequence[str], classes: Sequence[str]) -> list:
    """What one tie from i to j adds to each statistic (columns i_* and j_*)."""
    out = [F.lit(1.0)]
    for a in numbers:
        out += [F.col(f"i_{a}"), F.col(f"j_{a}"), F.abs(F.col(f"i_{a}") - F.col(f"j_{a}"))]
    return out + [(F.col(f"i_{m}") == F.col(f"j_{m}")).cast("double") for m in classes]


def _ends(pairs: DataFrame, nodes: DataFrame, names: Sequence[str]) -> DataFrame:
    one = nodes.select(F.col("person_id").alias("src"), *[F.col(c).cast("double").alias(f"i_{c}") for c in names])
    two = nodes.select(F.col("person_id").alias("dst"), *[F.col(c).cast("double").alias(f"j_{c}") for c in names])
    return pairs.join(one, "src").join(two, "dst")


def statistics(nodes: DataFrame, edges: DataFrame, numbers: Sequence[str], classes: Sequence[str]) -> DataFrame:
    """relation, term, value: the observed statistics of all dyad-independent terms in one pass."""
    names = term_names(numbers, classes)
    rows = _ends(edges.select("relation", "src", "dst"), nodes, [*numbers, *classes])
    sums = rows.groupBy("relation").agg(*[F.sum(c).alias(f"t{k}") for k, c in enumerate(_change(numbers, classes))])
    cells = F.array(*[F.struct(F.lit(n).alias("term"), F.col(f"t{k}").alias("value")) for k, n in enumerate(names)])
    return sums.select("relation", F.explode(cells).alias("c")).select("relation", "c.term", "c.value")


def dependent_statistics(edges: DataFrame) -> DataFrame:
    """relation, term, value of mutual and transitive triads."""
    return mutual_ties(edges).select("relation", F.lit("mutual").alias("term"), F.col("mutual").cast("double").alias("value")).union(
        transitive_triads(edges).select("relation", F.lit("ttriad").alias("term"), F.col("triads").cast("double").alias("value"))
    )


def change_frame(nodes: DataFrame, edges: DataFrame, numbers: Sequence[str], classes: Sequence[str], relations: Sequence[str] = RELATIONS, max_dyads: int = MAX_DYADS) -> DataFrame:
    """src, dst, change (array), mask (bit k: a tie in relation k), weight: all ordered pairs, built once for all relations.

    The pairs and both ends' attributes are written once; changes follow from them in each scan.
    """
    n = nodes.count()
    if n * (n - 1) > max_dyads:
        raise ValueError(f"{n * (n - 1)} ordered pairs; use sampled_frame")
    ids = nodes.select(F.col("person_id").alias("src"))
    pairs = ids.crossJoin(F.broadcast(nodes.select(F.col("person_id").alias("dst")))).where("src <> dst").withColumn("weight", F.lit(1.0))
    return _with_changes(pairs, nodes, edges, numbers, classes, relations)


def pair_totals(nodes: DataFrame, numbers: Sequence[str], classes: Sequence[str]) -> DataFrame:
    """term, whole: the change statistics summed over all ordered pairs, from sums and ranks instead of pairs.

    A value in place k of n (from 0, in sorted order) is the larger one in k unordered
    pairs and the smaller one in n - 1 - k. Equal values share their places, so they are
    counted first and meet as one row. Null attributes take no part in their term.
    """
    people = nodes.agg(F.count("*").cast("double").alias("n")).first()["n"]
    parts = [nodes.sparkSession.createDataFrame([("edges", people * (people - 1))], "term string, whole double")]
    for a in numbers:
        v = F.col(a).cast("double")
        parts.append(nodes.agg(F.sum(v).alias("s")).select(F.explode(F.array(*[F.struct(F.lit(f"{k}.{a}").alias("term"), (F.col("s") * (people - 1)).alias("whole")) for k in ("sender", "receiver")])).alias("c")).select("c.*"))
        parts.append(_gaps(nodes.select(v.alias("v")).where("v IS NOT NULL")).select(F.lit(f"absdiff.{a}").alias("term"), "whole"))
    for m in classes:
        same = nodes.where(F.col(m).isNotNull()).groupBy(m).count()
        parts.append(same.agg(F.sum(F.col("count") * (F.col("count") - 1)).cast("double").alias("whole")).select(F.lit(f"match.{m}").alias("term"), "whole"))
    return reduce(DataFrame.union, parts)


def _gaps(values: DataFrame) -> DataFrame:
    """whole: the absolute differences of ``v`` over all ordered pairs; ranges of values are ranked apart, their offsets are one row a range."""
    counted = values.groupBy("v").agg(F.count("*").alias("c")).repartitionByRange("v").withColumn("range", F.spark_partition_id())
    counted = cut(counted)
    before, total = {}, 0
    for row in counted.groupBy("range").agg(F.sum("c").alias("c"), F.min("v").alias("lo")).orderBy("lo").collect():
        before[row["range"]] = total
        total += row["c"]
    offset = F.create_map(*[F.lit(x) for kv in before.items() for x in kv]) if before else F.create_map(F.lit(0), F.lit(0))
    place = F.sum("c").over(Window.partitionBy("range").orderBy("v")) - F.col("c") + offset[F.col("range")]
    # c equal values: each is larger than ``place`` others and smaller than the rest
    ranked = counted.withColumn("place", place)
    return ranked.agg(F.sum(2.0 * F.col("v") * F.col("c") * (F.col("place") - (F.lit(total) - F.col("place") - F.col("c")))).alias("whole"))


def sampled_frame(nodes: DataFrame, edges: DataFrame, numbers: Sequence[str], classes: Sequence[str], m: int = 20, seed: int = 42, relations: Sequence[str] = RELATIONS) -> DataFrame:
    """As change_frame, on all ties and about ``m`` keyed non-ties per tie, which weigh the inverse of their rate.

    Partners are drawn by rank among the numbered nodes, so no pair of nodes is built that is not drawn.
    """
    ids = numbered(nodes.select("person_id"), "person_id")
    n = ids.count()
    ties = edges.select("src", "dst").distinct()
    per_node = max(1, round(m * ties.count() / max(n, 1)))
    drawn = ids.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(per_node - 1)))).withColumn("place", F.floor(uniform(seed, "dyad", F.col("person_id"), F.col("k")) * n).cast("long"))
    drawn = drawn.select(F.col("person_id").alias("src"), "place").join(ids.withColumnRenamed("person_id", "dst"), "place").where("src <> dst").select("src", "dst").distinct()
    free = cut(drawn.join(ties, ["src", "dst"], "left_anti"))
    rate = free.count() / (n * (n - 1) - ties.count())
    pairs = ties.withColumn("weight", F.lit(1.0)).union(free.withColumn("weight", F.lit(1 / rate)))
    return _with_changes(pairs, nodes, edges, numbers, classes, relations)


def tie_frame(nodes: DataFrame, edges: DataFrame, numbers: Sequence[str], classes: Sequence[str], relations: Sequence[str] = RELATIONS) -> DataFrame:
    """The rows of change_frame that are a tie in some relation, in one pass: no other pair is built or drawn."""
    ties = edges.groupBy("src", "dst").agg(_mask(relations).alias("mask")).where("mask > 0")
    return _ends(ties, nodes, [*numbers, *classes]).select("src", "dst", F.array(*_change(numbers, classes)).alias("change"), "mask", F.lit(1.0).alias("weight"))


def _with_changes(pairs: DataFrame, nodes: DataFrame, edges: DataFrame, numbers: Sequence[str], classes: Sequence[str], relations: Sequence[str]) -> DataFrame:
    ties = edges.groupBy("src", "dst").agg(_mask(relations).alias("mask"))
    rows = cut(_ends(pairs.join(ties, ["src", "dst"], "left").withColumn("mask", F.coalesce("mask", F.lit(0))), nodes, [*numbers, *classes]))
    return rows.select("src", "dst", F.array(*_change(numbers, classes)).alias("change"), "mask", "weight")


def cell_frame(nodes: DataFrame, edges: DataFrame, numbers: Sequence[str], classes: Sequence[str], bins: int = 4, relations: Sequence[str] = RELATIONS) -> DataFrame:
    """As change_frame, on cells: numbers become the means of ``bins`` equal ranges of ranks, and pairs of cells carry the number of their pairs.

    Exact for the binned attributes; its size follows from the cells, not from the people.
    """
    cuts = nodes.agg(*[F.percentile_approx(a, [k / bins for k in range(1, bins)], 10_000).alias(a) for a in numbers]).first() if numbers else None
    binned = nodes.select("person_id", *numbers, *classes, *[sum(((F.col(a) > x).cast("int") for x in cuts[a]), F.lit(0)).alias(f"bin_{a}") for a in numbers])
    keys = [*[f"bin_{a}" for a in numbers], *classes]
    cells = binned.groupBy(*keys).agg(F.count("*").alias("people"), *[F.avg(a).alias(f"mean_{a}") for a in numbers]) if keys else binned.agg(F.count("*").alias("people"))
    means = [binned.groupBy(f"bin_{a}").agg(F.avg(a).alias(a)) for a in numbers]
    cells = cells.select(*keys, "people")
    for m, a in zip(means, numbers, strict=True):
        cells = cells.join(F.broadcast(m), f"bin_{a}")  # one row a bin
    cells = cut(cells.withColumn("person_id", F.xxhash64(*keys) if keys else F.lit(0).cast("long")).select("person_id", "people", *keys, *numbers))
    named = binned.select(F.col("person_id").alias("who"), (F.xxhash64(*keys) if keys else F.lit(0).cast("long")).alias("cell"))
    wide = edges.groupBy("src", "dst").agg(_mask(relations).alias("mask"))
    one, two = (named.select(F.col("who").alias(end), F.col("cell").alias(f"c_{end}")) for end in ("src", "dst"))
    ties = cut(wide.join(one, "src").join(two, "dst").groupBy("c_src", "c_dst", "mask").agg(F.count("*").alias("weight")))
    size = cells.select(F.col("person_id").alias("c_src"), F.col("people").alias("n_src")).crossJoin(cells.select(F.col("person_id").alias("c_dst"), F.col("people").alias("n_dst")))
    size = size.withColumn("pairs", F.col("n_src") * (F.col("n_dst") - (F.col("c_src") == F.col("c_dst")).cast("long")))
    tied = ties.groupBy("c_src", "c_dst").agg(F.sum("weight").alias("tied"))
    free = size.join(tied, ["c_src", "c_dst"], "left").select("c_src", "c_dst", F.lit(0).alias("mask"), (F.col("pairs") - F.coalesce("tied", F.lit(0))).alias("weight"))
    rows = ties.select("c_src", "c_dst", "mask", "weight").union(free.where("weight > 0"))
    rows = rows.select(F.col("c_src").alias("src"), F.col("c_dst").alias("dst"), "mask", F.col("weight").cast("double").alias("weight"))
    held = cut(_ends(rows, cells, [*numbers, *classes]))
    return held.select("src", "dst", F.array(*_change(numbers, classes)).alias("change"), "mask", "weight")


def dependent_change(pairs: DataFrame, edges: DataFrame) -> DataFrame:
    """relation, src, dst, mutual, ttriad of the given ordered ``pairs`` (relation, src, dst): what a tie there adds, the rest as observed.

    ttriad counts the people k that make the tie the closing, the first or the second
    leg of a transitive triple. Only paths along the given pairs are followed.
    """
    e = edges.select("relation", F.col("src").alias("x"), F.col("dst").alias("y"))
    back = e.select("relation", F.col("x").alias("dst"), F.col("y").alias("src"), F.lit(1).alias("mutual"))

    def legs(first: tuple[str, str], second: tuple[str, str]) -> DataFrame:
        """Pairs with a k tied to src by the first and to dst by the second rule (columns of edges that hold the person and k)."""
        one = e.select("relation", F.col(first[0]).alias("src"), F.col(first[1]).alias("k"))
        two = e.select("relation", F.col(second[0]).alias("dst"), F.col(second[1]).alias("k"))
        return pairs.join(one, ["relation", "src"]).join(two, ["relation", "dst", "k"]).where("k <> src AND k <> dst").select("relation", "src", "dst")

    found = legs(("x", "y"), ("y", "x")).union(legs(("x", "y"), ("x", "y"))).union(legs(("y", "x"), ("y", "x")))
    triads = found.groupBy("relation", "src", "dst").agg(F.count("*").alias("ttriad"))
    rows = pairs.join(back, ["relation", "src", "dst"], "left").join(triads, ["relation", "src", "dst"], "left")
    return rows.select("relation", "src", "dst", F.coalesce("mutual", F.lit(0)).cast("long").alias("mutual"), F.coalesce("ttriad", F.lit(0)).cast("long").alias("ttriad"))


def log_weight(stats: DataFrame, coefficients: DataFrame) -> DataFrame:
    """relation, log_weight: the weighted sum of (relation, term, value) by (relation, term, estimate), the log of a graph's probability but for its norm."""
    rows = stats.join(coefficients.select("relation", "term", "estimate"), ["relation", "term"])
    return rows.groupBy("relation").agg(F.sum(F.col("value") * F.col("estimate")).alias("log_weight"))


def _mask(relations: Sequence[str]):
    return reduce(lambda x, y: x.bitwiseOR(y), [F.when(F.max(F.col("relation") == r), F.lit(1 << k)).otherwise(F.lit(0)) for k, r in enumerate(relations)])


def fit(frame: DataFrame, terms: Sequence[str], relations: Sequence[str] = RELATIONS, max_iter: int = 25, tol: float = 1e-8, ridge: float = 1e-8, counts: bool = False) -> pd.DataFrame:
    """relation, term, estimate, se, z, p, stars, twice_se, converged, passes.

    Each Newton pass is one scan of the pairs: tasks sum gradients and information
    of all relations, sums of fixed size meet, and a small solve follows. A step
    that lowers the likelihood is halved; terms without information are dropped.
    Weighted pairs give sandwich errors, unless the weights are ``counts`` of pairs.
    Frames of more than START pairs start from the estimate on a sixteenth of them (by
    hash), which saves scans and does not change where they end.
    """
    r, p = len(relations), len(terms)
    whole, frame = frame, frame.select("change", "mask", "weight")
    stats = frame.select(*[F.col("change")[k].alias(f"c{k}") for k in range(p)]).agg(*[F.avg(f"c{k}").alias(f"m{k}") for k in range(p)], *[F.stddev_pop(f"c{k}").alias(f"s{k}") for k in range(p)]).first()
    mean = np.array([0.0 if k == 0 else stats[f"m{k}"] for k in range(p)])
    scale = np.array([1.0 if k == 0 or not stats[f"s{k}"] else stats[f"s{k}"] for k in range(p)])
    info_at, last = slice(p, p + p * p), p + p * p

    def sums(theta: np.ndarray, open_: Sequence[int], meat: bool = False) -> np.ndarray:
        """A row a relation (zero but for ``open_`` ones): gradient, information (``meat``: squared scores in its place), likelihood."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = np.zeros((r, last + 1))
            for b in batches:
                x = (b.column(0).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1) - mean) / scale
                mask, weight = b.column(1).to_numpy(), b.column(2).to_numpy()
                eta = np.clip(x @ theta.T, -30, 30)
                q = 1 / (1 + np.exp(-eta))
                for k in open_:
                    tie = (mask >> k & 1).astype(float)
                    w = weight
                    res = w * (tie - q[:, k])
                    total[k, :p] += x.T @ res
                    total[k, info_at] += ((x * (res * res if meat else w * q[:, k] * (1 - q[:, k]))[:, None]).T @ x).ravel()
                    total[k, last] += (w * (tie * eta[:, k] - np.logaddexp(0, eta[:, k]))).sum()
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(r, dtype=np.int32)), pa.array(list(total))], names=["k", "v"])

        rows = frame.mapInArrow(run, "k int, v array<double>")
        got = rows.select("k", F.posexplode("v").alias("at", "x")).groupBy("k", "at").agg(F.sum("x").alias("x")).toPandas()
        out = np.zeros((r, last + 1))
        out[got["k"], got["at"]] = got["x"]
        return out

    theta = np.zeros((r, p))
    if {"src", "dst"} <= set(whole.columns) and whole.count() > START:
        first = fit(cut(whole.where(F.pmod(F.xxhash64("src", "dst"), F.lit(16)) == 0)), terms, relations, max_iter, 1e-4, ridge, True)
        # from the original to the standardised scale
        given = first["estimate"].to_numpy().reshape(r, p)
        theta = given * scale
        theta[:, 0] = given @ np.r_[1.0, mean[1:]]
    now = sums(theta, range(r))
    passes, done = np.zeros(r, int), np.zeros(r, bool)
    step = np.zeros((r, p))
    for _ in range(max_iter):
        for k in np.flatnonzero(~done):
            info = now[k, info_at].reshape(p, p)
            step[k] = np.linalg.lstsq(info + ridge * np.eye(p), now[k, :p], rcond=1e-12)[0]
        trial = theta + np.where(done[:, None], 0, step)
        left = np.flatnonzero(~done).tolist()
        new = np.where(done[:, None], now, sums(trial, left))
        for _ in range(8):
            worse = (new[:, -1] < now[:, -1] - 1e-9 * np.abs(now[:, -1])) & ~done
            if not worse.any():
                break
            step[worse] /= 2
            trial[worse] = theta[worse] + step[worse]
            new = np.where(done[:, None], now, sums(trial, left))
        passes[~done] += 1
        theta, now = trial, new
        done |= np.abs(step).max(1) < tol
        if done.all():
            break
    squares, rows = now if counts else sums(theta, range(r), meat=True), []
    for k, name in enumerate(relations):
        info, meat = now[k, info_at].reshape(p, p), squares[k, info_at].reshape(p, p)
        inverse = np.linalg.pinv(info)
        cov = inverse @ meat @ inverse if not counts and not np.allclose(info, meat, rtol=0.5) else inverse
        back = np.diag(1 / scale)
        back[0, 1:] = -(mean / scale)[1:]
        est, var = back @ theta[k], np.diag(back @ cov @ back.T)
        for t, e, v in zip(terms, est, var, strict=True):
            se = float(np.sqrt(max(v, 0)))
            z = e / se if se > 0 else float("nan")
            pv = normal_two_sided(z) if se > 0 else float("nan")
            mark = max((m for m, c in TABLE3.items() if pv < c), key=len, default="")
            rows.append((name, t, float(e), se, float(z), pv, mark, bool(abs(e) > 2 * se), bool(done[k]), int(passes[k])))
    return pd.DataFrame(rows, columns=["relation", "term", "estimate", "se", "z", "p", "stars", "twice_se", "converged", "passes"])


def tie_probability(change: DataFrame, coefficients: Sequence[float]) -> DataFrame:
    """Adds probability = logistic of the weighted change."""
    weights = F.array(*[F.lit(float(c)) for c in coefficients])
    eta = F.aggregate(F.zip_with("change", weights, lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)
    return change.withColumn("probability", 1 / (1 + F.exp(-eta)))


def report(summary: DataFrame, relations: Sequence[str] = RELATIONS, scale: float = 1000.0, only_significant: bool = True) -> DataFrame:
    """Terms by relations, estimates times ``scale`` with stars; empty where insignificant."""
    rows = summary.where("stars <> ''") if only_significant else summary
    cell = F.concat(F.format_number(F.col("estimate") * scale, 3), F.col("stars"))
    return rows.groupBy("term").pivot("relation", list(relations)).agg(F.first(cell))


#: Terms that simulations know, in this order.
SIMULATED = ("edges", "mutual", "ttriad")


class _Graph:
    """A directed graph with the changes of SIMULATED terms under one toggle."""

    def __init__(self, n: int, src: np.ndarray, dst: np.ndarray) -> None:
        self.n = n
        self.out: list[set[int]] = [set() for _ in range(n)]
        self.into: list[set[int]] = [set() for _ in range(n)]
        self.ties: list[tuple[int, int]] = []
        self.place: dict[tuple[int, int], int] = {}
        for i, j in zip(src.tolist(), dst.tolist(), strict=True):
            if (i, j) not in self.place:
                self._put(i, j)

    def _put(self, i: int, j: int) -> None:
        self.place[i, j] = len(self.ties)
        self.ties.append((i, j))
        self.out[i].add(j)
        self.into[j].add(i)

    def _take(self, i: int, j: int) -> None:
        at, last = self.place.pop((i, j)), self.ties.pop()
        if last != (i, j):
            self.ties[at] = last
            self.place[last] = at
        self.out[i].discard(j)
        self.into[j].discard(i)

    def change(self, i: int, j: int) -> tuple[int, int, int]:
        a, b, c, d = self.out[i], self.into[j], self.out[j], self.into[i]
        skip = (i, j)
        triads = sum(1 for k in a & b if k not in skip) + sum(1 for k in a & c if k not in skip) + sum(1 for k in d & b if k not in skip)
        return 1, int(i in c), triads

    def walk(self, weights: np.ndarray, steps: int, draw: np.random.Generator, value: np.ndarray) -> np.ndarray:
        """Metropolis steps: half propose an existing tie, half any pair, with the ratio of these proposals; ``value`` follows the statistics."""
        w0, w1, w2 = weights.tolist()
        pairs = self.n * (self.n - 1)
        coin, tie, one, two, take = draw.random(steps), draw.random(steps), draw.integers(0, self.n, steps).tolist(), draw.integers(0, self.n - 1, steps).tolist(), np.log(draw.random(steps)).tolist()
        pick, tie = (coin < 0.5).tolist(), tie.tolist()
        v0, v1, v2 = value.tolist()
        for t in range(steps):
            e = len(self.ties)
            if pick[t] and e:
                i, j = self.ties[int(tie[t] * e)]
            else:
                i, j = one[t], two[t]
                j += j >= i
            c0, c1, c2 = self.change(i, j)
            gain = w0 * c0 + w1 * c1 + w2 * c2
            if (i, j) in self.place:  # chances to propose this tie, and to propose it back once it is gone
                there, back = (0.5 / e + 0.5 / pairs), (0.5 / pairs if e > 1 else 1 / pairs)
                if take[t] < -gain + np.log(back / there):
                    self._take(i, j)
                    v0, v1, v2 = v0 - c0, v1 - c1, v2 - c2
            else:
                there, back = (0.5 / pairs if e else 1 / pairs), (0.5 / (e + 1) + 0.5 / pairs)
                if take[t] < gain + np.log(back / there):
                    self._put(i, j)
                    v0, v1, v2 = v0 + c0, v1 + c1, v2 + c2
        return np.array([v0, v1, v2], float)


def _observed(graph: _Graph) -> np.ndarray:
    mutual = sum(1 for i, j in graph.ties if i < j and i in graph.out[j])
    return np.array([len(graph.ties), mutual, sum(len(graph.out[i] & graph.into[j]) for i, j in graph.ties)], float)


def simulated_fit(nodes: DataFrame, edges: DataFrame, terms: Sequence[str] = SIMULATED, draws: int = 60, rounds: int = 12, seed: int = 42, max_ties: int = 200_000) -> DataFrame:
    """relation, term, estimate, se, observed, mean, sd, converged, degenerate: weights by simulation.

    Each round walks from the observed graph under the current weights and moves them by
    (observed - mean) over the simulated covariance, in steps of at most one half; it ends when
    all means lie within 0.1 standard deviations. ``mean`` and ``sd`` are of the last round:
    they are the fit of the estimated model itself. A relation is one task, so relations of
    more than ``max_ties`` ties come back with null estimates.
    """
    n = nodes.count()
    place = numbered(nodes.select("person_id"), "person_id")
    rows = edges.select("relation", "src", "dst").join(place.select(F.col("person_id").alias("src"), F.col("place").alias("i")), "src").join(place.select(F.col("person_id").alias("dst"), F.col("place").alias("j")), "dst")
    counted = edges.groupBy("relation").agg(F.count("*").alias("ties"))
    small = counted.where(F.col("ties") <= max_ties).select("relation")
    use = [SIMULATED.index(t) for t in terms]

    def run(key: tuple, table: pd.DataFrame) -> pd.DataFrame:
        import zlib

        draw = np.random.default_rng([seed, zlib.crc32(key[0].encode())])
        src, dst = table["i"].to_numpy(), table["j"].to_numpy()
        start = _observed(_Graph(n, src, dst))
        density = start[0] / (n * (n - 1))
        weights = np.zeros(3)
        weights[0] = np.log(density / (1 - density)) if 0 < density < 1 else 0.0
        seen, done, odd = np.zeros((draws, 3)), False, False
        for _ in range(rounds):
            graph, value = _Graph(n, src, dst), start.copy()
            size = int(start[0])
            value = graph.walk(weights, max(20 * size, 10_000), draw, value)
            for k in range(draws):
                value = graph.walk(weights, max(size, 1_000), draw, value)
                seen[k] = value
            mean, sd = seen.mean(0), seen.std(0, ddof=1)
            odd = not 0.2 <= mean[0] / max(start[0], 1) <= 5
            gap = (start - mean)[use]
            done = bool((np.abs(gap) < 0.1 * np.maximum(sd[use], 1e-9)).all())
            cov = np.atleast_2d(np.cov(seen[:, use].T)) + 1e-6 * np.eye(len(use))
            if done:
                break
            step = np.linalg.lstsq(cov, gap, rcond=None)[0]
            weights[use] += step * min(1.0, 0.5 / max(np.abs(step).max(), 1e-12))
        se = np.sqrt(np.maximum(np.diag(np.linalg.pinv(cov)), 0))
        at = {k: p for p, k in enumerate(use)}
        return pd.DataFrame([(key[0], SIMULATED[k], weights[k] if k in at else 0.0, se[at[k]] if k in at else None, start[k], mean[k], sd[k], done, odd) for k in range(3)], columns=names)

    names = ["relation", "term", "estimate", "se", "observed", "mean", "sd", "converged", "degenerate"]
    schema = "relation string, term string, estimate double, se double, observed double, mean double, sd double, converged boolean, degenerate boolean"
    fitted = rows.join(F.broadcast(small), "relation").select("relation", "i", "j").groupBy("relation").applyInPandas(run, schema)
    large = counted.where(F.col("ties") > max_ties).select("relation", F.explode(F.array(*map(F.lit, SIMULATED))).alias("term"), *[F.lit(None).cast(k).alias(x) for x, k in (("estimate", "double"), ("se", "double"), ("observed", "double"), ("mean", "double"), ("sd", "double"))], F.lit(False).alias("converged"), F.lit(False).alias("degenerate"))
    return fitted.union(large)


def goodness_of_fit(nodes: DataFrame, edges: DataFrame, draws: int = 50, seed: int = 42) -> DataFrame:
    """relation, term, observed, mean, sd, z: reciprocity and triads against random graphs of equal size and number of ties.

    Each (relation, draw) is a task of its own, whose memory follows the ties of that relation.
    """
    n = nodes.count()
    ties = edges.groupBy("relation").agg(F.count("*").alias("ties"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for name, m, draw in zip(b["relation"], b["ties"], b["draw"], strict=True):
                import zlib

                r = np.random.default_rng([seed, zlib.crc32(name.encode()), int(draw)])
                flat = np.zeros(0, np.int64)
                while len(flat) < m:  # distinct pairs, without a table of all of them
                    flat = np.unique(np.r_[flat, r.integers(0, n * (n - 1), int(1.1 * (m - len(flat))) + 8)])
                flat = r.permutation(flat)[: int(m)]
                src, dst = flat // (n - 1), flat % (n - 1)
                dst = dst + (dst >= src)
                code = np.sort(src * n + dst)
                has = lambda c: code[np.minimum(np.searchsorted(code, c), len(code) - 1)] == c
                mutual = has(dst * n + src).sum() / 2
                order = np.argsort(src, kind="stable")
                s, d = src[order], dst[order]
                first = np.searchsorted(s, np.arange(n + 1))
                size = first[dst + 1] - first[dst]
                i, at = np.repeat(src, size), np.concatenate([np.arange(first[x], first[x + 1]) for x in dst]) if size.sum() else np.zeros(0, int)
                k = d[at]
                triads = (has(i * n + k) & (i != k)).sum() if len(k) else 0
                out += [(name, "mutual", float(mutual)), (name, "ttriad", float(triads))]
            yield pd.DataFrame(out, columns=["relation", "term", "value"])

    jobs = ties.withColumn("draw", F.explode(F.sequence(F.lit(0), F.lit(draws - 1)))).repartition("relation", "draw")
    drawn = jobs.mapInPandas(run, "relation string, term string, value double").groupBy("relation", "term").agg(F.avg("value").alias("mean"), F.stddev("value").alias("sd"))
    seen = dependent_statistics(edges).withColumnRenamed("value", "observed")
    return drawn.join(seen, ["relation", "term"], "left").select("relation", "term", F.coalesce("observed", F.lit(0.0)).alias("observed"), "mean", "sd", ((F.coalesce("observed", F.lit(0.0)) - F.col("mean")) / F.when(F.col("sd") > 0, F.col("sd"))).alias("z"))
