"""Directed nomination networks, all relations in one edge list (relation, src, dst)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.shared import cut

RELATIONS = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW", "F", "O", "P", "A", "N", "R")


def known_buyers(orders: DataFrame, nodes: DataFrame) -> DataFrame:
    """``orders`` with o_known: whether the buyer is one of the cohort. Both sides grow with the data, so neither is broadcast."""
    known = nodes.select(F.col("person_id").alias("o_custkey"), F.lit(True).alias("o_known")).distinct()
    return orders.join(known.hint("merge"), "o_custkey", "left")


def handoff_pairs(orders: DataFrame | None, lineitem: DataFrame) -> DataFrame:
    """relation, src, dst: within a part and a tag of the line, each buyer names the buyer before.

    ``orders`` None: the lines carry their order's columns. With ``o_known`` only buyers of the cohort are named.
    """
    rows = lineitem
    if orders is not None:
        lines = lineitem.select("l_orderkey", "l_partkey", "l_linenumber", "l_returnflag")
        own = ["o_known"] if "o_known" in orders.columns else []
        heads = orders.select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority", "o_orderstatus", *own)
        rows = lines.join(heads, F.col("l_orderkey") == F.col("o_orderkey"))
    named = F.when(F.col("o_known"), F.col("o_custkey")) if "o_known" in rows.columns else F.col("o_custkey")
    tagged = rows.select("l_partkey", "o_custkey", named.alias("named"), "o_orderdate", "l_orderkey", "l_linenumber", F.explode(F.array("o_orderpriority", "o_orderstatus", "l_returnflag")).alias("relation"))
    before = F.lag("named").over(Window.partitionBy("l_partkey", "relation").orderBy("o_orderdate", "l_orderkey", "l_linenumber"))
    return tagged.select("relation", F.col("o_custkey").alias("src"), before.alias("dst")).where("dst IS NOT NULL")


def nominations(pairs: DataFrame, nodes: DataFrame | None = None, k_lo: int = 5, k_hi: int = 8, restrict_to_cohort: bool = True) -> DataFrame:
    """relation, src, dst, weight, position: repeats counted, self dropped, k_lo + src % (k_hi - k_lo + 1) nominees kept.

    The fixed bound k_hi comes first, so that Spark limits groups before the exchange.
    """
    kept = pairs.where("src <> dst")
    if restrict_to_cohort and nodes is not None:
        kept = kept.join(nodes.select(F.col("person_id").alias("dst")), "dst", "left_semi")
    counted = kept.groupBy("relation", "src", "dst").agg(F.count("*").alias("weight"))
    order = Window.partitionBy("relation", "src").orderBy(F.desc("weight"), (F.col("dst") * 7919 + F.col("src") * 104729) % 1000003, "dst")
    ranked = counted.withColumn("position", F.row_number().over(order)).where(F.col("position") <= k_hi)
    return ranked.where(F.col("position") <= k_lo + F.col("src") % (k_hi - k_lo + 1)).select("relation", "src", "dst", "weight", "position")


def outsiders(pairs: DataFrame, nodes: DataFrame) -> DataFrame:
    """relation, named, outside: nominations in all and those of people outside the cohort."""
    known = nodes.select(F.col("person_id").alias("dst"), F.lit(1).alias("inside"))
    rows = pairs.where("src <> dst").join(known, "dst", "left")
    return rows.groupBy("relation").agg(F.count("*").alias("named"), F.count(F.when(F.col("inside").isNull(), 1)).alias("outside"))


def nearest(vectors: DataFrame, slices: int = 11, width: int = 5, k_lo: int = 5, k_hi: int = 8, block: int = 2000) -> DataFrame:
    """relation v1.. : each vector names those nearest in a slice of its elements (squared gaps to 9 digits, ties to the smaller id).

    Exact, in blocks of about ``block`` vectors that all meet: every pair is computed once for
    all slices, each pair of blocks gives its ``k_hi`` nearest, and lists are merged. Vectors
    that are null, shorter than the slices or hold nulls take no part.
    """
    whole = vectors.select(F.col("vec_id").cast("long").alias("id"), F.slice("embedding", 1, slices * width).cast("array<double>").alias("v"))
    whole = cut(whole.where((F.size("v") == slices * width) & ~F.exists("v", lambda x: x.isNull())))
    blocks = 1 + whole.count() // block
    own = whole.withColumn("own", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))

    def met(left: pa.Table, right: pa.Table) -> pa.Table:
        src, dst = (t.column("id").to_numpy() for t in (left, right))
        x, y = (t.column("v").combine_chunks().flatten().to_numpy().reshape(len(t), slices, width) for t in (left, right))
        order = np.argsort(dst, kind="stable")
        dst, y = dst[order], y[order]
        found = []
        for k, i in enumerate(src.tolist() if len(dst) else []):
            gap = np.zeros((len(dst), slices))
            for e in range(width):
                gap += (x[k, :, e] - y[:, :, e]) ** 2
            gap = np.round(gap, 9)
            gap[dst == i] = np.inf
            most = min(k_hi, len(dst))
            edge = np.partition(gap, most - 1, axis=0)[most - 1]
            for s in range(slices):
                at = np.flatnonzero(gap[:, s] <= edge[s])
                at = at[np.argsort(gap[at, s], kind="stable")][:most]
                at = at[np.isfinite(gap[at, s])]
                found.append((np.full(len(at), s), np.full(len(at), i), dst[at], gap[at, s]))
        columns = [np.concatenate(c) for c in zip(*found, strict=True)] if found else [np.zeros(0, np.int64)] * 3 + [np.zeros(0)]
        return pa.table(dict(zip(("slice", "src", "dst", "gap"), map(pa.array, columns), strict=True)))

    one = own.withColumn("other", other).groupBy("own", "other")
    two = own.withColumnRenamed("own", "other").withColumn("own", other).groupBy("own", "other")
    rows = one.cogroup(two).applyInArrow(met, "slice long, src long, dst long, gap double")
    place = F.row_number().over(Window.partitionBy("slice", "src").orderBy("gap", "dst"))
    ranked = rows.withColumn("position", place).where(F.col("position") <= k_lo + F.col("src") % (k_hi - k_lo + 1))
    return ranked.select(F.concat(F.lit("v"), (F.col("slice") + 1).cast("string")).alias("relation"), "src", "dst", "position")


def degree(nodes: DataFrame, edges: DataFrame, side: str = "in", relations: tuple[str, ...] = RELATIONS) -> DataFrame:
    """relation, person_id, degree: zero where nobody names (or is named by) a person."""
    end = "dst" if side == "in" else "src"
    counted = edges.groupBy("relation", F.col(end).alias("person_id")).agg(F.count("*").alias("degree"))
    all_ = nodes.select("person_id").withColumn("relation", F.explode(F.array(*map(F.lit, relations))))
    return all_.join(counted, ["relation", "person_id"], "left").select("relation", "person_id", F.coalesce("degree", F.lit(0)).cast("long").alias("degree"))


def degree_summary(degrees: DataFrame, lo: int = 2, hi: int = 6) -> DataFrame:
    """relation, mean_degree, mode_degree (the smallest of the commonest), share_mid (within lo..hi), max_degree, skew."""
    counts = degrees.groupBy("relation", "degree").agg(F.count("*").alias("n"))
    mode = counts.groupBy("relation").agg(F.max(F.struct("n", (-F.col("degree")).alias("d"))).alias("m")).select("relation", (-F.col("m.d")).alias("mode_degree"))
    rows = degrees.groupBy("relation").agg(
        F.avg("degree").alias("mean_degree"), F.avg(F.col("degree").between(lo, hi).cast("double")).alias("share_mid"), F.max("degree").alias("max_degree"), F.skewness("degree").alias("skew")
    )
    return rows.join(mode, "relation")


def central(degrees: DataFrame, k: int) -> DataFrame:
    """The k people most named in each relation."""
    place = F.row_number().over(Window.partitionBy("relation").orderBy(F.desc("degree"), "person_id"))
    return degrees.withColumn("place", place).where(F.col("place") <= k)


def mutual_ties(edges: DataFrame) -> DataFrame:
    """relation, mutual: pairs that name each other."""
    back = edges.select("relation", F.col("src").alias("dst"), F.col("dst").alias("src"))
    return edges.where("src < dst").select("relation", "src", "dst").join(back, ["relation", "src", "dst"]).groupBy("relation").agg(F.count("*").alias("mutual"))


def transitive_triads(edges: DataFrame) -> DataFrame:
    """relation, triads: i to j, j to k and i to k. At most k_hi squared paths a node, so linear in edges."""
    one = edges.select("relation", F.col("src").alias("i"), F.col("dst").alias("j"))
    two = edges.select("relation", F.col("src").alias("j"), F.col("dst").alias("k"))
    three = edges.select("relation", F.col("src").alias("i"), F.col("dst").alias("k"))
    return one.join(two, ["relation", "j"]).where("i <> k").join(three, ["relation", "i", "k"]).groupBy("relation").agg(F.count("*").alias("triads"))


def structure(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """relation, nodes, edges, density, mutual, triads."""
    n = nodes.agg(F.count("*").alias("nodes"))
    rows = edges.groupBy("relation").agg(F.count("*").alias("edges")).crossJoin(F.broadcast(n))
    rows = rows.join(mutual_ties(edges), "relation", "left").join(transitive_triads(edges), "relation", "left")
    return rows.select(
        "relation", "nodes", "edges", (F.col("edges") / (F.col("nodes") * (F.col("nodes") - 1))).alias("density"),
        F.coalesce("mutual", F.lit(0)).alias("mutual"), F.coalesce("triads", F.lit(0)).alias("triads"),
    )
