"""PageRank of all relations at once."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import cut

#: Edges of a relation, and nodes, up to which a relation's whole graph goes to one task: 12 bytes an edge, packed and numbered.
LOCAL_EDGES, LOCAL_NODES = 1 << 23, 1 << 21
#: Edges packed into one row, and added up at once in a pass.
PACK, STEP = 1 << 17, 1 << 20


def pagerank(
    nodes: DataFrame, edges: DataFrame, d: float = 0.85, tol: float = 1e-6, max_iter: int = 100, iterations: int | None = None,
    tol_mode: str = "absolute", dangling: str = "drop", engine: str = "auto", cut_every: int = 5,
) -> DataFrame:
    """relation, person_id, rank, passes.

    ``iterations`` fixes the number of passes; otherwise each relation stops when
    its largest change falls below ``tol`` (``per_node``: tol * 490 / N). Nodes
    without out-links give nothing (``drop``) or share their rank among all
    (``redistribute``). ``engine`` local, join or auto: both give the same numbers.
    """
    limit = iterations if iterations is not None else max_iter
    if engine == "auto":
        most = edges.groupBy("relation").count().agg(F.max("count").alias("n")).first()["n"] or 0
        engine = "local" if most <= LOCAL_EDGES and nodes.count() <= LOCAL_NODES else "join"
    if engine == "local":
        return _local(nodes, edges, d, tol, limit, iterations is not None, tol_mode, dangling)
    return _joined(nodes, edges, d, tol, limit, iterations is not None, tol_mode, dangling, cut_every)


def _packed(rows: DataFrame, names: list[str], whole: bool) -> DataFrame:
    """k (a relation's place among ``names``), src, dst: ends of edges as bytes, PACK edges a row at most; ``whole``: rows are nodes (one column), which go to every relation, dst null."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
        size: dict[int, int] = {}

        def flush(k: int) -> pa.RecordBatch:
            src, dst = (np.concatenate(x).tobytes() for x in zip(*held.pop(k), strict=True))
            size.pop(k)
            keys = range(len(names)) if whole else [k]
            return pa.RecordBatch.from_arrays([pa.array(keys, pa.int32()), pa.array([src] * len(keys), pa.binary()), pa.array([None if whole else dst] * len(keys), pa.binary())], names=["k", "src", "dst"])

        for b in batches:
            cols = [b.column(c).to_numpy(zero_copy_only=False) for c in range(b.num_columns)]
            key = np.zeros(b.num_rows, np.int32) if whole else cols[0]
            for k in np.unique(key).tolist():
                own = key == k
                held.setdefault(k, []).append((cols[-2 + whole][own], cols[-1][own]))
                size[k] = size.get(k, 0) + int(own.sum())
                if size[k] >= PACK:
                    yield flush(k)
        for k in list(held):
            yield flush(k)

    return rows.mapInArrow(run, "k int, src binary, dst binary")


def _local(nodes: DataFrame, edges: DataFrame, d: float, tol: float, limit: int, fixed: bool, tol_mode: str, dangling: str) -> DataFrame:
    """Each relation in one task; edges and nodes reach it packed, and one row a relation reaches the driver."""
    names = sorted(r["relation"] for r in edges.select("relation").distinct().collect())
    place = F.create_map(*[F.lit(x) for k, r in enumerate(names) for x in (r, k)]) if names else F.create_map(F.lit(""), F.lit(0))
    ends = [F.col(c).cast("long").alias(c) for c in ("src", "dst")]
    rows = _packed(edges.select(place[F.col("relation")].alias("k"), *ends), names, False).union(_packed(nodes.select(F.col("person_id").cast("long")), names, True))

    def run(table: pa.Table) -> pa.Table:
        key, given, named = table.column("k")[0].as_py(), table.column("src"), table.column("dst")
        ids = np.sort(np.concatenate([np.frombuffer(x.as_buffer(), np.int64) for x, y in zip(given, named, strict=True) if not y.is_valid] or [np.zeros(0, np.int64)]))
        n, at = len(ids), 0
        m = sum(len(y.as_buffer()) // 8 for y in named if y.is_valid)
        src, dst = np.empty(m, np.int32), np.empty(m, np.int32)
        for x, y in zip(given, named, strict=True):
            if y.is_valid:
                a, z = (np.searchsorted(ids, np.frombuffer(e.as_buffer(), np.int64)) for e in (x, y))
                src[at : at + len(a)], dst[at : at + len(a)] = a, z
                at += len(a)
        out = np.bincount(src, minlength=n)
        rank, passes = np.full(n, 1 / n), 0
        stop = tol * 490 / n if tol_mode == "per_node" else tol
        while passes < limit:
            got = np.zeros(n)
            for lo in range(0, m, STEP):
                part = src[lo : lo + STEP]
                got += np.bincount(dst[lo : lo + STEP], rank[part] / out[part], n)
            new = (1 - d) / n + d * got
            if dangling == "redistribute":
                new += d * rank[out == 0].sum() / n
            passes += 1
            change = np.abs(new - rank).max()
            rank = new
            if not fixed and change < stop:
                break
        return pa.table({"relation": pa.array([names[key]] * n, pa.string()), "person_id": ids, "rank": rank, "passes": pa.array(np.full(n, passes, np.int32))})

    return rows.groupBy("k").applyInArrow(run, "relation string, person_id long, rank double, passes int")


def trace(nodes: DataFrame, edges: DataFrame, d: float = 0.85, tol: float = 1e-6, max_iter: int = 100, tol_mode: str = "absolute", dangling: str = "drop") -> DataFrame:
    """relation, pass, change, total: the largest change and the total rank of each pass, by passes as joins.

    One row a relation and pass reaches the driver.
    """
    rows: list[tuple] = []
    _joined(nodes, edges, d, tol, max_iter, False, tol_mode, dangling, 1, rows)
    return nodes.sparkSession.createDataFrame(sorted(rows), "relation string, pass int, change double, total double")


def _joined(nodes: DataFrame, edges: DataFrame, d: float, tol: float, limit: int, fixed: bool, tol_mode: str, dangling: str, cut_every: int, seen: list[tuple] | None = None) -> DataFrame:
    """Passes as join and sum; one row a relation reaches the driver each pass, finished relations leave."""
    n = nodes.count()
    stop = tol * 490 / n if tol_mode == "per_node" else tol
    out = edges.groupBy("relation", "src").agg(F.count("*").alias("out"))
    links = cut(edges.select("relation", "src", "dst").join(out, ["relation", "src"]))
    active = [r["relation"] for r in edges.select("relation").distinct().collect()]
    ranks = nodes.select("person_id").withColumn("relation", F.explode(F.array(*map(F.lit, active)))).select("relation", "person_id", F.lit(1 / n).alias("rank"))
    done: list[DataFrame] = []
    for k in range(1, limit + 1):
        given = links.where(F.col("relation").isin(active)).join(ranks.withColumnRenamed("person_id", "src"), ["relation", "src"])
        got = given.groupBy("relation", F.col("dst").alias("person_id")).agg(F.sum(F.col("rank") / F.col("out")).alias("got"))
        old = ranks.withColumnRenamed("rank", "old")
        base = F.lit((1 - d) / n)
        new = old.join(got, ["relation", "person_id"], "left")
        if dangling == "redistribute":
            idle = old.join(out.withColumnRenamed("src", "person_id"), ["relation", "person_id"], "left_anti").groupBy("relation").agg(F.sum("old").alias("idle"))
            new = new.join(F.broadcast(idle), "relation", "left")
            base = base + F.lit(d / n) * F.coalesce("idle", F.lit(0.0))
        new = new.select("relation", "person_id", (base + F.lit(d) * F.coalesce("got", F.lit(0.0))).alias("rank"), "old")
        if not fixed or k % cut_every == 0 or k == limit:
            new = cut(new)
        ranks = new.drop("old")
        if not fixed:
            moved = new.groupBy("relation").agg(F.max(F.abs(F.col("rank") - F.col("old"))).alias("c"), F.sum("rank").alias("total")).collect()
            change = {r["relation"]: r["c"] for r in moved}
            if seen is not None:
                seen += [(r["relation"], k, r["c"], r["total"]) for r in moved]
            over = [r for r in active if change[r] < stop]
            if over:
                done.append(ranks.where(F.col("relation").isin(over)).withColumn("passes", F.lit(k)))
                active = [r for r in active if r not in over]
                ranks = ranks.where(F.col("relation").isin(active))
            if not active:
                break
    if active:
        done.append(ranks.withColumn("passes", F.lit(limit)))
    result = done[0]
    for other in done[1:]:
        result = result.unionByName(other)
    return result
