"""Approximate nearest neighbours by cross-polytope hashing with several probes.

A unit vector is turned by a pseudo-rotation (three rounds of random signs and a
fast Hadamard transform) and hashed to the nearest signed axis; a table joins
``hashes`` such values to one bucket (HASHES at every number of rows). Each vector is stored in one bucket of every
table; a query looks into the ``probes`` buckets of each table that lose least.
Buckets are dealt over slots of a table. Vectors and queries meet by slot, a query once
with all its probes there; each slot gives its nearest ``k`` of every query by exact
distances on the original vectors, and the lists are merged.

Slots of more than SLOT_ROWS rows or QUERY_ROWS queries (hot buckets, equal vectors) are
split into shares of both, all of which meet, so no group grows and none is cut.
Vectors that are null, zero, of another length than asked for, or hold null or
non-finite components take no part. Rows of one id count once, by the nearest; a
query's own id is no candidate. Ties go to the smaller id. A query whose probed
buckets hold fewer than ``k`` candidates is compared with all rows, in blocks, so
only a table of fewer candidates than ``k`` gives fewer rows; an empty one gives none.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .storage import cut
from .words import mix

TABLES = 32
HASHES = 2
#: Probes of a table of one hash; with more, the same share of its buckets.
PROBES = 1.5
#: Rows and queries that meet in one group, about.
SLOT_ROWS, QUERY_ROWS = 20_000, 5_000
#: Rows of a block where all rows are compared.
BUCKET_ROWS = 4_000
K = 10
SEED = 11


def hadamard(x: np.ndarray) -> np.ndarray:
    """Orthonormal fast Hadamard transform of the rows; their length is a power of two."""
    n, h = x.shape[1], 1
    while h < n:
        y = x.reshape(len(x), n // (2 * h), 2, h)
        x = np.stack([y[:, :, 0] + y[:, :, 1], y[:, :, 0] - y[:, :, 1]], 2).reshape(len(x), n)
        h *= 2
    return x / math.sqrt(n)


class CrossPolytope:
    """The hash family: ``tables`` x ``hashes`` pseudo-rotations, all from one seed."""

    def __init__(self, dim: int, tables: int = TABLES, hashes: int = HASHES, probes: int | None = None, seed: int = SEED) -> None:
        self.width = 1 << max(1, (dim - 1).bit_length())
        self.dim, self.tables, self.hashes = dim, tables, hashes
        self.probes = math.ceil(PROBES * self.width ** (hashes - 1)) if probes is None else probes
        self.signs = np.random.default_rng(seed).choice([-1.0, 1.0], (tables, hashes, 3, self.width))

    def turned(self, unit: np.ndarray, table: int, k: int) -> np.ndarray:
        x = np.zeros((len(unit), self.width))
        x[:, : self.dim] = unit
        for signs in self.signs[table, k]:
            x = hadamard(x * signs)
        return x

    def buckets(self, unit: np.ndarray) -> np.ndarray:
        """rows x tables bucket numbers."""
        out = np.zeros((len(unit), self.tables), np.int64)
        for t, k in itertools.product(range(self.tables), range(self.hashes)):
            x = self.turned(unit, t, k)
            axis = np.abs(x).argmax(1)
            out[:, t] = out[:, t] * (2 * self.width) + 2 * axis + (x[np.arange(len(x)), axis] < 0)
        return out

    def probed(self, unit: np.ndarray) -> np.ndarray:
        """rows x tables x probes bucket numbers (-1: fewer buckets than probes), those that lose least first."""
        out = np.full((len(unit), self.tables, self.probes), -1, np.int64)
        for t in range(self.tables):
            code, loss = np.zeros((len(unit), 1), np.int64), np.zeros((len(unit), 1))
            for k in range(self.hashes):
                x = self.turned(unit, t, k)
                axis = np.argsort(-np.abs(x), axis=1, kind="stable")[:, : self.probes]
                size = np.take_along_axis(x, axis, 1)
                own = (np.abs(size[:, :1]) - np.abs(size)) ** 2
                code = (code[:, :, None] * (2 * self.width) + (2 * axis + (size < 0))[:, None, :]).reshape(len(unit), -1)
                loss = (loss[:, :, None] + own[:, None, :]).reshape(len(unit), -1)
                best = np.argsort(loss, axis=1, kind="stable")[:, : self.probes]
                code, loss = np.take_along_axis(code, best, 1), np.take_along_axis(loss, best, 1)
            out[:, t, : code.shape[1]] = code
        return out


def usable(column: pa.Array, dim: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows that take part, and their vectors in double precision."""
    rows, vectors = [], []
    for k, x in enumerate(column.to_pylist() if column.null_count or not _even(column, dim) else ()):
        if x is not None and len(x) == dim and None not in x:
            rows.append(k)
            vectors.append(x)
    if _even(column, dim) and not column.null_count:
        rows, x = np.arange(len(column)), column.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(len(column), dim)
    else:
        rows, x = np.array(rows, np.int64), np.array(vectors, float).reshape(len(vectors), dim)
    good = np.isfinite(x).all(1)
    good[good] = (x[good] != 0).any(1)
    return rows[good], x[good]


def _even(column: pa.Array, dim: int) -> bool:
    flat = column.flatten()
    return not column.null_count and not flat.null_count and len(flat) == dim * len(column) and bool((np.asarray(column.value_lengths()) == dim).all())


def _units(x: np.ndarray) -> np.ndarray:
    top = np.abs(x).max(1, keepdims=True)
    y = x / top
    return y / np.linalg.norm(y, axis=1, keepdims=True)


def _blobs(x: np.ndarray) -> pa.Array:
    """A binary value of each row."""
    return pa.array([r.tobytes() for r in np.ascontiguousarray(x)], pa.binary())


def nearest(
    vectors: DataFrame, id_col: str, vector_col: str, is_query, dim: int | None = None, k: int = K, tables: int = TABLES, probes: int | None = None, hashes: int = HASHES
) -> DataFrame:
    """query_id, rank, vec_id, score: the nearest rows found of every row that meets ``is_query`` (a Column).

    ``dim`` defaults to the commonest vector length (ties: the smaller). ``probes`` defaults
    to PROBES for one hash a table, and grows with the hashes. Score is the Euclidean distance.
    """
    kind = "array<float>" if vectors.select(vector_col).dtypes[0][1] == "array<float>" else "array<double>"
    held = cut(vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).cast(kind).alias("v"), F.coalesce(is_query, F.lit(False)).alias("q")).where("id IS NOT NULL AND v IS NOT NULL"))
    if dim is None:
        common = held.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").first()
        dim = max(1, common["n"]) if common else 1
    family = CrossPolytope(dim, tables, hashes, probes)
    number = np.float32 if kind == "array<float>" else np.float64

    def coded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 2000):
                part = b.slice(lo, 2000)
                rows, x = usable(part.column(1), dim)
                where = (family.buckets(_units(x)) if len(x) else np.zeros((0, tables))).astype(np.int64)
                at = pa.array(rows)
                yield pa.RecordBatch.from_arrays([part.column(0).take(at), part.column(2).take(at), _blobs(x.astype(number)), _blobs(where)], names=["id", "q", "v", "codes"])

    base = cut(held.mapInArrow(coded, "id long, q boolean, v binary, codes binary"))
    slots = 1 + base.count() // SLOT_ROWS
    slot_of = lambda bucket: (mix(bucket.astype(np.uint64)) % np.uint64(slots)).astype(np.int32)

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 1000):
                part = b.slice(lo, 1000)
                where = np.frombuffer(b"".join(part.column(3).to_pylist()), np.int64)
                again = pa.array(np.repeat(np.arange(part.num_rows), tables))
                tab = np.tile(np.arange(tables, dtype=np.int32), part.num_rows)
                yield pa.RecordBatch.from_arrays([pa.array(tab), pa.array(slot_of(where)), pa.array(where), part.column(0).take(again), part.column(2).take(again)], names=["tab", "slot", "bucket", "id", "v"])

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            step = max(1, 400_000 // (tables * family.probes))
            for lo in range(0, b.num_rows, step):
                part = b.slice(lo, step)
                x = np.frombuffer(b"".join(part.column(2).to_pylist()), number).reshape(-1, dim)
                where = family.probed(_units(x.astype(float))).ravel()
                row = np.repeat(np.arange(part.num_rows), tables * family.probes)
                tab = np.tile(np.repeat(np.arange(tables), family.probes), part.num_rows)
                real = where >= 0
                where, row, tab = where[real], row[real], tab[real]
                slot = slot_of(where)
                order = np.lexsort((where, slot, tab, row))
                where, row, tab, slot = where[order], row[order], tab[order], slot[order]
                first = np.flatnonzero(np.r_[True, (row[1:] != row[:-1]) | (tab[1:] != tab[:-1]) | (slot[1:] != slot[:-1])])
                probed = [where[i:j].tobytes() for i, j in zip(first.tolist(), [*first[1:].tolist(), len(where)], strict=True)]
                again = pa.array(row[first])
                yield pa.RecordBatch.from_arrays([pa.array(tab[first].astype(np.int32)), pa.array(slot[first]), pa.array(probed, pa.binary()), part.column(0).take(again), part.column(2).take(again)], names=["tab", "slot", "probed", "id", "v"])

    stored = base.mapInArrow(store, "tab int, slot int, bucket long, id long, v binary")
    asked = cut(base.where("q").mapInArrow(ask, "tab int, slot int, probed binary, id long, v binary"))

    # only slots that are too large for one group are listed here: at most rows x tables / SLOT_ROWS of each kind
    def tally(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            where = np.frombuffer(b"".join(b.column(3).to_pylist()), np.int64)
            code, n = np.unique(np.tile(np.arange(tables, dtype=np.int64), b.num_rows) * slots + slot_of(where), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array((code // slots).astype(np.int32)), pa.array((code % slots).astype(np.int32)), pa.array(n)], names=["tab", "slot", "n"])

    rows_in = base.mapInArrow(tally, "tab int, slot int, n long").groupBy("tab", "slot").agg(F.sum("n").alias("n"))
    asks_in = asked.groupBy("tab", "slot").agg(F.count("*").alias("m"))
    sizes = rows_in.join(asks_in, ["tab", "slot"]).select("tab", "slot", F.ceil(F.col("n") / (2 * SLOT_ROWS)).cast("int").alias("shares"), F.ceil(F.col("m") / QUERY_ROWS).cast("int").alias("parts"))
    large = cut(sizes.where("shares > 1 OR parts > 1"))

    def dealt(rows: DataFrame, own: str, other: str) -> DataFrame:
        if large.isEmpty():
            return rows.withColumn("share", F.lit(0)).withColumn("part", F.lit(0))
        both = rows.join(large, ["tab", "slot"], "left").na.fill(1, ["shares", "parts"])
        one, two = ("share", "part") if own == "shares" else ("part", "share")
        return both.withColumn(one, F.pmod(F.xxhash64("id"), F.col(own)).cast("int")).withColumn(two, F.explode(F.sequence(F.lit(0), F.col(other) - 1))).drop("shares", "parts")

    def match(_key, left: pa.Table, right: pa.Table) -> pa.Table:
        out = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))]
        if len(left) and len(right):
            bucket, ids = right.column("bucket").to_numpy(), right.column("id").to_numpy()
            order = np.lexsort((ids, bucket))
            bucket, ids = bucket[order], ids[order]
            x = np.frombuffer(b"".join(right.column("v").to_pylist()), number).reshape(-1, dim)[order]
            for q, v, probed in zip(*(left.column(c).to_pylist() for c in ("id", "v", "probed")), strict=True):
                probed = np.frombuffer(probed, np.int64)
                lo, hi = np.searchsorted(bucket, probed), np.searchsorted(bucket, probed, side="right")
                size = hi - lo
                at = np.arange(size.sum()) + np.repeat(lo - (np.cumsum(size) - size), size)
                at = at[ids[at] != q]
                if len(at):
                    at = at[np.argsort(ids[at], kind="stable")]
                    gap = x[at].astype(float) - np.frombuffer(v, number).astype(float)
                    d = np.sqrt((gap * gap).sum(1))
                    first = np.argsort(d, kind="stable")[:k] if len(d) <= 4 * k else _smallest(d, k)
                    out.append((np.full(len(first), q), ids[at[first]], d[first]))
        return pa.table({name: pa.array(np.concatenate(c)) for name, c in zip(("query_id", "vec_id", "score"), zip(*out, strict=True), strict=True)})

    keys = ["tab", "slot", "share", "part"]
    left, right = dealt(asked, "parts", "shares"), dealt(stored, "shares", "parts")
    found = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(match, "query_id long, vec_id long, score double")
    order = Window.partitionBy("query_id").orderBy("score", "vec_id")

    def merged(lists: DataFrame) -> DataFrame:
        best = lists.groupBy("query_id", "vec_id").agg(F.min("score").alias("score")).withColumn("rank", F.row_number().over(order))
        return best.where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")

    found = cut(merged(found))
    whole = lambda it: (b.take(pa.array(usable(b.column(1), dim)[0])) for b in it)
    full = found.where(F.col("rank") == k).select(F.col("query_id").alias("id"))
    short = cut(held.where("q").select("id", "v").mapInArrow(whole, f"id long, v {kind}").join(full, "id", "left_anti"))
    if short.isEmpty():
        return found

    def match_all(_key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        # rows of one id stand together, so no id can fill a list by its repeats
        out = [pd.DataFrame({"query_id": pd.Series(dtype="int64"), "vec_id": pd.Series(dtype="int64"), "score": pd.Series(dtype="float64")})]
        if len(left) and len(right):
            ids, x = right["id"].to_numpy(), np.stack(right["v"].to_numpy()).astype(float)
            rows = np.argsort(ids, kind="stable")
            ids, x = ids[rows], x[rows]
            names, starts = np.unique(ids, return_index=True)
            for q, v in zip(left["id"].to_numpy(), left["v"], strict=True):
                gap = x - np.asarray(v, float)
                d = np.minimum.reduceat(np.sqrt((gap * gap).sum(1)), starts)
                d[names == q] = np.inf
                first = np.argsort(d, kind="stable")[:k]
                first = first[np.isfinite(d[first])]
                out.append(pd.DataFrame({"query_id": q, "vec_id": names[first], "score": d[first]}))
        return pd.concat(out)

    every = held.select("id", "v").mapInArrow(whole, f"id long, v {kind}")
    blocks, parts = (F.lit(1 + n // BUCKET_ROWS) for n in (held.count(), short.count()))
    left = short.withColumn("part", F.pmod(F.xxhash64("id"), parts).cast("int")).withColumn("block", F.explode(F.sequence(F.lit(0), (blocks - 1).cast("int"))))
    right = every.withColumn("block", F.pmod(F.xxhash64("id"), blocks).cast("int")).withColumn("part", F.explode(F.sequence(F.lit(0), (parts - 1).cast("int"))))
    exact = left.groupBy("part", "block").cogroup(right.groupBy("part", "block")).applyInPandas(match_all, "query_id long, vec_id long, score double")
    return found.join(short.select(F.col("id").alias("query_id")).distinct(), "query_id", "left_anti").unionByName(merged(exact))


def _smallest(d: np.ndarray, k: int) -> np.ndarray:
    """Places of the ``k`` smallest, ties to the earlier place."""
    edge = np.partition(d, k - 1)[k - 1]
    near = np.flatnonzero(d <= edge)
    return near[np.argsort(d[near], kind="stable")][:k]
