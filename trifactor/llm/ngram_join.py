"""Jaccard join of documents on distinct word shingles, exact at a similarity of 3/4.

Equal sets form a class; classes are joined, copies only follow their class.

1. Two classes can only link if they share one of the first n - ceil(3n/4) + 1
   shingles of each, in any one order of all shingles. The order puts shingles of
   many documents last (their counts cover all documents; the most frequent
   HOT_ROWS are known to all tasks, which bounds that table), so classes that
   share a shingle in front form small regions.
2. Within a region some members act as pivots. All distances to pivots are taken;
   links to pivots join large groups of near copies without comparing all pairs.
3. What is left, pairs of a region that the links found so far do not connect, is
   searched in metric space: counts of shingles over hashed cells, whose L1
   distance never exceeds the number of shingles two sets do not share. Pivots
   create Voronoi regions, a member is copied into every region within twice the
   radius of its nearest pivot (triangle inequality), and regions are joined
   recursively. No pair within the radius is missed.
4. Whatever passes is verified on whole sets of 64-bit shingle hashes: pairs one by
   one, or, where a region has many open pairs, its members together, and then only
   links that join two components are reported.

At distance 1/4 unrelated documents all lie at distance 1 from any document used
as a pivot, so without step 1 every document would fall into every window.

Null or empty texts have an empty set and link with nothing. Rows are nodes, so
repeated ids are harmless; a group's id is the smallest that is not null.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bitmaps import wanted as marks_of
from .components import components
from .storage import cut, scale_partitions
from .words import distinct, distinct_pairs, mix, shingle_sets

#: Shingles known as frequent to all tasks, at most (12 bytes each), and from how many documents on.
HOT_ROWS = 1 << 20
HOT_FROM = 16
#: Pivots of a region; regions up to one more than that are compared whole.
PIVOTS = 8
#: Members of a region at most; larger ones become all pairs of their halves of this size.
REGION = 4096
#: Open pairs a member from which on a region's members are verified together.
DENSE = 4
#: Pairs of rows up to which a part of a region's metric space is compared without pivots.
PLAIN = 1 << 8
FLUSH = 1 << 21


def prefix_size(n: int) -> int:
    return n - -(-3 * n // 4) + 1


def class_of(own: np.ndarray) -> tuple[int, int]:
    digest = hashlib.blake2b(own.tobytes(), digest_size=16).digest()
    return int.from_bytes(digest[:8], "little", signed=True), int.from_bytes(digest[8:], "little", signed=True)


def cells_of(own: np.ndarray) -> bytes:
    """Counts of a set's shingles over about n / 4 equal cells of the hash space (empty: no bound from it)."""
    bits = max(4, (max(len(own) // 4, 1) - 1).bit_length())
    count = np.bincount((own >> np.uint64(64 - bits)).astype(np.int64), minlength=1 << bits)
    return count.astype(np.uint8).tobytes() if count.max() < 256 else b""


def _fold(x: np.ndarray) -> np.ndarray:
    return x.reshape(*x.shape[:-1], -1, 2).sum(-1)


def may_link(n1: int, c1: bytes, n2: int, c2: bytes) -> bool:
    """False only if two sets of these sizes and cell counts cannot reach 3/4."""
    if 4 * min(n1, n2) < 3 * max(n1, n2):
        return False
    if not c1 or not c2:
        return True
    a, b = np.frombuffer(c1, np.uint8).astype(np.int32), np.frombuffer(c2, np.uint8).astype(np.int32)
    while len(a) > len(b):
        a = _fold(a)
    while len(b) > len(a):
        b = _fold(b)
    return 7 * int(np.abs(a - b).sum()) <= n1 + n2


def document_classes(docs: DataFrame) -> DataFrame:
    """doc_id, n (size of the set), cls and chk (a 128-bit name of the set, null if empty), cells."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n, cls, chk, cells = [], [], [], []
            for own in shingle_sets(b.column(1)):
                n.append(len(own))
                name = class_of(own) if len(own) else (None, None)
                cls.append(name[0])
                chk.append(name[1])
                cells.append(cells_of(own) if len(own) else None)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(cls, pa.int64()), pa.array(chk, pa.int64()), pa.array(cells, pa.binary())], names=["doc_id", "n", "cls", "chk", "cells"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, n long, cls long, chk long, cells binary")


def _bucket_bits(docs: DataFrame) -> int:
    return max(6, (4 * scale_partitions(docs.sparkSession) - 1).bit_length())


def frequent_shingles(docs: DataFrame, bits: int, rows: int = HOT_ROWS, least: int = HOT_FROM) -> tuple[np.ndarray, np.ndarray]:
    """Sorted keys (the first ``bits`` + 32 bits of the hash) and document counts of the most frequent shingles, counted over all documents."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0

        def flush() -> pa.RecordBatch:
            key, n = np.unique(np.concatenate(held) >> np.uint64(32 - bits), return_counts=True)
            bucket, rest = (key >> np.uint64(32)).astype(np.int64), key.astype(np.uint32)
            cuts = np.searchsorted(bucket, np.arange((1 << bits) + 1))
            own = np.flatnonzero(np.diff(cuts))
            once, often, times = [], [], []
            for a, z in zip(cuts[own].tolist(), cuts[own + 1].tolist(), strict=True):
                more = n[a:z] > 1
                once.append(rest[a:z][~more].tobytes())
                often.append(rest[a:z][more].tobytes())
                times.append(n[a:z][more].astype(np.uint32).tobytes())
            return pa.RecordBatch.from_arrays([pa.array(own.astype(np.int32)), *(pa.array(x, pa.binary()) for x in (once, often, times))], names=["bucket", "once", "often", "times"])

        for b in batches:
            for own in shingle_sets(b.column(0)):
                held.append(own)
                size += len(own)
                if size >= FLUSH:
                    yield flush()
                    held, size = [], 0
        if size:
            yield flush()

    def add(table: pa.Table) -> pa.Table:
        once, often, times = (np.frombuffer(b"".join(table.column(k).to_pylist()), np.uint32) for k in ("once", "often", "times"))
        key, back = np.unique(np.concatenate([once, often]), return_inverse=True)
        n = np.bincount(back, np.concatenate([np.ones(len(once)), times]), len(key)).astype(np.int64) if len(key) else np.zeros(0, np.int64)
        key, n = key[n >= least], n[n >= least]
        return pa.table({"key": pa.array((np.int64(table.column("bucket")[0].as_py()) << 32) | key.astype(np.int64)), "n": pa.array(n)})

    packed = docs.select(F.col("text").cast("string")).mapInArrow(count, "bucket int, once binary, often binary, times binary")
    table = packed.groupBy("bucket").applyInArrow(add, "key long, n long").orderBy(F.desc("n"), "key").limit(rows).toArrow()
    key, n = table.column("key").to_numpy().astype(np.uint64), table.column("n").to_numpy()
    order = np.argsort(key)
    return key[order], n[order]


def front(own: np.ndarray, keys: np.ndarray, counts: np.ndarray, bits: int) -> np.ndarray:
    """The shingles of a set that stand in front in the common order."""
    k = prefix_size(len(own))
    if len(keys):
        short = own >> np.uint64(32 - bits)
        at = np.searchsorted(keys, short)
        at[at == len(keys)] = 0
        hit = keys[at] == short
        if hit.any():
            return own[np.lexsort((own, np.where(hit, counts[at], 0)))[:k]]
    return own[:k]


def region_pairs(members: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of a region's members with its pivots, the ``PIVOTS`` first in a hashed order; smaller name first."""
    pivots = members[np.argsort(mix(members.view(np.uint64)), kind="stable")[:PIVOTS]]
    a, b = np.repeat(pivots, len(members)), np.tile(members, len(pivots))
    return np.minimum(a, b)[a != b], np.maximum(a, b)[a != b]


def regions(docs: DataFrame, keys: np.ndarray, counts: np.ndarray, bits: int) -> DataFrame:
    """Rows (a, b): pairs with pivots; rows (members): regions too large to be covered by these."""

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, names, size, seen = [], [], 0, set()

        def flush() -> pa.RecordBatch:
            key, cls = np.concatenate(held) >> np.uint64(32 - bits), np.repeat(np.array(names, np.int64), [len(x) for x in held])
            order = np.argsort(key, kind="stable")
            key, cls = key[order], cls[order]
            cuts = np.searchsorted(key >> np.uint64(32), np.arange((1 << bits) + 1, dtype=np.uint64))
            own = np.flatnonzero(np.diff(cuts))
            spans = list(zip(cuts[own].tolist(), cuts[own + 1].tolist(), strict=True))
            rest = key.astype(np.uint32)
            return pa.RecordBatch.from_arrays(
                [pa.array(own.astype(np.int32)), pa.array([rest[a:z].tobytes() for a, z in spans], pa.binary()), pa.array([cls[a:z].tobytes() for a, z in spans], pa.binary())], names=["bucket", "rest", "cls"]
            )

        for b in batches:
            for own in shingle_sets(b.column(0)):
                if not len(own):
                    continue
                name = class_of(own)[0]
                if name in seen:
                    continue
                if len(seen) < 1 << 18:
                    seen.add(name)
                held.append(front(own, keys, counts, bits))
                names.append(name)
                size += len(held[-1])
                if size >= FLUSH // 2:
                    yield flush()
                    held, names, size = [], [], 0
        if size:
            yield flush()

    def meet(table: pa.Table) -> pa.Table:
        rest = np.frombuffer(b"".join(table.column("rest").to_pylist()), np.uint32)
        cls = np.frombuffer(b"".join(table.column("cls").to_pylist()), np.int64)
        order = np.lexsort((cls, rest))
        rest, cls = rest[order], cls[order]
        new = np.ones(len(rest), bool)
        new[1:] = (rest[1:] != rest[:-1]) | (cls[1:] != cls[:-1])
        rest, cls = rest[new], cls[new]
        starts = np.flatnonzero(np.r_[True, rest[1:] != rest[:-1]]) if len(rest) else np.zeros(0, np.int64)
        sizes = np.diff(np.r_[starts, len(rest)])
        two = starts[sizes == 2]
        left, right, large, done = [cls[two]], [cls[two + 1]], [], set()
        for at, size in zip(starts[sizes > 2].tolist(), sizes[sizes > 2].tolist(), strict=True):
            members = cls[at : at + size]
            name = hashlib.blake2b(members.tobytes(), digest_size=16).digest()
            if name in done:
                continue
            done.add(name)
            a, b = region_pairs(members)
            left.append(a)
            right.append(b)
            if size > PIVOTS + 1:
                if size <= REGION:
                    large.append(members.tolist())
                else:
                    halves = [members[k : k + REGION // 2] for k in range(0, size, REGION // 2)]
                    large += [np.concatenate([halves[i], halves[j]]).tolist() for i in range(len(halves)) for j in range(i)]
        one, two = distinct_pairs(np.concatenate(left), np.concatenate(right))
        n = len(one)
        return pa.table(
            {
                "a": pa.array(np.r_[one, np.zeros(len(large), np.int64)], mask=np.arange(n + len(large)) >= n),
                "b": pa.array(np.r_[two, np.zeros(len(large), np.int64)], mask=np.arange(n + len(large)) >= n),
                "members": pa.array([None] * n + large, pa.list_(pa.int64())),
            }
        )

    packed = docs.select(F.col("text").cast("string")).mapInArrow(deal, "bucket int, rest binary, cls binary")
    return packed.groupBy("bucket").applyInArrow(meet, "a long, b long, members array<long>")


def passing(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """The pairs that sizes and cell counts allow."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cols = [b.column(k).to_pylist() for k in range(2, 6)]
            yield b.select(["a", "b"]).filter(pa.array([may_link(*x) for x in zip(*cols, strict=True)], pa.bool_()))

    one = classes.select(F.col("cls").alias("a"), F.col("n").alias("n1"), F.col("cells").alias("c1"))
    two = classes.select(F.col("cls").alias("b"), F.col("n").alias("n2"), F.col("cells").alias("c2"))
    both = pairs.join(one, "a").join(two, "b").where(4 * F.least("n1", "n2") >= 3 * F.greatest("n1", "n2"))
    return both.select("a", "b", "n1", "c1", "n2", "c2").mapInArrow(run, "a long, b long")


def shingles_of(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """cls, own (the set's hashes): the sets of the classes ``wanted`` (cls), read from the texts again.

    A bitmap of fixed size tells tasks what may be wanted; rows it lets through
    needlessly meet no partner later.
    """
    marked = marks_of(wanted)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for b in batches:
            cls, sets, size = [], [], 0
            for own in shingle_sets(b.column(0)):
                if not len(own):
                    continue
                name = class_of(own)[0]
                if name in marked and name not in seen:
                    if len(seen) < 1 << 18:
                        seen.add(name)
                    cls.append(name)
                    sets.append(own.tobytes())
                    size += len(sets[-1])
                    if size > 1 << 24:
                        yield pa.RecordBatch.from_arrays([pa.array(cls, pa.int64()), pa.array(sets, pa.binary())], names=["cls", "own"])
                        cls, sets, size = [], [], 0
            yield pa.RecordBatch.from_arrays([pa.array(cls, pa.int64()), pa.array(sets, pa.binary())], names=["cls", "own"])

    found = docs.select(F.col("text").cast("string")).mapInArrow(run, "cls long, own binary")
    return found.groupBy("cls").agg(F.first("own").alias("own"))


def verified(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """a, b, common, united of the pairs whose whole sets reach 3/4."""
    held = cut(pairs)
    if held.isEmpty():
        return held.selectExpr("a", "b", "0L AS common", "0L AS united")
    sets = cut(shingles_of(docs, held.select(F.explode(F.array("a", "b")).alias("cls")).distinct()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            common, united = [], []
            for x, y in zip(b.column(2), b.column(3), strict=True):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                at = np.searchsorted(x, y)
                at[at == len(x)] = 0
                common.append(int((x[at] == y).sum()))
                united.append(len(x) + len(y) - common[-1])
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(common, pa.int64()), pa.array(united, pa.int64())], names=["a", "b", "common", "united"])

    one, two = sets.select(F.col("cls").alias("a"), F.col("own").alias("x")), sets.select(F.col("cls").alias("b"), F.col("own").alias("y"))
    return held.join(one, "a").join(two, "b").select("a", "b", "x", "y").mapInArrow(run, "a long, b long, common long, united long").where("100 * common >= 75 * united")


def _l1(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    out = np.empty((len(x), len(y)), np.int32)
    step = max(1, (1 << 22) // max(1, y.size))
    for k in range(0, len(x), step):
        out[k : k + step] = np.abs(x[k : k + step, None, :] - y[None, :, :]).sum(-1)
    return out


def voronoi_pairs(x: np.ndarray, y: np.ndarray, radius: float, rows: np.ndarray | None = None, cols: np.ndarray | None = None) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(row of x, row of y, distance) of all pairs within ``radius``, region by region."""
    rows = np.arange(len(x)) if rows is None else rows
    cols = np.arange(len(y)) if cols is None else cols
    if not len(rows) or not len(cols):
        return []

    def plain(rows: np.ndarray, cols: np.ndarray) -> list:
        d = _l1(x[rows], y[cols])
        i, j = np.nonzero(d <= radius)
        return [(rows[i], cols[j], d[i, j])]

    if len(rows) * len(cols) <= PLAIN:
        return plain(rows, cols)
    pivots = x[rows[np.linspace(0, len(rows) - 1, min(PIVOTS, len(rows))).astype(int)]]
    to_rows, to_cols = _l1(x[rows], pivots), _l1(y[cols], pivots)
    home = to_rows.argmin(1)
    window = to_cols <= to_cols.min(1, keepdims=True) + 2 * radius
    out = []
    for r in range(len(pivots)):
        own, near = rows[home == r], cols[window[:, r]]
        # the distances to the pivot itself must lie within the radius, too
        if len(own):
            reach = to_rows[home == r, r]
            near = near[(to_cols[window[:, r], r] >= reach.min() - radius) & (to_cols[window[:, r], r] <= reach.max() + radius)]
        out += plain(own, near) if len(own) * len(near) > 0.7 * len(rows) * len(cols) else voronoi_pairs(x, y, radius, own, near)
    return out


def open_pairs(n: np.ndarray, cells: list[bytes], root: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places (i < j) of a region's pairs in different components that sizes and cell counts allow to link."""
    _, group = np.unique(root, return_inverse=True)
    most = np.bincount(group).argmax()
    width = np.array([len(c) for c in cells])
    found: list[np.ndarray] = []

    def note(i: np.ndarray, j: np.ndarray, d: np.ndarray) -> None:
        ok = (7 * d <= n[i] + n[j]) & (group[i] != group[j]) & (4 * np.minimum(n[i], n[j]) >= 3 * np.maximum(n[i], n[j]))
        found.append(np.minimum(i[ok], j[ok]) * len(n) + np.maximum(i[ok], j[ok]))

    for w in np.unique(width):
        at = np.flatnonzero(width == w)
        if w == 0:  # no counts: all may link
            i, j = np.repeat(at, len(n)), np.tile(np.arange(len(n)), len(at))
            note(i, j, np.zeros(len(i)))
            continue
        flat = np.frombuffer(b"".join(cells[k] for k in at), np.uint8).reshape(len(at), w).astype(np.int32)
        twice = np.flatnonzero(width == 2 * w)
        other = _fold(np.frombuffer(b"".join(cells[k] for k in twice), np.uint8).reshape(len(twice), 2 * w).astype(np.int32)) if len(twice) else np.zeros((0, w), np.int32)
        y_at, y = np.r_[at, twice], np.vstack([flat, other])
        radius = 2 * n[y_at].max() / 7
        # pairs within the largest component are connected already, so one side lies outside it
        odd, y_odd = group[at] != most, group[y_at] != most
        for i, j, d in voronoi_pairs(flat[odd], y, radius):
            note(at[odd][i], y_at[j], d)
        for i, j, d in voronoi_pairs(flat[~odd], y[y_odd], radius):
            note(at[~odd][i], y_at[y_odd][j], d)
    code = distinct(np.concatenate(found)) if found else np.zeros(0, np.int64)
    return code // len(n), code % len(n)


def remaining(large: DataFrame, classes: DataFrame, roots: DataFrame) -> DataFrame:
    """What regions that the pivots leave in several components still hold.

    Rows (a, b) where a region has few open pairs; rows (region, cls, root) of the
    members concerned where it has more than DENSE a member, to be verified together.
    """
    rows = large.select(F.xxhash64("members").alias("region"), F.explode("members").alias("cls"))
    rows = rows.join(roots.select(F.col("node").alias("cls"), "root"), "cls", "left").withColumn("root", F.coalesce("root", "cls"))
    rows = cut(rows)
    split = rows.groupBy("region").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("region")
    rows = rows.join(split, "region", "left_semi").join(classes.select("cls", "n", "cells"), "cls")

    def run(table: pa.Table) -> pa.Table:
        cls = table.column("cls").to_numpy()
        i, j = open_pairs(table.column("n").to_numpy(), table.column("cells").to_pylist(), table.column("root").to_numpy())
        if len(i) <= DENSE * len(cls):
            none = pa.nulls(len(i), pa.int64())
            return pa.table({"region": none, "cls": none, "root": none, "a": np.minimum(cls[i], cls[j]), "b": np.maximum(cls[i], cls[j])})
        own = table.select(["region", "cls", "root"]).take(pa.array(np.union1d(i, j)))
        none = pa.nulls(len(own), pa.int64())
        return own.append_column("a", none).append_column("b", none)

    return cut(rows.groupBy("region").applyInArrow(run, "region long, cls long, root long, a long, b long"))


def spanning_links(cls: np.ndarray, sets: list[np.ndarray], root: np.ndarray) -> list[tuple[int, int, int, int]]:
    """(a, b, common, united): links that join a region's components as far as any links do, found from whole sets.

    Shingles of one member only add to no intersection; the others become columns
    of 0/1 blocks whose products count all intersections at once.
    """
    _, group = np.unique(root, return_inverse=True)
    n = np.array([len(x) for x in sets])
    odd = np.flatnonzero(group != np.bincount(group).argmax())
    owner = np.repeat(np.arange(len(sets)), n)
    key, column, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = times[column] > 1
    slot = np.cumsum(times > 1) - 1
    owner, column = owner[shared], slot[column[shared]]
    common = np.zeros((len(odd), len(sets)), np.float32)
    order = np.argsort(column, kind="stable")
    owner, column = owner[order], column[order]
    for lo in range(0, int(column[-1]) + 1 if len(column) else 0, 1024):
        a, z = np.searchsorted(column, [lo, lo + 1024])
        block = np.zeros((len(sets), 1024), np.float32)
        block[owner[a:z], column[a:z] - lo] = 1
        common += block[odd] @ block.T
    common = common.astype(np.int64)
    united = n[odd][:, None] + n[None, :] - common
    found, up = [], list(range(int(group.max()) + 1))

    def top(x: int) -> int:
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for i, j in np.argwhere((100 * common >= 75 * united) & (group[odd][:, None] != group[None, :])).tolist():
        x, y = top(int(group[odd[i]])), top(int(group[j]))
        if x != y:
            up[x] = y
            a, b = int(cls[odd[i]]), int(cls[j])
            found.append((min(a, b), max(a, b), int(common[i, j]), int(united[i, j])))
    return found


def linked_regions(rows: DataFrame, docs: DataFrame) -> DataFrame:
    """a, b, common, united: the links that ``spanning_links`` finds in the regions of ``rows``."""
    if rows.isEmpty():
        return rows.selectExpr("cls AS a", "cls AS b", "0L AS common", "0L AS united")
    sets = shingles_of(docs, rows.select("cls").distinct())

    def run(table: pa.Table) -> pa.Table:
        sets = [np.frombuffer(x.as_buffer(), np.uint64) for x in table.column("own").combine_chunks()]
        found = spanning_links(table.column("cls").to_numpy(), sets, table.column("root").to_numpy())
        columns = zip(*found, strict=True) if found else [()] * 4
        return pa.table({k: pa.array(c, pa.int64()) for k, c in zip(("a", "b", "common", "united"), columns, strict=True)})

    return rows.join(sets, "cls").groupBy("region").applyInArrow(run, "a long, b long, common long, united long").distinct()


def join(docs: DataFrame, steps: dict[str, int] | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Rows (doc_id, n, cls), links between classes (a, b, common, united) and roots (node, root).

    Every pair of classes at 3/4 or more is either among the links or connected by them.
    ``steps`` is given what each step decided: pairs compared and links found by distances
    to pivots, by windows pair by pair, and by regions verified together (extra scans).
    """
    rows = cut(document_classes(docs))
    named = rows.where("cls IS NOT NULL").groupBy("cls").agg(F.min("n").alias("n"), F.first("cells").alias("cells"), F.min("chk").alias("lo"), F.max("chk").alias("hi"))
    classes = cut(named)
    if not classes.where("lo <> hi").isEmpty():
        raise RuntimeError("two different sets share a 64-bit name; change the digest's key")
    bits = _bucket_bits(docs)
    keys, counts = frequent_shingles(docs, bits)
    found = cut(regions(docs, keys, counts, bits))
    pivoted = found.where("members IS NULL").select("a", "b").distinct()
    links = cut(verified(passing(pivoted, classes), docs))
    large = found.where("members IS NOT NULL").select("members").distinct()
    roots = components(links.select("a", "b"))
    rest = remaining(large, classes, roots)
    together = linked_regions(rest.where("cls IS NOT NULL").select("region", "cls", "root"), docs)
    # only pairs that met as pivots are verified already: the first members of a part of a region need not be its pivots
    single = rest.where("a IS NOT NULL").select("a", "b").distinct().join(pivoted, ["a", "b"], "left_anti")
    together, alone = cut(together), cut(verified(single, docs))
    more = alone.union(together)
    if steps is not None:
        steps |= {"regions": large.count(), "pivot_pairs": pivoted.count(), "pivot_links": links.count(), "window_pairs": single.count(), "window_links": alone.count()}
        steps |= {"regions_together": rest.where("region IS NOT NULL").select("region").distinct().count(), "links_together": together.count()}
    if not more.isEmpty():
        links = links.union(more)
        roots = components(links.select("a", "b"))
    return rows, links, roots


def _groups(rows: DataFrame, roots: DataFrame) -> DataFrame:
    """cls, root, first_id: the smallest id of each class's group."""
    named = rows.where("cls IS NOT NULL").groupBy("cls").agg(F.min("doc_id").alias("own_id"))
    named = named.join(roots.withColumnRenamed("node", "cls"), "cls", "left").withColumn("root", F.coalesce("root", "cls"))
    named = cut(named)
    ids = named.groupBy("root").agg(F.min("own_id").alias("first_id"))
    return named.join(ids, "root").select("cls", "root", "own_id", "first_id")


def similar_documents(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id: one row for each input row."""
    rows, _, roots = join(docs)
    group = _groups(rows, roots).select("cls", "first_id")
    alone = rows.where("cls IS NULL").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    # equal copies may be a third of the rows: the large side keeps their key, and Spark splits its partitions
    return rows.where("cls IS NOT NULL").join(group, "cls").select("doc_id", F.col("n").alias("n_shingles"), F.col("first_id").alias("component_id")).union(alone)


def similar_pairs(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(a_id, b_id, similarity) between the classes' smallest ids, and membership (doc_id, class_id)."""
    rows, links, _ = join(docs)
    ids = cut(rows.where("cls IS NOT NULL").groupBy("cls").agg(F.min("doc_id").alias("id")))
    pairs = links.join(ids.select(F.col("cls").alias("a"), F.col("id").alias("a_id")), "a").join(ids.select(F.col("cls").alias("b"), F.col("id").alias("b_id")), "b")
    return pairs.select("a_id", "b_id", (F.col("common") / F.col("united")).alias("similarity")), rows.join(ids, "cls", "left").select("doc_id", F.coalesce("id", "doc_id").alias("class_id"))


def keep_one(docs: DataFrame) -> DataFrame:
    """The documents with one of each group kept, the one of the smallest id; columns as given.

    Of repeated rows of that id one stays. Documents without words all stay, and so
    does one row of a group that has no id at all.
    """
    rows, _, roots = join(docs)
    keep = _groups(rows, roots).where("own_id <=> first_id").groupBy("root").agg(F.min("cls").alias("cls"), F.min("first_id").alias("id")).select("cls", "id")
    keep = cut(keep)
    place, names = docs.columns.index("text"), docs.columns

    def name(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cls = [class_of(own)[0] if len(own) else None for own in shingle_sets(b.column(place))]
            yield pa.RecordBatch.from_arrays([b.to_struct_array(), pa.array(cls, pa.int64())], names=["row_", "cls_"])

    schema = f"row_ {docs.schema.simpleString()}, cls_ long"
    named = docs.mapInArrow(name, schema)
    back = [F.col("row_").getField(c).alias(c) for c in names]
    null_id = F.lit(-1)
    same = (F.col("cls_") == F.col("cls")) & (F.coalesce(F.col("row_.doc_id"), null_id) == F.coalesce(F.col("id"), null_id)) & F.col("row_.doc_id").eqNullSafe(F.col("id"))
    chosen = named.where("cls_ IS NOT NULL").join(keep, same)
    repeats = rows.where("cls IS NOT NULL").groupBy("cls", "doc_id").count().where("count > 1").isEmpty()
    if not repeats:
        chosen = chosen.groupBy("cls_", F.col("row_.doc_id").alias("id_")).agg(F.first("row_").alias("row_"))
    return chosen.select(*back).union(named.where("cls_ IS NULL").select(*back))
