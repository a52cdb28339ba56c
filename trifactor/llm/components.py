"""Connected components by alternating stars: every pass replaces edges by edges to smaller labels."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import cut


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges of one task reduced to a forest, batch by batch (each node points at its group's smallest)."""
    for b in batches:
        a, z = b.column(0).to_numpy(), b.column(1).to_numpy()
        names, back = np.unique(np.concatenate([a, z]), return_inverse=True)
        up = np.arange(len(names))
        left, right = back[: len(a)].tolist(), back[len(a) :].tolist()
        root = up.tolist()

        def top(x: int, root=root) -> int:
            while root[x] != x:
                root[x] = root[root[x]]
                x = root[x]
            return x

        for x, y in zip(left, right, strict=True):
            x, y = top(x), top(y)
            if x != y:
                root[max(x, y)] = min(x, y)
        ends = np.array([top(x) for x in range(len(root))], np.int64)
        own = np.flatnonzero(ends != np.arange(len(ends)))
        yield pa.RecordBatch.from_arrays([pa.array(names[own]), pa.array(names[ends[own]])], names=["u", "v"])


def components(edges: DataFrame) -> DataFrame:
    """node, root (the smallest label reachable) of every node of ``edges`` (two long columns) but the roots themselves.

    Self-links and repeated links are allowed; null ends are ignored. Nothing but
    one row of sums per pass reaches the driver.
    """
    left, right = edges.columns
    e = edges.select(F.col(left).alias("u"), F.col(right).alias("v")).where("u IS NOT NULL AND v IS NOT NULL AND u <> v").mapInArrow(_forest, "u long, v long")
    e = cut(e.distinct())
    seen = None
    while True:
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), F.least("u", "m").alias("m"))
        large = both.join(least, F.col("u") == F.col("k")).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        small_of = large.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), "m")
        paired = large.join(small_of, F.col("u") == F.col("k"))
        stars = paired.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(small_of.select(F.col("k").alias("u"), F.col("m").alias("v")))
        e = cut(stars.distinct())
        now = e.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if seen == now:
            return e.select(F.col("u").alias("node"), F.col("v").alias("root"))
        seen = now
