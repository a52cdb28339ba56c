"""Mixing sources to target weights: repetition rates per source, hash-seeded copies per document.

Sizes are summed per source, targets come from the weights with a cap on repeats
(what a capped source cannot take is shared among the others by weight), and a
document is emitted ``floor(rate)`` times plus once more with the probability of
the fraction, decided by a keyed hash of its id: reruns and retries agree.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .storage import cut
from .words import text_bytes, word_counts

WEIGHTS = (3, 1, 2)
SHARE = 1.5
MOST = 2
BROADCAST_ROWS = 100_000
SALTS = 64


def document_sizes(docs: DataFrame) -> DataFrame:
    """doc_id, source, size: the number of ``[^\\x20\\x09-\\x0D]+`` in the whole text (null or empty: 0)."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            size = pa.array(word_counts(*text_bytes(b.column(2))), pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), size], names=["doc_id", "source", "size"])

    return docs.select(F.col("doc_id").cast("long"), F.col("source").cast("string"), F.col("text").cast("string")).mapInArrow(
        count, "doc_id long, source string, size long"
    )


def source_targets(sizes: DataFrame, weights: Sequence[int] = WEIGHTS, share: float = SHARE, most: int = MOST) -> DataFrame:
    """src, source_size, target, rate: one row a source.

    Sources in code-point order, null last, get ``weights`` in turn. A target is
    min(``most`` * size, level * weight) with the one level at which the targets
    add up to ``share`` of all sizes. With sources ordered by cap / weight, the
    level is the first that exceeds no cap still open, so no loop is needed. Only
    one row a source passes the ungrouped windows. A source without words has
    target and rate 0.
    """
    by_source = sizes.groupBy(F.col("source").alias("src")).agg(F.sum("size").cast("long").alias("source_size"))
    place = F.row_number().over(Window.orderBy(F.col("src").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*[F.lit(int(w)) for w in weights]), (place % len(weights) + 1).cast("int")).cast("long")
    rows = by_source.withColumn("weight", weight).withColumn("cap", F.col("source_size") * most)
    order = Window.orderBy((F.col("cap") / F.col("weight")).asc(), F.col("src").asc_nulls_last())
    everything = Window.partitionBy()
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    rows = (
        rows.withColumn("budget", F.sum("source_size").over(everything) * F.lit(float(share)))
        .withColumn("closed_cap", F.coalesce(F.sum("cap").over(before), F.lit(0)))
        .withColumn("open_weight", F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
        .withColumn("level", (F.col("budget") - F.col("closed_cap")) / F.col("open_weight"))
        .withColumn("fits", F.col("level") * F.col("weight") <= F.col("cap"))
        .withColumn("chosen", F.min(F.when(F.col("fits"), F.struct(F.col("cap") / F.col("weight"), F.col("level")))).over(everything)["level"])
    )
    target = F.least(F.col("cap").cast("double"), F.coalesce(F.col("chosen") * F.col("weight"), F.col("cap").cast("double")))
    return rows.select(
        "src",
        "source_size",
        target.alias("target"),
        F.when(F.col("source_size") > 0, target / F.col("source_size")).otherwise(F.lit(0.0)).alias("rate"),
    )


def copies(rate, doc_id, seed: int = 42):
    """floor(rate) plus one where the keyed uniform of the id lies below the fraction."""
    digits = F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), F.coalesce(doc_id.cast("string"), F.lit("null")))), 1, 8)
    uniform = F.conv(digits, 16, 10).cast("double") / F.lit(4294967296.0)
    whole = F.floor(rate)
    return (whole + F.when(uniform < rate - whole, 1).otherwise(0)).cast("long")


def _with_source(rows: DataFrame, targets: DataFrame) -> DataFrame:
    """Join each row's source to its target: broadcast within BROADCAST_ROWS sources, else salted, for a source may hold a third of the rows."""
    same = F.col("source").eqNullSafe(F.col("src"))
    if targets.count() <= BROADCAST_ROWS:
        return rows.join(F.broadcast(targets), same, "left").drop("src")
    salted = rows.withColumn("salt_", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int"))
    dealt = targets.withColumn("salt_of", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return salted.join(dealt, same & (F.col("salt_") == F.col("salt_of")), "left").drop("src", "salt_", "salt_of")


def mix_report(docs: DataFrame, weights: Sequence[int] = WEIGHTS, share: float = SHARE, most: int = MOST, seed: int = 42) -> DataFrame:
    """doc_id, size, source_size, target, taken (words taken, repeats counted), one row for each input row.

    Null texts have size 0, a null source is a source of its own, a null id draws
    one fixed uniform; repeated ids draw the same. An empty table gives no rows.
    """
    sizes = cut(document_sizes(docs))
    targets = cut(source_targets(sizes, weights, share, most))
    return _with_source(sizes, targets).select(
        "doc_id", "size", "source_size", "target", (copies(F.col("rate"), F.col("doc_id"), seed) * F.col("size")).alias("taken")
    )


def mix(docs: DataFrame, weights: Sequence[int] = WEIGHTS, share: float = SHARE, most: int = MOST, seed: int = 42) -> DataFrame:
    """The documents themselves, each emitted as often as the mix takes it; columns as given. Texts are not shuffled."""
    targets = cut(source_targets(document_sizes(docs), weights, share, most))
    held = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row_"), F.col("doc_id"), F.col("source").cast("string").alias("source"))
    n = copies(F.col("rate"), F.col("doc_id"), seed).cast("int")
    taken = _with_source(held, targets).withColumn("copy_", F.explode(F.array_repeat(F.lit(1), n)))
    return taken.select(*[F.col("row_").getField(c).alias(c) for c in docs.columns])
