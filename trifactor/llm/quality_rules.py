"""Quality rules: base counts of each text and a hashed n-gram log-likelihood ratio.

Two multinomials over hashed n-grams of bytes are counted: one of trusted texts
(the target), one of all texts (the raw corpus). A text's score is the mean over
its n-grams of log(target share / raw share), in fixed point, so that it does not
depend on the order of sums. A document is kept if the base rules pass and the
score is at least ``threshold``.

Null texts count as empty; null ids are scored like others; a text shorter than
one n-gram scores 0; without trusted texts all ratios are 0. Repeated rows are
judged one by one and alike; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bitmaps import wanted as marks_of
from .storage import cut
from .words import chunks, hashed_words, rolled, text_bytes

BUCKET_BITS = 16
GRAM = 4
#: Mean log ratio an n-gram, at least; clean prose lies near +0.06, documents labelled bad below -0.65.
THRESHOLD = -0.4
MIN_WORDS = 50
FIXED = 1 << 16
#: Added to a bucket's count in trusted texts and to the count the raw corpus lets expect there: rare buckets say little.
SMOOTHING = 5.0

_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True
_NOT_LETTER_START = np.zeros(256, bool)
_NOT_LETTER_START[0x80:0xC0] = True
_SPACES = b" \t\n\x0b\x0c\r"


def _sums(flags: np.ndarray, at: np.ndarray) -> np.ndarray:
    total = np.zeros(len(flags) + 1, np.int64)
    np.cumsum(flags, out=total[1:])
    return total[at[1:]] - total[at[:-1]]


def repeated_cover(words: np.ndarray, k: int = 3) -> int:
    """Words that lie in a window of ``k`` words found twice or more."""
    if len(words) <= k:
        return 0
    _, back, count = np.unique(rolled(words, k), return_inverse=True, return_counts=True)
    hit = np.flatnonzero(count[back] > 1)
    if not len(hit):
        return 0
    cover = np.zeros(len(words) + 1, np.int32)
    np.add.at(cover, hit, 1)
    np.add.at(cover, hit + k, -1)
    return int((np.cumsum(cover) > 0).sum())


def repeated_lines(raw: bytes) -> int:
    """Lines with a word that equal an earlier line."""
    lines = [x for x in raw.split(b"\n") if x.strip(_SPACES)]
    return len(lines) - len(set(lines))


def base_counts(column: pa.Array) -> dict[str, np.ndarray]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of each text."""
    at, data = text_bytes(column)
    out = {k: np.zeros(len(at) - 1, np.int64) for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")}
    for lo, hi in chunks(at):
        here, part = at[lo : hi + 1] - at[lo], data[at[lo] : at[hi]]
        words, _, _, first = hashed_words(here, part)
        out["n_words"][lo:hi] = np.diff(first)
        out["word_chars"][lo:hi] = _sums(~_NOT_LETTER_START[part] & ~np.isin(part, np.frombuffer(_SPACES, np.uint8)), here)
        out["n_symbols"][lo:hi] = _sums(_SYMBOL[part], here)
        for k in range(lo, hi):
            out["n_dup_lines"][k] = repeated_lines(part[here[k - lo] : here[k - lo + 1]].tobytes())
            out["n_repeat_words"][k] = repeated_cover(words[first[k - lo] : first[k - lo + 1]])
    return out


def base_failed(counts: dict[str, np.ndarray], min_words: int = MIN_WORDS) -> np.ndarray:
    return (counts["n_words"] < min_words) | (100 * counts["n_repeat_words"] > 50 * counts["n_words"])


def grams(part: np.ndarray) -> np.ndarray:
    """Bucket of the ``GRAM`` bytes that start at each place (the last GRAM - 1 places have none)."""
    x = part.astype(np.uint32)
    joined = (x[:-3] << np.uint32(24)) | (x[1:-2] << np.uint32(16)) | (x[2:-1] << np.uint32(8)) | x[3:]
    return (joined * np.uint32(2654435761)) >> np.uint32(32 - BUCKET_BITS)


def _own_grams(here: np.ndarray, part: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Buckets at all places of a stretch, and whether the n-gram lies within one text."""
    if len(part) < GRAM:
        return np.zeros(0, np.uint32), np.zeros(0, bool)
    inside = np.ones(len(part) - GRAM + 1, bool)
    for end in here[1:-1]:
        inside[max(0, end - GRAM + 1) : end] = False
    return grams(part), inside


def trusted_ids(labels: DataFrame) -> DataFrame:
    """doc_id of all documents labelled good, each once."""
    return labels.where("quality = 1 AND doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id")).distinct()


#: Ranges of buckets that the counts of a task are packed into, a row each.
RANGES = 16


def _counted(texts: DataFrame) -> DataFrame:
    """part (a range of buckets), n (packed counts): n-grams of all texts (one column), summed a task."""
    size = 1 << BUCKET_BITS

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size, np.int64)
        for b in batches:
            at, data = text_bytes(b.column(0))
            for lo, hi in chunks(at):
                bucket, inside = _own_grams(at[lo : hi + 1] - at[lo], data[at[lo] : at[hi]])
                total += np.bincount(bucket[inside], minlength=size)
        if total.any():
            parts = total.reshape(RANGES, -1)
            yield pa.RecordBatch.from_arrays([pa.array(range(RANGES), pa.int32()), pa.array([x.tobytes() for x in parts], pa.binary())], names=["part", "n"])

    return texts.mapInArrow(count, "part int, n binary")


def _added(table: pa.Table) -> pa.Table:
    """A row of both counts for each bucket of a range."""
    width = (1 << BUCKET_BITS) // RANGES
    out = np.zeros((2, width), np.int64)
    for target, n in zip(table.column("target").to_pylist(), table.column("n"), strict=True):
        out[int(target)] += np.frombuffer(n.as_buffer(), np.int64)
    bucket = table.column("part")[0].as_py() * width + np.arange(width, dtype=np.int32)
    return pa.table({"bucket": pa.array(bucket.astype(np.int32)), "n_raw": out[0], "n_target": out[1]})


def gram_ratios(docs: DataFrame, trusted: DataFrame | np.ndarray, smoothing: float = SMOOTHING) -> np.ndarray:
    """Fixed-point log ratios of all buckets, counted over every whole text and every trusted one; 2**BUCKET_BITS rows reach the driver.

    A bitmap of fixed size tells tasks which ids may be trusted; a join decides.
    """
    size = 1 << BUCKET_BITS
    if isinstance(trusted, np.ndarray):
        trusted = docs.sparkSession.createDataFrame([(int(i),) for i in trusted], "doc_id long")
    trusted = cut(trusted)
    marks = marks_of(trusted)

    def likely(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array(marks.holds(b.column(0).to_numpy())))

    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    good = slim.where("doc_id IS NOT NULL").mapInArrow(likely, slim.schema).join(trusted.hint("merge"), "doc_id", "left_semi")
    rows = _counted(slim.select("text")).withColumn("target", F.lit(False)).union(_counted(good.select("text")).withColumn("target", F.lit(True)))
    found = rows.groupBy("part").applyInArrow(_added, "bucket int, n_raw long, n_target long").toPandas()
    raw, target = np.zeros(size), np.zeros(size)
    raw[found["bucket"]], target[found["bucket"]] = found["n_raw"], found["n_target"]
    if not target.sum():
        return np.zeros(size, np.int64)
    expected = raw * (target.sum() / raw.sum())
    return np.rint(np.log((target + smoothing) / (expected + smoothing)) * FIXED).astype(np.int64)


def gram_scores(column: pa.Array, ratios: np.ndarray) -> np.ndarray:
    """Mean log ratio an n-gram of each text."""
    at, data = text_bytes(column)
    out = np.zeros(len(at) - 1)
    for lo, hi in chunks(at):
        here = at[lo : hi + 1] - at[lo]
        bucket, inside = _own_grams(here, data[at[lo] : at[hi]])
        value = np.zeros(here[-1] + 1, np.int64)
        value[: len(bucket)] = np.where(inside, ratios[bucket], 0)
        n = np.maximum(np.diff(here) - GRAM + 1, 1)
        out[lo:hi] = _sums(value[:-1], here) / (n * FIXED)
    return out


def judge(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD, min_words: int = MIN_WORDS) -> DataFrame:
    """doc_id, the five base counts, base_failed, kept, score: one row for each input row."""
    ratios = gram_ratios(docs, trusted_ids(labels))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            counts, score = base_counts(b.column(1)), gram_scores(b.column(1), ratios)
            failed = base_failed(counts, min_words)
            yield pa.RecordBatch.from_arrays(
                [b.column(0), *map(pa.array, counts.values()), pa.array(failed), pa.array(~failed & (score >= threshold)), pa.array(score)],
                names=["doc_id", *counts, "base_failed", "kept", "score"],
            )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(
        run, "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, score double"
    )


def keep_rows(docs: DataFrame, good: Callable[[pa.Array], np.ndarray], text: str = "text") -> DataFrame:
    """The rows of ``docs`` whose text passes ``good``; all columns as given, no shuffle."""
    place = docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array(good(b.column(place))))

    return docs.mapInArrow(run, docs.schema)


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD, min_words: int = MIN_WORDS) -> DataFrame:
    """The documents that ``judge`` keeps, with their columns as given."""
    ratios = gram_ratios(docs, trusted_ids(labels))

    def good(column: pa.Array) -> np.ndarray:
        return ~base_failed(base_counts(column), min_words) & (gram_scores(column, ratios) >= threshold)

    return keep_rows(docs, good)
