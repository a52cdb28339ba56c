"""Quality classifier on document statistics: random Fourier features, ridge, isotonic calibration.

Statistics of each whole text are standardised and mapped by cosines with random
frequencies, whose inner products approximate a Gaussian kernel. Normal equations
are summed by partition and solved on the driver (their size is a parameter, not
the data's). Raw scores become probabilities by isotonic regression over bins of
equal width, whose counts are summed over all rows set aside for it.

Rows whose crc32(doc_id as text) mod 5 is 0 are held out; of the others remainder
4 calibrates and 1 to 3 fit. Ids, language, source and labels are no inputs.
Null texts count as empty; a null id is held out; every row gets a score.
Without usable labels each score is 0.5.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .quality_rules import base_counts
from .storage import cut
from .words import chunks, distinct, hashed_words, text_bytes

FEATURES = 256
GAMMA = 0.05
RIDGE = 1e-3
BINS = 2000
SEED = 7
CUT = 0.3

NAMES = (
    "log_words", "word_len", "symbols", "upper", "digits", "bangs", "marks", "pipes", "spaces", "newlines", "wide",
    "dup_lines", "repeat_words", "same_next", "distinct", "upper_words", "odd_ends", "longest",
)

_IS = {
    "upper": range(65, 91), "digits": range(48, 58), "bangs": b"!?", "marks": b".,;:", "pipes": b"|", "spaces": b" \t", "newlines": b"\n", "wide": range(128, 256),
}
_TABLE = {k: np.isin(np.arange(256), list(v)) for k, v in _IS.items()}
_ALNUM = np.isin(np.arange(256), [*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)])


def statistics(column: pa.Array) -> np.ndarray:
    """rows x len(NAMES) statistics of whole texts."""
    counts = base_counts(column)
    at, data = text_bytes(column)
    out = np.zeros((len(at) - 1, len(NAMES)))
    put = {n: k for k, n in enumerate(NAMES)}
    words_of = np.maximum(counts["n_words"], 1)
    bytes_of = np.maximum(np.diff(at), 1)
    out[:, put["log_words"]] = np.log1p(counts["n_words"])
    out[:, put["word_len"]] = counts["word_chars"] / words_of
    out[:, put["symbols"]] = counts["n_symbols"] / words_of
    out[:, put["repeat_words"]] = counts["n_repeat_words"] / words_of
    for lo, hi in chunks(at):
        here, part = at[lo : hi + 1] - at[lo], data[at[lo] : at[hi]]
        words, starts, ends, first = hashed_words(here, part)
        for k, table in _TABLE.items():
            total = np.zeros(len(part) + 1, np.int64)
            np.cumsum(table[part], out=total[1:])
            out[lo:hi, put[k]] = (total[here[1:]] - total[here[:-1]]) / bytes_of[lo:hi]
        tail = np.maximum(ends - 2, starts)
        odd = ~_ALNUM[part[ends - 1]] & ~_ALNUM[part[tail]] if len(ends) else np.zeros(0, bool)
        shout = _TABLE["upper"][part[starts]] & _TABLE["upper"][part[np.minimum(starts + 1, ends - 1)]] if len(ends) else np.zeros(0, bool)
        for k in range(lo, hi):
            a, b = first[k - lo], first[k - lo + 1]
            if b > a:
                own = words[a:b]
                out[k, put["same_next"]] = (own[1:] == own[:-1]).sum() / (b - a)
                out[k, put["distinct"]] = len(distinct(own)) / (b - a)
                out[k, put["upper_words"]] = shout[a:b].sum() / (b - a)
                out[k, put["odd_ends"]] = odd[a:b].sum() / (b - a)
                out[k, put["longest"]] = np.log1p((ends[a:b] - starts[a:b]).max())
    lines = np.maximum(out[:, put["newlines"]] * bytes_of + 1, 1)
    out[:, put["dup_lines"]] = counts["n_dup_lines"] / lines
    return out


def document_statistics(docs: DataFrame) -> DataFrame:
    """doc_id, fold (crc32 of the id as text, mod 5), stats: one row for each input row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            stats = statistics(b.column(2))
            flat = pa.array(stats.ravel())
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, flat.__len__() + 1, len(NAMES), dtype=np.int32)), flat)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), lists], names=["doc_id", "fold", "stats"])

    fold = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5, F.lit(0)).cast("int")
    return docs.select(F.col("doc_id").cast("long"), fold.alias("fold"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, fold int, stats array<double>")


@dataclass
class Model:
    """A fitted classifier; ``score`` maps statistics to probabilities."""

    mean: np.ndarray
    scale: np.ndarray
    frequencies: np.ndarray
    phases: np.ndarray
    weights: np.ndarray
    edges: np.ndarray
    values: np.ndarray

    def features(self, stats: np.ndarray) -> np.ndarray:
        z = np.clip((stats - self.mean) / self.scale, -8, 8)
        waves = np.cos(z @ self.frequencies + self.phases) * np.sqrt(2 / self.frequencies.shape[1])
        return np.hstack([waves, z, np.ones((len(z), 1))])

    def raw(self, stats: np.ndarray) -> np.ndarray:
        return self.features(stats) @ self.weights

    def score(self, stats: np.ndarray) -> np.ndarray:
        return np.interp(self.raw(stats), self.edges, self.values)


def isotonic(good: np.ndarray, total: np.ndarray) -> np.ndarray:
    """Pool adjacent violators over weighted bins: non-decreasing shares."""
    blocks: list[list[float]] = []
    for g, n in zip(good, total, strict=True):
        blocks.append([g, n, 1])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            g2, n2, k2 = blocks.pop()
            blocks[-1] = [blocks[-1][0] + g2, blocks[-1][1] + n2, blocks[-1][2] + k2]
    return np.concatenate([np.full(k, g / n) for g, n, k in blocks])


def _matrix(b: pa.RecordBatch, name: str) -> np.ndarray:
    return b.column(b.schema.get_field_index(name)).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)


def fit(stats: DataFrame, labels: DataFrame, features: int = FEATURES, gamma: float = GAMMA, ridge: float = RIDGE) -> Model | None:
    """Fit on all labelled rows outside the held-out fold; None if they lack one of the two labels."""
    marks = labels.where("quality IN (0, 1) AND doc_id IS NOT NULL").select(F.col("doc_id").cast("long"), F.col("quality").cast("int").alias("y"))
    rows = cut(stats.where("fold <> 0").join(marks, "doc_id"))
    learn, tune = rows.where("fold <> 4"), rows.where("fold = 4")
    width = len(NAMES)
    moments = learn.select(*[F.col("stats")[k].alias(f"s{k}") for k in range(width)], "y").agg(
        F.count("y").alias("n"), F.sum("y").alias("ones"), *[F.avg(f"s{k}").alias(f"m{k}") for k in range(width)], *[F.stddev_pop(f"s{k}").alias(f"d{k}") for k in range(width)]
    ).first()
    if not moments["n"] or moments["ones"] in (0, moments["n"]):
        return None
    draw = np.random.default_rng(SEED)
    model = Model(
        mean=np.array([moments[f"m{k}"] for k in range(width)]),
        scale=np.maximum([moments[f"d{k}"] for k in range(width)], 1e-6),
        frequencies=draw.normal(0, np.sqrt(2 * gamma), (width, features)),
        phases=draw.uniform(0, 2 * np.pi, features),
        weights=np.zeros(0), edges=np.zeros(0), values=np.zeros(0),
    )
    size = features + width + 1
    share = moments["ones"] / moments["n"]

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        gram, right = np.zeros((size, size)), np.zeros(size)
        for b in batches:
            y = b.column(0).to_numpy().astype(float)
            x, w = model.features(_matrix(b, "stats")), np.where(y == 1, 0.5 / share, 0.5 / (1 - share))
            gram += (x * w[:, None]).T @ x
            right += (x * w[:, None]).T @ y
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(size, dtype=np.int32)), pa.array(list(np.hstack([gram, right[:, None]])))], names=["line", "cells"])

    parts = learn.select("y", "stats").mapInArrow(sums, "line int, cells array<double>")
    # one row a line of the matrix and partition, added by position: partial sums first, then a bounded table to the driver
    cells = parts.select("line", F.posexplode("cells").alias("place", "cell")).groupBy("line", "place").agg(F.sum("cell").alias("cell")).toPandas()
    table = np.zeros((size, size + 1))
    table[cells["line"], cells["place"]] = cells["cell"]
    model.weights = np.linalg.solve(table[:, :size] + ridge * moments["n"] / size * np.eye(size), table[:, size])
    lo, hi = -0.5, 1.5

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            place = np.clip((model.raw(_matrix(b, "stats")) - lo) / (hi - lo) * BINS, 0, BINS - 1).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(place), b.column(0)], names=["bin", "y"])

    bins = tune.select("y", "stats").mapInArrow(spread, "bin int, y int").groupBy("bin").agg(F.count("y").alias("n"), F.sum("y").alias("ones")).orderBy("bin").toPandas()
    if bins.empty:
        model.edges, model.values = np.array([0.0, 1.0]), np.array([0.0, 1.0])
    else:
        model.edges = lo + (bins["bin"].to_numpy() + 0.5) * (hi - lo) / BINS
        model.values = isotonic(bins["ones"].to_numpy(float), bins["n"].to_numpy(float))
    return model


def classify(docs: DataFrame, labels: DataFrame, threshold: float = CUT) -> DataFrame:
    """doc_id, held_out, score, predicted: one row for each row of ``docs``."""
    stats = cut(document_statistics(docs))
    model = fit(stats, labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            score = model.score(_matrix(b, "stats")) if model else np.full(b.num_rows, 0.5)
            held = np.asarray(b.column(1)) == 0
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(held), pa.array(score), pa.array((score >= threshold).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    return stats.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")
