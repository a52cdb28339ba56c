"""Words of whole texts, found and hashed by numpy on Arrow's own buffers.

A word is ``[^\\x20\\x09-\\x0D]+``. All separators are single ASCII bytes, so the
search works on UTF-8 bytes. A word's hash is a polynomial of 64 bits over a
table of random byte codes, with a final mix; it does not depend on the place.
"""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK = 1 << 21
SHINGLE = 5

_SEP = np.zeros(256, bool)
_SEP[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective mix of 64-bit values."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def distinct(x: np.ndarray) -> np.ndarray:
    """Sorted distinct values (by sorting, which is faster here than numpy's hashed search)."""
    x = np.sort(x)
    if len(x) < 2:
        return x
    new = np.empty(len(x), bool)
    new[0] = True
    np.not_equal(x[1:], x[:-1], out=new[1:])
    return x[new]


def distinct_pairs(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct pairs (a[k], b[k]), sorted."""
    order = np.lexsort((b, a))
    a, b = a[order], b[order]
    new = np.ones(len(a), bool)
    new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    return a[new], b[new]


_CODES = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[str, np.ndarray] = {}


def _power(kind: str, n: int) -> np.ndarray:
    have = _powers.get(kind)
    if have is None or len(have) < n:
        step = np.full(max(n, CHUNK + 1), _BASE if kind == "up" else _INVERSE, np.uint64)
        step[0] = 1
        have = _powers[kind] = np.cumprod(step, dtype=np.uint64)
    return have


def release() -> None:
    """Give freed memory back to the system (the C library keeps it otherwise, in every worker of an executor)."""
    with contextlib.suppress(OSError, AttributeError):  # another C library has no such call
        ctypes.CDLL(None).malloc_trim(0)


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets (rows + 1) and bytes of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "")
    kind = np.int64 if pa.types.is_large_string(column.type) else np.int32
    _, offsets, data = column.buffers()
    if len(column) == 0 or offsets is None:
        return np.zeros(len(column) + 1, np.int64), np.zeros(0, np.uint8)
    at = np.frombuffer(offsets, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return at - at[0], raw[at[0] : at[-1]]


def chunks(at: np.ndarray, limit: int = CHUNK) -> Iterator[tuple[int, int]]:
    """Ranges of rows of about ``limit`` bytes; a longer text is a range of its own."""
    row, n = 0, len(at) - 1
    while row < n:
        end = max(row + 1, int(np.searchsorted(at, at[row] + limit, side="right")) - 1)
        yield row, end
        row = end


def word_spans(at: np.ndarray, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of all words; no word crosses a row's end. ``at[0]`` is 0."""
    inside = ~_SEP[data]
    start = inside.copy()
    start[1:] &= ~inside[:-1]
    heads = at[:-1][at[:-1] < len(data)]
    start[heads] = inside[heads]
    end = inside.copy()
    end[:-1] &= ~inside[1:]
    tails = at[1:][at[1:] > 0] - 1
    end[tails] = inside[tails]
    return np.flatnonzero(start), np.flatnonzero(end) + 1


def word_counts(at: np.ndarray, data: np.ndarray) -> np.ndarray:
    """Number of words of each row."""
    out = np.zeros(len(at) - 1, np.int64)
    for lo, hi in chunks(at):
        starts, _ = word_spans(at[lo : hi + 1] - at[lo], data[at[lo] : at[hi]])
        out[lo:hi] = np.diff(np.searchsorted(starts, at[lo : hi + 1] - at[lo]))
    return out


def _hash_span(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of words within one stretch of bytes."""
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_CODES[data] * _power("up", len(data) + 1)[: len(data)], dtype=np.uint64, out=total[1:])
    return mix((total[ends] - total[starts]) * _power("down", len(data) + 1)[starts] + (ends - starts).astype(np.uint64))


def hashed_words(at: np.ndarray, data: np.ndarray, lower: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hash, start and end of all words, and for each row the index of its first word (rows + 1)."""
    if lower:
        data = _LOWER[data]
    starts, ends = word_spans(at, data)
    first = np.searchsorted(starts, at)
    hashes = np.empty(len(starts), np.uint64)
    lo = 0
    while lo < len(starts):  # stretches of bounded size, cut between words
        hi = max(lo + 1, int(np.searchsorted(ends, starts[lo] + CHUNK, side="right")))
        off = starts[lo]
        hashes[lo:hi] = _hash_span(data[off : ends[hi - 1]], starts[lo:hi] - off, ends[lo:hi] - off)
        lo = hi
    return hashes, starts, ends, first


def rolled(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all windows of ``k`` words."""
    if len(words) < k:
        return np.zeros(0, np.uint64)
    n = len(words) - k + 1
    out = words[:n] + np.uint64(k)
    for i in range(1, k):
        out = mix(out) + words[i : i + n]
    return mix(out)


def shingle_sets(column: pa.Array, k: int = SHINGLE, low: bool = True) -> Iterator[np.ndarray]:
    """For each text the sorted distinct hashes of its ``k``-word shingles.

    A text of fewer words gives one value for its whole sequence, a text without
    words (or null) an empty array.
    """
    at, data = text_bytes(column)
    for lo, hi in chunks(at):
        words, _, _, first = hashed_words(at[lo : hi + 1] - at[lo], data[at[lo] : at[hi]], low)
        rolls = rolled(words, k)
        for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
            if b - a >= k:
                yield distinct(rolls[a : b - k + 1])
            else:
                yield rolled(words[a:b], b - a) if b > a else np.zeros(0, np.uint64)
    release()
