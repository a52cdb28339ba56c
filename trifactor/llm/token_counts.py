"""Edit-aware token counts: a tree over each document's pre-tokens that an edit updates in part.

A leaf is one white-space word: its pre-tokens and the white-space letter before them
(the first leaf may lack it). No pre-token crosses white space, so a text has as many
tokens as its leaves together. A segment tree holds letters and tokens of all subtrees.
An edit finds its leaves by letter offsets, joins them with the edited text, takes
in the leaf before if the joined piece no longer starts at white space, encodes
the piece anew and updates the sums above it. All other leaves keep their counts.

Trees can be kept as a table (``counted_trees``) and brought up to date from a table of
edits (``edited_trees``): stored leaves are not encoded again.

Null texts count as empty: no leaves, no tokens. Edits are clipped to the text; null
bounds or texts of edits make them void. Repeated rows and null ids are rows of their
own; an empty table gives no rows.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import PrefixEncoder, default_path, pieces

#: Letters of a leaf, at least; 1 makes every white-space word a leaf.
LEAF = 1
BLANK = " \t\n\r\x0b\x0c"
_WORDS = re.compile(f"(?s).[^{BLANK}]*")
#: Leaves whose counts a worker keeps.
KEPT_LEAVES = 300_000


class CountEncoder(PrefixEncoder):
    """Keeps only the number of ids of each pre-token, and of each leaf."""

    def __init__(self, path: str) -> None:
        super().__init__(path)
        self.leaves: dict[str, int] = {}

    def make(self, word) -> int:
        return 1 if isinstance(word, tuple) else len(self.words.ids(word))

    def count(self, text: str) -> int:
        found = self.leaves.get(text)
        if found is None:
            found = sum([sum(self.encode(piece)) for piece in pieces(text)])
            if len(text) <= 64:
                if len(self.leaves) >= KEPT_LEAVES:
                    self.leaves.clear()
                self.leaves[text] = found
        return found


@lru_cache(maxsize=2)
def counter(path: str) -> CountEncoder:
    return CountEncoder(path)


def leaves_of(text: str, size: int = LEAF) -> list[str]:
    """The text in leaves that begin at white space, each of at least ``size`` letters but the last."""
    words = _WORDS.findall(text)
    if size <= 1:
        return words
    out, held, letters = [], [], 0
    for x in words:
        if letters >= size:
            out.append("".join(held))
            held, letters = [], 0
        held.append(x)
        letters += len(x)
    return out + ["".join(held)] if held else out


class CountedText:
    """A text with its token count, kept up to date under edits."""

    def __init__(self, text: str | None, count: Callable[[str], int], size: int = LEAF, stored: tuple[list[str], list[int]] | None = None) -> None:
        self.count, self.size = count, size
        self.encoded = 0
        if stored is not None:
            self._build(*stored)
        else:
            leaves = leaves_of(text or "", size)
            self._build(leaves, [count(t) for t in leaves])
            self.encoded = len(leaves)

    def _tokens(self, leaf: str) -> int:
        self.encoded += 1
        return self.count(leaf)

    def _build(self, leaves: list[str], tokens: list[int]) -> None:
        self.width = width = 1 << max(0, (len(leaves) - 1).bit_length())
        self.leaves = leaves + [""] * (width - len(leaves))
        self.letters, self.tokens = np.zeros(2 * width, np.int64), np.zeros(2 * width, np.int64)
        self.letters[width : width + len(leaves)] = [len(t) for t in leaves]
        self.tokens[width : width + len(leaves)] = tokens
        while width > 1:  # a level of the tree at a time
            for sums in (self.letters, self.tokens):
                sums[width // 2 : width] = sums[width : 2 * width : 2] + sums[width + 1 : 2 * width : 2]
            width //= 2

    def _sum(self, node: int) -> None:
        self.letters[node] = self.letters[2 * node] + self.letters[2 * node + 1]
        self.tokens[node] = self.tokens[2 * node] + self.tokens[2 * node + 1]

    @property
    def text(self) -> str:
        return "".join(self.leaves)

    @property
    def total(self) -> int:
        return int(self.tokens[1])

    def __len__(self) -> int:
        return int(self.letters[1])

    def _find(self, at: int) -> tuple[int, int]:
        """Leaf that holds the letter at ``at`` (the last one, at the end) and the letters before that leaf."""
        node, before = 1, 0
        while node < self.width:
            node *= 2
            if at >= before + self.letters[node] and self.letters[node + 1]:
                before += self.letters[node]
                node += 1
        return node - self.width, int(before)

    def _set(self, leaf: int, text: str, tokens: int) -> None:
        node = leaf + self.width
        self.leaves[leaf], self.letters[node], self.tokens[node] = text, len(text), tokens
        while node > 1:
            node //= 2
            self._sum(node)

    def replace(self, start: int, end: int, new: str) -> int:
        """Put ``new`` in place of the letters from ``start`` to ``end``; returns the new token count."""
        start = max(0, min(start, len(self)))
        end = max(start, min(end, len(self)))
        first, before = self._find(start)
        last, last_before = self._find(max(start, end - 1))
        joined = self.leaves[first][: start - before] + new + self.leaves[last][end - last_before :]
        while first and joined[:1] not in BLANK:  # boundary context: a word may now reach back into the leaf before
            first -= 1
            joined = self.leaves[first] + joined
        for leaf in range(first + 1, last + 1):
            if self.leaves[leaf]:
                self._set(leaf, "", 0)
        if len(joined) > 8 * self.size and joined.count(" ") + joined.count("\n") > 8:
            self._split(first, joined)
        else:
            self._set(first, joined, self._tokens(joined) if joined else 0)
        return self.total

    def _split(self, leaf: int, text: str) -> None:
        """A leaf that has grown to many words is cut again; the others move with their counts."""
        old = self.tokens[self.width :].tolist()
        fresh = leaves_of(text, self.size)
        kept = [(t, n) for t, n in zip(self.leaves[:leaf], old[:leaf], strict=True) if t] + [(t, self._tokens(t)) for t in fresh]
        kept += [(t, n) for t, n in zip(self.leaves[leaf + 1 :], old[leaf + 1 :], strict=True) if t]
        self._build([t for t, _ in kept], [n for _, n in kept])

    def stored(self) -> tuple[list[str], list[int]]:
        """Leaves and their tokens, from which the tree can be made again without encoding."""
        kept = [(t, int(n)) for t, n in zip(self.leaves, self.tokens[self.width :], strict=True) if t]
        return [t for t, _ in kept], [n for _, n in kept]


def standing_edits(n: int) -> list[tuple[int, int, str]]:
    """The query's edits of a text of ``n`` letters: an insertion, a deletion that joins words, a replacement at the end."""
    return [(n // 3, n // 3, "Edited passage, "), (n // 2, n // 2 + 7, ""), (max(0, n - 5), n, "the end")]


def count_with_edits(
    docs: DataFrame, edits: Callable[[int], list[tuple[int, int, str]]] = standing_edits, path: str | None = None, size: int = LEAF
) -> DataFrame:
    """doc_id, n_tokens (of the whole text), n_tokens_edited (after ``edits`` one after another), n_leaves, n_encoded_again: one row for each input row.

    ``edits`` gets the number of letters and returns (start, end, new text) triples;
    each counts letters in the text as the edits before it have left it.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(path or default_path()).count
        for b in batches:
            rows = []
            for text in b.column(1).to_pylist():
                tree = CountedText(text, count, size)
                whole, leaves = tree.total, tree.encoded
                for start, end, new in edits(len(tree)):
                    tree.replace(start, end, new)
                rows.append((whole, tree.total, leaves, tree.encoded - leaves))
            columns = list(zip(*rows, strict=True)) if rows else [(), (), (), ()]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, pa.int64()) for c in columns)], names=["doc_id", "n_tokens", "n_tokens_edited", "n_leaves", "n_encoded_again"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(
        run, "doc_id long, n_tokens long, n_tokens_edited long, n_leaves long, n_encoded_again long"
    )


TREE = "doc_id long, leaves array<string>, tokens array<int>, n_tokens long"


def counted_trees(docs: DataFrame, path: str | None = None, size: int = LEAF) -> DataFrame:
    """doc_id, leaves, tokens, n_tokens: the trees' leaves, to be written and kept beside the documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(path or default_path()).count
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                part = b.slice(lo, 500)
                trees = [CountedText(t, count, size) for t in part.column(1).to_pylist()]
                yield _tree_rows(part.column(0), trees)

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, TREE)


def _tree_rows(ids: pa.Array, trees: list[CountedText]) -> pa.RecordBatch:
    kept = [t.stored() for t in trees]
    columns = [pa.array([k[0] for k in kept], pa.list_(pa.string())), pa.array([k[1] for k in kept], pa.list_(pa.int32())), pa.array([t.total for t in trees], pa.int64())]
    return pa.RecordBatch.from_arrays([ids, *columns], names=["doc_id", "leaves", "tokens", "n_tokens"])


def edited_trees(trees: DataFrame, edits: DataFrame, path: str | None = None, size: int = LEAF) -> DataFrame:
    """The kept trees after the edits (doc_id, seq, start, stop, text) of their documents in order of seq, and n_encoded, the leaves encoded again.

    Documents without edits pass unchanged. Edits of ids that no tree has are void; trees of one id all get its edits.
    """
    good = edits.where("doc_id IS NOT NULL AND start IS NOT NULL AND stop IS NOT NULL AND text IS NOT NULL")
    lists = good.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.sort_array(F.collect_list(F.struct("seq", "start", "stop", F.col("text").alias("put")))).alias("edits"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(path or default_path()).count
        for b in batches:
            made = []
            for leaves, tokens, todo in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(4).to_pylist(), strict=True):
                tree = CountedText(None, count, size, (leaves, tokens))
                for e in todo or ():
                    tree.replace(e["start"], e["stop"], e["put"])
                made.append(tree)
            rows = _tree_rows(b.column(0), made)
            yield pa.RecordBatch.from_arrays([*rows.columns, pa.array([t.encoded for t in made], pa.int64())], names=[*rows.schema.names, "n_encoded"])

    return trees.select("doc_id", "leaves", "tokens", "n_tokens").join(lists, "doc_id", "left").select("doc_id", "leaves", "tokens", "n_tokens", "edits").mapInArrow(run, TREE + ", n_encoded long")
