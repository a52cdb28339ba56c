"""BPE encoding and decoding with the vocabulary of a public tokenizer file.

A pre-token is encoded by dynamic programming over its prefixes. All vocabulary
entries that end at a place are found by an automaton over the vocabulary; among
them exactly one can be the last token of that prefix's encoding, and it is the
one that is compatible with the last token of the prefix before it. That token
is stored; the ids are read off by following the stored tokens backwards.

Two adjacent tokens are compatible if BPE, run on their joint text, would keep
the border between them. Tokens at the border appear and vanish as merges come
in order of rank: those down the right edge of the first token's merge tree and
down the left edge of the second's. The pair is incompatible if two such tokens
that stand there at the same time form a merge of a rank before either vanishes.

Null texts count as empty; an empty text has no ids and decodes to the empty
text. Very long texts are split at white space, which no pre-token crosses.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator
from functools import lru_cache

import ahocorasick
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Tokenizer

TOKENIZER = "word_bpe_49k.json"
#: Words kept by each Python worker; when full, the older half goes.
CACHE_WORDS = 400_000
END = "\x00"

#: The pattern of the tokenizer file's Split, written for lower-case texts of ASCII and of Latin letters, and for all texts.
ASCII_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[a-z]+|[0-9]|[^\t-\r a-z0-9]+"
LATIN_PATTERN = (
    r"'s|'t|'re|'ve|'m|'ll|'d|[a-z\xaa\xb5\xba\xdf-\xf6\xf8-\u017f]+|[0-9\xb2\xb3\xb9\xbc-\xbe]"
    r"|[^\t-\r \x85\xa0a-z0-9\xaa\xb5\xba\xdf-\xf6\xf8-\u017f\xb2\xb3\xb9\xbc-\xbe]+"
)
WIDE_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000\p{L}\p{N}]+"
#: Code points whose lower case and composition are the same one by one in every library: ASCII, Latin letters, Cyrillic, dashes and quotes, CJK.
LATIN = re.compile(r"[\x00-\u012f\u0131-\u017f]*+")
PLAIN = regex.compile(r"[\x00-\u012f\u0131-\u024f\u0400-\u0482\u2010-\u2027\u20ac\u4e00-\u9fa5]*+")


def default_path() -> str:
    from trifactor import _tokenizer_assets

    return _tokenizer_assets.path(TOKENIZER)


def byte_letters() -> list[str]:
    """The printable stand-in of each byte: itself where printable Latin-1, else the next free code point from 256."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out = {b: chr(b) for b in shown}
    out |= {b: chr(256 + n) for n, b in enumerate(b for b in range(256) if b not in out)}
    return [out[b] for b in range(256)]


class PairRules:
    """Merge trees of the vocabulary and the test whether two adjacent tokens stay apart."""

    def __init__(self, vocab: dict[str, int], merges: list) -> None:
        self.rank: dict[tuple[int, int], int] = {}
        self.parts: dict[int, tuple[int, int]] = {}
        self.born: dict[int, int] = {}
        for at, merge in enumerate(merges):
            left, right = merge if isinstance(merge, (list, tuple)) else merge.split(" ")
            pair, made = (vocab[left], vocab[right]), vocab[left + right]
            self.rank.setdefault(pair, at)
            if made not in self.parts:
                self.parts[made], self.born[made] = pair, at
        self._apart: dict[tuple[int, int], bool] = {}
        self._whole: dict[int, bool] = {}
        self.edges: tuple[dict, dict] = ({}, {})

    def edge(self, token: int, side: int) -> list[tuple[int, float]]:
        """Tokens down one edge of a merge tree with the rank at which each vanishes into the one above it."""
        found = self.edges[side].get(token)
        if found is None:
            found, gone, t = [], float("inf"), token
            while True:
                found.append((t, gone))
                if t not in self.parts:
                    break
                gone, t = self.born[t], self.parts[t][side]
            self.edges[side][token] = found
        return found

    def _kept(self, a: int, b: int, until: float) -> bool:
        rank = self.rank
        for left, left_gone in self.edge(a, 1):
            for right, right_gone in self.edge(b, 0):
                at = rank.get((left, right))
                # the same merge further left comes first, so a tie with the left token's end is no clash
                if at is not None and at < until and at < left_gone and at <= right_gone:
                    return False
        return True

    def apart(self, a: int, b: int) -> bool:
        found = self._apart.get((a, b))
        if found is None:
            if len(self._apart) > 2_000_000:
                self._apart.clear()
            found = self._apart[a, b] = self._kept(a, b, float("inf"))
        return found

    def whole(self, token: int) -> bool:
        """Whether BPE on the token's own text ends in the token itself."""
        found = self._whole.get(token)
        if found is None:
            if token in self.parts:
                a, b = self.parts[token]
                found = self.whole(a) and self.whole(b) and self._kept(a, b, self.born[token])
            else:
                found = True
            self._whole[token] = found
        return found


class WordEncoder:
    """Ids of pre-tokens by the prefix programme; decimal strings and token texts beside them."""

    def __init__(self, path: str) -> None:
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.names = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.special.items()}
        self.suffix = model["end_of_word_suffix"] or ""
        self.rules = PairRules(self.vocab, model["merges"])
        self.letters = byte_letters()
        self.ascii = str.maketrans({chr(b): self.letters[b] for b in range(128)})
        self.finder = ahocorasick.Automaton()
        for token, i in self.vocab.items():
            if self.rules.whole(i):
                end = token.endswith(self.suffix) and len(token) > len(self.suffix)
                key = token[: -len(self.suffix)] + END if end else token
                self.finder.add_word(key, (len(key), i))
        self.finder.make_automaton()

    def ids(self, word: str) -> list[int]:
        """Ids of one pre-token."""
        shown = word.translate(self.ascii) if word.isascii() else "".join([self.letters[b] for b in word.encode("utf-8", "replace")])
        n = len(shown)
        last: list[tuple[int, int] | None] = [None] * (n + 2)
        apart = self.rules.apart
        ends: list[list[tuple[int, int]]] = [[] for _ in range(n + 2)]
        for at, hit in self.finder.iter(shown + END):
            ends[at + 1].append(hit)
        # the last letter exists only with the end mark, so place n has no encoding of its own
        for at in (*range(1, n), n + 1):
            for size, token in ends[at]:
                before = at - size
                if before == 0:
                    last[at] = (0, token)
                    break
                held = last[before]
                if held is not None and before != n and apart(held[1], token):
                    last[at] = (before, token)
                    break
        out, at = [], n + 1
        while at:
            at, token = last[at]
            out.append(token)
        out.reverse()
        return out


class TextEncoder:
    """Whole texts: pre-tokens as the tokenizer file has them, each looked up or encoded once."""

    def __init__(self, path: str, cache_words: int = CACHE_WORDS) -> None:
        self.slow = Tokenizer.from_file(path)
        self.special = {t.content: i for i, t in self.slow.get_added_tokens_decoder().items()}
        self.marks = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self.ascii = re.compile(ASCII_PATTERN)
        self.latin = re.compile(LATIN_PATTERN)
        self.wide = regex.compile(WIDE_PATTERN)
        self.limit = cache_words
        self.young: dict = {}
        self.old: dict = {}

    def pre_tokens(self, text: str) -> list[str]:
        """Pre-tokens in order; special tokens stand as tuples (text,)."""
        parts = self.marks.split(text) if self.marks and "<|" in text else [text]
        if len(parts) == 1:
            return self._plain(text)
        out: list = []
        for k, part in enumerate(parts):
            out += [(part,)] if k % 2 else self._plain(part)
        return out

    def _plain(self, text: str) -> list[str]:
        if text.isascii():
            return self.ascii.findall(text.lower())
        if LATIN.fullmatch(text):
            return self.latin.findall(text.lower())
        if PLAIN.fullmatch(text):
            return self.wide.findall(text.lower())
        shown = self.slow.normalizer.normalize_str(text)
        return [shown[a:b] for _, (a, b) in self.slow.pre_tokenizer.pre_tokenize_str(shown)]

    def make(self, word):
        """What is kept for a pre-token (or for a special token, given as a tuple)."""
        raise NotImplementedError

    def look(self, word):
        found = self.young.get(word)
        if found is None:
            found = self.old.get(word)
            if found is None:
                found = self.make(word)
            if len(self.young) >= self.limit // 2:
                self.old, self.young = self.young, {}
            self.young[word] = found
        return found

    def encode(self, text: str) -> list:
        """What ``make`` has for each pre-token of a text."""
        young, look = self.young, self.look
        out = []
        for w in self.pre_tokens(text):
            found = young.get(w)
            if found is None:
                found = look(w)
                young = self.young
            out.append(found)
        return out


class PrefixEncoder(TextEncoder):
    """Texts encoded by the prefix programme; keeps (number of ids, decimal ids, token texts), the latter two joined by a space."""

    def __init__(self, path: str, cache_words: int = CACHE_WORDS) -> None:
        super().__init__(path, cache_words)
        self.words = WordEncoder(path)

    def make(self, word) -> tuple[int, str, str]:
        ids = [self.special[word[0]]] if isinstance(word, tuple) else self.words.ids(word)
        names = self.words.names
        return len(ids), " ".join(map(str, ids)), " ".join([names[i] for i in ids])


def pieces(text: str, size: int = 1 << 20) -> Iterator[str]:
    """A long text cut at spaces, where no pre-token, composition or special token reaches across."""
    at = 0
    while len(text) - at > size:
        cut = text.rfind(" ", at + 1, at + size)
        if cut < 0:
            cut = text.find(" ", at + size)
            if cut < 0:
                break
        yield text[at:cut]
        at = cut
    yield text[at:]


@lru_cache(maxsize=2)
def encoder(path: str) -> PrefixEncoder:
    """One encoder a worker process."""
    return PrefixEncoder(path)


def encode_ids(text: str | None, path: str | None = None) -> list[int]:
    """Ids of a whole text (null: none)."""
    e = encoder(path or default_path())
    return [int(i) for part in pieces(text or "") for _, ids, _ in e.encode(part) for i in ids.split()]


def decode_ids(ids: list[int], path: str | None = None) -> str:
    """The library's decode without skipping special tokens: token texts joined by one space."""
    names = encoder(path or default_path()).words.names
    return " ".join([names[i] for i in ids])


def encode_documents(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids (array of int), decoded: whole texts encoded and decoded again, one row for each input row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                part = b.slice(lo, 500)
                ids = [encode_ids(t, path) for t in part.column(1).to_pylist()]
                decoded = [decode_ids(x, path) for x in ids]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids, pa.list_(pa.int32())), pa.array(decoded, pa.string())], names=["doc_id", "ids", "decoded"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, ids array<int>, decoded string")


def encoding_digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: the digests of ``encode_documents`` without carrying its arrays."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = encoder(path or default_path())
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                part = b.slice(lo, 500)
                count, ids_hex, text_hex = [], [], []
                for text in part.column(1).to_pylist():
                    n, ids, shown, gap = 0, hashlib.sha256(), hashlib.sha256(), b""
                    for piece in pieces(text or ""):
                        found = e.encode(piece)
                        if found:
                            n += sum([x[0] for x in found])
                            ids.update(gap + " ".join([x[1] for x in found]).encode())
                            shown.update(gap + " ".join([x[2] for x in found]).encode())
                            gap = b" "
                    count.append(n)
                    ids_hex.append(ids.hexdigest())
                    text_hex.append(shown.hexdigest())
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(count, pa.int64()), pa.array(ids_hex), pa.array(text_hex)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(
        run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
    )
