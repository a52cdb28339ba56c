"""Token ids as flat files of unsigned integers with 64-bit document offsets.

Documents are ranged by id, each range is encoded in order and written to three
files: ``.ids`` (little-endian unsigned integers of 2 or 4 bytes), ``.off``
(little-endian 64-bit places of the documents' first ids, one more at the end)
and ``.doc`` (their doc_ids, 64 bits; the null ones come first, as 0).
The place of a range in the whole is a prefix sum over the manifest. Files are
read by memory map (or by ranges, where the store is not a local folder).

A task writes under a name of its own and reports it; only reported files count,
so a repeated or speculative task leaves no harm. Null texts count as empty and
have the end id alone; null ids come first; rows of the same id follow each other
in the order of their texts; an empty table gives no files and no rows.
"""

from __future__ import annotations

import os
import uuid
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.fs
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from .bpe import CACHE_WORDS, PLAIN, TextEncoder, default_path, pieces
from .storage import cut, scale_partitions, shared_dir

END_ID = 2
#: Pre-tokens whose ids a worker keeps.
KEPT_WORDS = 700_000
MANIFEST = "part int, file string, n_docs long, n_tokens long, n_null long"


class LibraryEncoder(TextEncoder):
    """Texts encoded by the tokenizers library, which is asked once for each distinct pre-token.

    Pre-tokens are independent of each other, so the ids of a text are those of its
    pre-tokens in a row; texts with code points beyond the plain ones go to the library whole.
    """

    def __init__(self, path: str, end_id: int, cache_words: int = CACHE_WORDS) -> None:
        super().__init__(path, cache_words)
        self.slow.no_truncation()
        self.slow.no_padding()
        self.end = self.packed([end_id])

    @staticmethod
    def packed(ids: list[int]) -> bytes:
        return array("I", ids).tobytes()

    def documents(self, texts: list[str | None]) -> Iterator[bytes]:
        """Ids of whole texts as unsigned 32-bit integers, each with the end id; unknown pre-tokens of all texts are encoded in one call."""
        split = []
        for text in texts:
            parts: list = []
            for piece in pieces(text or ""):
                if piece.isascii() or PLAIN.fullmatch(piece):
                    parts += self.pre_tokens(piece)
                else:
                    parts.append((piece,))
            split.append(parts)
        young, old = self.young, self.old
        fresh = []
        for parts in split:
            for word in parts:
                if word not in young:
                    young[word] = old.get(word)
                    if young[word] is None:
                        fresh.append(word)
        found = self.slow.encode_batch([w[0] if isinstance(w, tuple) else w for w in fresh], add_special_tokens=False) if fresh else []
        for word, made in zip(fresh, found, strict=True):
            young[word] = self.packed(made.ids)
        for parts in split:
            yield b"".join([young[w] for w in parts]) + self.end
        for word in [w for w in fresh if isinstance(w, tuple)]:  # whole texts are not worth keeping
            del young[word]
        if len(young) >= self.limit // 2:
            self.old, self.young = young, {}


@lru_cache(maxsize=1)
def library_encoder(path: str, end_id: int) -> LibraryEncoder:
    return LibraryEncoder(path, end_id, KEPT_WORDS)


def _open(folder: str) -> tuple[pyarrow.fs.FileSystem, str]:
    return pyarrow.fs.FileSystem.from_uri(folder)


def write_token_files(docs: DataFrame, folder: str | None = None, path: str | None = None, end_id: int = END_ID, width: int | None = None, parts: int | None = None) -> tuple[DataFrame, str, int]:
    """Encode whole texts in ascending order of doc_id and write the files.

    Returns the manifest (part, file, n_docs, n_tokens, n_null, base_doc, base_token),
    the folder and the width: 4 or 2 bytes an id. By default it is 2 where the
    vocabulary fits.
    """
    spark = docs.sparkSession
    folder = folder or shared_dir(spark)
    fs, root = _open(folder)
    fs.create_dir(root)
    parts = parts or scale_partitions(spark)
    name = path or default_path()
    width = width or (2 if max(Tokenizer.from_file(name).get_vocab_size(), end_id + 1) <= 1 << 16 else 4)

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # one core a task
        encode = library_encoder(name, end_id)
        store, place = _open(folder)
        own = uuid.uuid4().hex
        n_docs = n_null = at = 0
        ids = offsets = names = None
        part = -1
        for b in batches:
            part = b.column(0)[0].as_py()
            if ids is None:
                ids, offsets, names = (store.open_output_stream(f"{place}/{own}.{kind}") for kind in ("ids", "off", "doc"))
            names.write(pc.fill_null(b.column(1), 0).to_numpy().astype("<i8").tobytes())
            n_null += b.column(1).null_count
            for lo in range(0, b.num_rows, 500):
                starts = []
                for found in encode.documents(b.column(2).slice(lo, 500).to_pylist()):
                    if width == 2:
                        found = np.frombuffer(found, "<u4").astype("<u2").tobytes()
                    ids.write(found)
                    starts.append(at)
                    at += len(found) // width
                offsets.write(np.array(starts, "<u8").tobytes())
                n_docs += len(starts)
        if ids is not None:
            offsets.write(np.array([at], "<u8").tobytes())
            for f in (ids, offsets, names):
                f.close()
            yield pa.RecordBatch.from_arrays(
                [pa.array([part], pa.int32()), pa.array([own]), *(pa.array([n], pa.int64()) for n in (n_docs, at, n_null))],
                names=["part", "file", "n_docs", "n_tokens", "n_null"],
            )

    ranged = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).repartitionByRange(parts, "doc_id")
    ordered = ranged.sortWithinPartitions("doc_id", "text").select(F.spark_partition_id().alias("part"), "doc_id", "text")
    manifest = cut(ordered.mapInArrow(write, MANIFEST))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row a file
    return cut(
        manifest.withColumn("base_doc", F.coalesce(F.sum("n_docs").over(before), F.lit(0)).cast("long")).withColumn(
            "base_token", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)).cast("long")
        )
    ), folder, width


def _bytes(store: pyarrow.fs.FileSystem, path: str, kind: str) -> np.ndarray:
    """A file's numbers: mapped into memory where the store is a local folder, else read."""
    if isinstance(store, pyarrow.fs.LocalFileSystem):
        return np.memmap(path, kind, "r")
    with store.open_input_file(path) as f:
        return np.frombuffer(f.read(), kind)


def read_token_files(manifest: DataFrame, folder: str, width: int) -> DataFrame:
    """doc_id, place (of the document in the order written), start (ids of all documents before it), n_tokens, ids_crc32 (of the ids as unsigned 32-bit), from the files."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = _open(folder)
        for b in batches:
            for row in b.to_pylist():
                off = _bytes(store, f"{root}/{row['file']}.off", "<u8")
                ids = _bytes(store, f"{root}/{row['file']}.ids", f"<u{width}")
                names = _bytes(store, f"{root}/{row['file']}.doc", "<i8")
                for lo in range(0, row["n_docs"], 20_000):
                    edges = np.asarray(off[lo : min(lo + 20_000, row["n_docs"]) + 1]).astype(np.int64)
                    sums = [zlib.crc32(ids[a:z].astype("<u4").tobytes()) for a, z in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)]
                    own = np.asarray(names[lo : lo + len(sums)])
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array(own, mask=np.arange(lo, lo + len(sums)) < row["n_null"]),
                            pa.array(np.arange(lo, lo + len(sums)) + row["base_doc"]),
                            pa.array(edges[:-1] + row["base_token"]),
                            pa.array(np.diff(edges)),
                            pa.array(sums, pa.int64()),
                        ],
                        names=["doc_id", "place", "start", "n_tokens", "ids_crc32"],
                    )

    spread = manifest.select("part", "file", "n_docs", "n_tokens", "n_null", "base_doc", "base_token")
    return spread.repartition(scale_partitions(manifest.sparkSession), "file").mapInArrow(read, "doc_id long, place long, start long, n_tokens long, ids_crc32 long")
