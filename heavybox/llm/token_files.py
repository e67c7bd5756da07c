"""Token files: directly addressable codes with random access to any token.

An id is split into chunks of 8 bits. Level 1 holds the lowest chunk of every id, level 2 the next chunk of
those ids that have one, and so on. A bitmap for each level says which of its entries go on in the next, and a
directory of running counts every 512 bits turns a position into the position in the next level: token i of a
file is read with one byte, one bit and one count for each level, and nothing else is decoded.

A file (little-endian): the magic ``HBDAC001``; uint64 numbers of documents, tokens and levels; then for each
section its uint64 offset and length; then the sections: document ids (int64), flags of null ids (uint8), first
token of each document and the end (uint64), and for each level its chunks, its bitmap and its directory
(uint32). Ends of documents are part of the ids.

Rows are dealt by ranges of the key and sorted, each task encodes and streams its documents into files of about
``file_tokens``, moved into place when whole. The manifest is a Parquet table whose commit decides which files
count. Global token numbers are running sums over the manifest, first by part, then within it, so no task
sees more than a row for each part.

Edge cases: a null or empty text is just the end id; a null id sorts first and comes back null; rows that repeat
an id stay apart, ordered by text; an empty table makes no rows; further columns are ignored.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .encoder import encoder
from .shared import new_file, new_folder, open_random, save_table
from .textkit import frugal

MAGIC = b"HBDAC001"
BLOCK_BITS = 512
MANIFEST = "path string, part int, seq int, documents bigint, tokens bigint"
LOCATED = "doc_id bigint, path string, local_start bigint, n_tokens bigint, ids_crc32 bigint, base bigint"


def _levels(ids: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(chunks, bitmap, directory) of each level."""
    out, rest = [], ids.astype(np.uint32)
    while True:
        more = rest >> 8
        on = more > 0
        bits = np.packbits(on, bitorder="little")
        ones = np.add.reduceat(on, np.arange(0, len(on), BLOCK_BITS), dtype=np.int64) if len(on) else np.zeros(0, np.int64)
        out.append(((rest & 0xFF).astype(np.uint8), bits, np.concatenate([[0], np.cumsum(ones)])[:-1].astype(np.uint32) if len(ones) else np.zeros(0, np.uint32)))
        rest = more[on]
        if not len(rest):
            return out


def encode_file(doc_ids: list[int | None], counts: np.ndarray, ids: np.ndarray) -> bytes:
    known = np.array([x if x is not None else 0 for x in doc_ids], np.int64)
    absent = np.array([x is None for x in doc_ids], np.uint8)
    sections = [known, absent, np.concatenate([[0], np.cumsum(counts)]).astype(np.uint64)]
    levels = _levels(ids)
    for level in levels:
        sections += level
    body = [s.tobytes() for s in sections]
    at = len(MAGIC) + 24 + 16 * len(body)
    head = [MAGIC, struct.pack("<3Q", len(doc_ids), len(ids), len(levels))]
    for b in body:
        head.append(struct.pack("<2Q", at, len(b)))
        at += len(b)
    return b"".join(head + body)


class TokenFile:
    """Reads one file; ``source`` is anything with seek and read, and only the bytes asked for are read."""

    def __init__(self, source):
        self.source = source
        head = self._bytes(0, len(MAGIC) + 24)
        if head[:8] != MAGIC:
            raise ValueError("not a token file")
        self.documents, self.tokens, self.levels = struct.unpack("<3Q", head[8:])
        n = 3 + 3 * self.levels
        flat = struct.unpack(f"<{2 * n}Q", self._bytes(len(head), 16 * n))
        self.sections = list(zip(flat[::2], flat[1::2], strict=True))

    def _bytes(self, at: int, n: int) -> bytes:
        self.source.seek(at)
        out = self.source.read(n)
        if len(out) != n:
            raise ValueError("a token file ends early")
        return out

    def _array(self, k: int, kind, first: int = 0, n: int | None = None) -> np.ndarray:
        at, size = self.sections[k]
        width = np.dtype(kind).itemsize
        n = size // width - first if n is None else n
        return np.frombuffer(self._bytes(at + first * width, n * width), kind)

    def document_table(self) -> tuple[list[int | None], np.ndarray]:
        ids, absent = self._array(0, np.int64).tolist(), self._array(1, np.uint8)
        return [None if a else i for i, a in zip(ids, absent, strict=True)], self._array(2, np.uint64).astype(np.int64)

    def token(self, i: int) -> int:
        """Token i by its address, without decoding a block."""
        if not 0 <= i < self.tokens:
            raise IndexError(i)
        value = shift = 0
        for level in range(self.levels):
            value |= int(self._array(3 + 3 * level, np.uint8, i, 1)[0]) << shift
            block = i // BLOCK_BITS
            bits = np.unpackbits(self._array(4 + 3 * level, np.uint8, block * BLOCK_BITS // 8, (i % BLOCK_BITS) // 8 + 1), bitorder="little")
            if not bits[i % BLOCK_BITS]:
                break
            i = int(self._array(5 + 3 * level, np.uint32, block, 1)[0]) + int(bits[: i % BLOCK_BITS].sum())
            shift += 8
        return value

    def range(self, first: int, last: int) -> np.ndarray:
        """Tokens first to last - 1: a slice of each level."""
        out, at, shift, owner = np.zeros(max(0, last - first), np.uint32), first, 0, None
        for level in range(self.levels):
            n = last - at
            if n <= 0:
                break
            chunk = self._array(3 + 3 * level, np.uint8, at, n).astype(np.uint32) << np.uint32(shift)
            if owner is None:
                out |= chunk
            else:
                out[owner] |= chunk
            block = at // BLOCK_BITS
            bits = np.unpackbits(self._array(4 + 3 * level, np.uint8, block * BLOCK_BITS // 8, (last + 7) // 8 - block * BLOCK_BITS // 8), bitorder="little")
            skip = at - block * BLOCK_BITS
            on = np.flatnonzero(bits[skip : skip + n])
            owner = on if owner is None else owner[on]
            at = int(self._array(5 + 3 * level, np.uint32, block, 1)[0]) + int(bits[:skip].sum())
            last = at + len(on)
            shift += 8
        return out


def _write(folder: str, tokenizer: str | None, end_id: int, file_tokens: int):
    @frugal
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        bpe = encoder(tokenizer)
        docs, sizes, parts, held, done = [], [], [], 0, []

        def flush():
            nonlocal docs, sizes, parts, held
            path = f"{folder}/part-{part:06d}-{len(done):06d}-{uuid.uuid4().hex}.dac"
            with new_file(path) as out:
                out.write(encode_file(docs, np.concatenate(sizes), np.concatenate(parts)))
            done.append((path, part, len(done), len(docs), held))
            docs, sizes, parts, held = [], [], [], 0

        for batch in batches:
            keys = batch.column(0).to_pylist()
            for row, counts, ids in bpe.encode(batch.column(1)):
                ends = np.cumsum(counts)
                docs += keys[row : row + len(counts)]
                sizes.append(counts + 1)
                parts.append(np.insert(ids, ends, np.uint32(end_id)))
                held += len(ids) + len(counts)
                if held >= file_tokens:
                    flush()
        if docs:
            flush()
        kinds = (pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in done], k) for i, k in enumerate(kinds)], ["path", "part", "seq", "documents", "tokens"])

    return write


def write_token_files(
    docs: DataFrame, folder: str | None = None, *, key: str = "doc_id", text: str = "text", tokenizer: str | None = None, end_id: int = 0,
    file_tokens: int = 1 << 22, parts: int | None = None,
) -> DataFrame:
    """Encodes docs in ascending order of key; returns the manifest. ``tokenizer`` is a file of the tokenizers
    library that every executor can read (default: the public 50k byte-level vocabulary)."""
    spark = docs.sparkSession
    folder = folder or new_folder(spark, "tokens")
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(F.col(key).cast("bigint").alias("doc_id"), F.col(text).alias("text"))
    dealt = rows.repartitionByRange(parts, F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    return save_table(dealt.mapInArrow(_write(folder, tokenizer, end_id, file_tokens), MANIFEST), "token-manifest")


def with_bases(manifest: DataFrame) -> DataFrame:
    """manifest with ``base``: the tokens in all files before. Two levels: parts first, then files of a part."""
    totals = manifest.groupBy("part").agg(F.sum("tokens").alias("_t"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each part
    starts = totals.select("part", F.coalesce(F.sum("_t").over(before), F.lit(0)).alias("_start"))
    within = Window.partitionBy("part").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    return manifest.withColumn("_in", F.coalesce(F.sum("tokens").over(within), F.lit(0))).join(starts, "part").withColumn("base", F.col("_start") + F.col("_in")).drop("_start", "_in")


def read_token_files(spark: SparkSession, manifest: DataFrame) -> DataFrame:
    """doc_id, path, local_start, n_tokens, ids_crc32, base of every document, from the files; its global start
    is base + local_start."""

    @frugal
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                with open_random(path) as source:
                    file = TokenFile(source)
                    ids, at = file.document_table()
                    every = file.range(0, file.tokens).astype("<u4")
                    crc = [zlib.crc32(every[a:b]) for a, b in zip(at[:-1], at[1:], strict=True)]
                    n = len(ids)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(ids, pa.int64()), pa.array([path] * n, pa.string()), pa.array(at[:-1], pa.int64()), pa.array(np.diff(at), pa.int64()), pa.array(crc, pa.int64()), pa.array([base] * n, pa.int64())],
                        ["doc_id", "path", "local_start", "n_tokens", "ids_crc32", "base"],
                    )

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return with_bases(manifest).select("path", "base").repartition(parts, "path").mapInArrow(read, LOCATED)


def token_documents(docs: DataFrame, **options) -> DataFrame:
    """Writes docs as token files, reads the files back: doc_id, start, n_tokens, ids_crc32, path, local_start."""
    back = read_token_files(docs.sparkSession, write_token_files(docs, **options))
    return back.select("doc_id", (F.col("base") + F.col("local_start")).alias("start"), "n_tokens", "ids_crc32", "path", "local_start")
