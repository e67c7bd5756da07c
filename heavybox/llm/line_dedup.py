"""Line deduplication with a once-seen and a twice-seen Bloom filter.

A line's key is the line without blanks at its ends, A-Z lower-cased. Keys of at least ``min_chars`` code points
in at least ``min_documents`` documents lose all their lines except in the document with the largest id.

1. Each slice of texts gives the 64-bit hashes of its distinct long keys with their numbers of documents. Segments are
   ranges of hashes of about ``segment_keys`` keys, and as many as the keys need; there is no bound on them.
2. The owner of a segment streams its hashes through two Bloom filters: a hash found in the once-seen filter
   goes into the twice-seen one. Both have 2^b bits, fixed by the keys of a segment, so a task's memory and the rate
   of false suspects are the same at any size. Twice-seen filters are a table; nothing is broadcast or collected.
3. The documents' hashes go to their segment's filter, which answers with suspects. A segment with very many
   sightings (a line that a third of all documents share) has its filter in as many places as it needs.
4. Only suspected lines, with whole keys, go to an exact count of documents. Confirmed keys come back to the
   documents as lists of key digests to drop.

Counts are pre-aggregated for each key and document, so a line that a third of all documents share is one row a
document on the exact path, split like any skewed join. Rows are told apart by id and hash of their text, so that
rows without an id, or with the same one, make no common list.

Edge cases: a null or empty text is one empty line and comes back as the empty text; null ids count as one
document below all others; rows that share an id are one document; an empty table gives an empty result; further
columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import drop_table, save_table
from .textkit import _LOWER, U, frugal, mix, span_hashes, text_slices, word_spans

PROBES = 4
BITS_A_KEY = 10
_BREAK = np.zeros(256, bool)
_BREAK[0x0A] = True
_BLANK = np.zeros(256, bool)
_BLANK[[0x20, *range(0x09, 0x0E)]] = True


def line_keys(offsets: np.ndarray, data: np.ndarray, min_chars: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hash, row, start and end of the keys of all lines with at least min_chars code points."""
    start, end, row = word_spans(offsets, data, _BREAK)  # an empty line has no key worth counting
    visible = np.flatnonzero(~_BLANK[data])
    a = np.searchsorted(visible, start)
    b = np.searchsorted(visible, end)
    some = b > a
    start, end, row = visible[a[some]], visible[b[some] - 1] + 1, row[some]
    points = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
    long = points[end] - points[start] >= min_chars
    start, end, row = start[long], end[long], row[long]
    return span_hashes(_LOWER[data], start, end), row, start, end


def _positions(h: np.ndarray, bits: int) -> Iterator[np.ndarray]:
    """The probes of hashes in a filter of 2^bits bits."""
    a, b = mix(h ^ U(0x1234567)), mix(h ^ U(0x89ABCDE)) | U(1)
    for i in range(PROBES):
        yield ((a + U(i) * b) >> U(64 - bits)).astype(np.int64)


class BloomPair:
    """A once-seen and a twice-seen filter of 2^bits bits each."""

    def __init__(self, bits: int):
        self.bits = bits
        self.once, self.twice = np.zeros(1 << bits, bool), np.zeros(1 << bits, bool)

    def add(self, h: np.ndarray, again: np.ndarray | None = None) -> None:
        """Meets hashes; ``again`` marks those that stand for two sightings or more."""
        order = np.argsort(h, kind="stable")
        h = h[order]
        first = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.zeros(0, np.int64)
        repeated = np.diff(np.append(first, len(h))) > 1
        if again is not None and len(h):
            repeated |= np.logical_or.reduceat(again[order], first)
        h = h[first]
        seen = np.ones(len(h), bool)
        for p in _positions(h, self.bits):
            seen &= self.once[p]
        for p in _positions(h[seen | repeated], self.bits):
            self.twice[p] = True
        for p in _positions(h, self.bits):
            self.once[p] = True

    def packed(self) -> bytes:
        return np.packbits(self.twice, bitorder="little").tobytes()


def _sightings(min_chars: int, segments: int):
    """Distinct keys of each slice of texts with the number of its documents that hold them."""

    @frugal
    def sightings(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, offsets, data in text_slices(batch.column(0)):
                h, row, _, _ = line_keys(offsets, data, min_chars)
                if len(h):
                    h, _ = _once_a_row(h, row)
                    keys, n = np.unique(h, return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(_segment(keys, segments)), pa.array(keys.view(np.int64)), pa.array(n.astype(np.int64))], ["segment", "h", "n"])

    return sightings


def _once_a_row(h: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((row, h))
    h, row = h[order], row[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    return h[new], row[new]


def _segment(h: np.ndarray, segments: int) -> np.ndarray:
    return (mix(h) % U(segments)).astype(np.int64)


def _runs(segment: np.ndarray) -> Iterator[tuple[int, int]]:
    edges = np.concatenate([[0], np.flatnonzero(np.diff(segment)) + 1, [len(segment)]])
    return ((a, b) for a, b in zip(edges[:-1], edges[1:], strict=True) if b > a)


def _filters(bits: int):
    """Twice-seen filters of the segments that a task owns, and their sightings; rows come sorted by segment."""

    @frugal
    def filters(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, pair, rows = None, None, 0

        def told() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([now], pa.int64()), pa.array([pair.packed()], pa.binary()), pa.array([rows], pa.int64())], ["segment", "bits", "rows"])

        for batch in batches:
            segment, h, n = batch.column(0).to_numpy(), batch.column(1).to_numpy().view(U), batch.column(2).to_numpy()
            for a, b in _runs(segment):
                if segment[a] != now:
                    if pair:
                        yield told()
                    now, pair, rows = int(segment[a]), BloomPair(bits), 0
                pair.add(h[a:b], n[a:b] > 1)
                rows += int(n[a:b].sum())
        if pair:
            yield told()

    return filters


def _asked(min_chars: int, segments: int):
    """The distinct keys of each document, for the filters of their segments."""

    @frugal
    def asked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, offsets, data in text_slices(batch.column(1)):
                h, row, _, _ = line_keys(offsets, data, min_chars)
                if len(h):
                    h, row = _once_a_row(h, row)
                    at = pa.array(first + row)
                    yield pa.RecordBatch.from_arrays([pa.array(_segment(h, segments)), pa.array(h.view(np.int64)), batch.column(0).take(at), batch.column(2).take(at)], ["segment", "h", "doc_id", "text_hash"])

    return asked


def _answers(bits: int):
    """Of rows sorted by segment, in each segment its filter first, the hashes that the filter holds."""

    @frugal
    def answers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, table = None, None
        for batch in batches:
            segment, h = batch.column(0).to_numpy(), batch.column(1).fill_null(0).to_numpy().view(U)
            hit, asks = np.zeros(len(h), bool), batch.column(4).is_null().to_numpy(zero_copy_only=False)
            for a, b in _runs(segment):
                if segment[a] != now:
                    now, table = segment[a], np.frombuffer(batch.column(4)[a].as_py(), np.uint8)
                    a += 1
                found = np.ones(b - a, bool)
                for p in _positions(h[a:b], bits):
                    found &= (table[p >> 3] >> (p & 7).astype(np.uint8)) & 1 > 0
                hit[a:b] = found
            yield batch.select(["doc_id", "text_hash", "h"]).filter(pa.array(hit & asks))

    return answers


def _suspected(min_chars: int):
    """The whole keys of the lines whose hashes are listed."""

    @frugal
    def suspected(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(3)
            many = pc.list_value_length(lists).to_numpy(zero_copy_only=False)
            listed = lists.flatten().to_numpy().view(U)
            start_of = np.concatenate([[0], np.cumsum(many)]).astype(np.int64)
            for first, offsets, data in text_slices(batch.column(1)):
                h, row, start, end = line_keys(offsets, data, min_chars)
                here = np.repeat(np.arange(len(offsets) - 1), many[first : first + len(offsets) - 1])
                part = listed[start_of[first] : start_of[first + len(offsets) - 1]]
                kind = np.dtype([("row", np.int64), ("h", U)])
                wanted, held = np.zeros(len(part), kind), np.zeros(len(h), kind)
                wanted["row"], wanted["h"], held["row"], held["h"] = here, part, row, h
                at = np.flatnonzero(np.isin(held, wanted))
                if len(at):
                    low = _LOWER[data].tobytes()
                    keys = [low[a:b] for a, b in zip(start[at], end[at], strict=True)]
                    rows = pa.array(first + row[at])
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(rows), batch.column(2).take(rows), pa.array(keys, pa.binary())], ["doc_id", "text_hash", "key"])

    return suspected


def _digest(key: bytes) -> bytes:
    return hashlib.md5(key, usedforsecurity=False).digest()


def _without(min_chars: int):
    """Texts without the lines whose key digests are listed."""

    @frugal
    def without(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, texts, lists = (batch.column(i) for i in (0, 1, 3))
            total, dropped, kept = [], [], []
            for i in range(batch.num_rows):
                text, gone = texts[i].as_py() or "", lists[i].as_py()
                lines = text.split("\n")
                total.append(len(lines))
                if gone:
                    gone = set(gone)
                    left = [x for x in lines if len(x) < min_chars or _digest(_key(x)) not in gone]
                    dropped.append(len(lines) - len(left))
                    kept.append("\n".join(left))
                else:
                    dropped.append(0)
                    kept.append(text)
            yield pa.RecordBatch.from_arrays([ids, pa.array(total, pa.int64()), pa.array(dropped, pa.int64()), pa.array(kept, pa.string())], ["doc_id", "n_lines", "n_dropped", "kept"])

    return without


_LOWER_BYTES = bytes(_LOWER)


def _key(line: str) -> bytes:
    return line.strip(" \t\n\v\f\r").encode("utf-8", "surrogatepass").translate(_LOWER_BYTES)


def _rows(docs: DataFrame, key: str, text: str) -> DataFrame:
    return docs.select(F.col(key).cast("bigint").alias("doc_id"), F.col(text).alias("text"), F.xxhash64(text).alias("text_hash"))


def suspects(docs: DataFrame, *, key: str = "doc_id", text: str = "text", min_chars: int = 20, segment_keys: int = 1 << 16) -> DataFrame:
    """doc_id, text_hash, h: the hashes of lines that twice-seen filters hold, of each document."""
    spark = docs.sparkSession
    narrow = _rows(docs, key, text)
    # line breaks are an upper bound of the keys, from one aggregation
    lines = narrow.agg(F.sum(F.length("text") - F.length(F.replace(F.col("text"), F.lit("\n"), F.lit(""))) + 1)).first()[0] or 0
    segments = max(1, -(-lines // segment_keys), min(lines, 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))))
    bits = max(10, (-(-lines // segments) * BITS_A_KEY).bit_length())
    seen = narrow.select("text").mapInArrow(_sightings(min_chars, segments), "segment bigint, h bigint, n bigint")
    owned = seen.repartition("segment").sortWithinPartitions("segment")
    twice = save_table(owned.mapInArrow(_filters(bits), "segment bigint, bits binary, rows bigint"), "filters")
    # places of a filter: one for each four times the sightings that a segment has by the mean
    places = F.ceil(F.col("rows") / max(1000, 4 * -(-lines // segments))).cast("bigint")
    wide = save_table(twice.select("segment", places.alias("places")).where("places > 1"), "wide-segments")
    asked = narrow.mapInArrow(_asked(min_chars, segments), "segment bigint, h bigint, doc_id bigint, text_hash bigint").join(wide, "segment", "left")
    asked = asked.withColumn("place", F.pmod("text_hash", F.coalesce("places", F.lit(1).cast("bigint")))).drop("places")
    placed = twice.select("segment", F.explode(F.sequence(F.lit(0).cast("bigint"), places - 1)).alias("place"), "bits")
    both = asked.unionByName(placed, allowMissingColumns=True).repartition("segment", "place")
    # a row for a filter, then those that ask it; another place of the same segment has the same filter
    ordered = both.sortWithinPartitions("segment", F.col("bits").isNull()).select("segment", "h", "doc_id", "text_hash", "bits")
    found = save_table(ordered.mapInArrow(_answers(bits), "doc_id bigint, text_hash bigint, h bigint"), "suspects")
    drop_table(twice)
    drop_table(wide)
    return found


def dedup_lines(docs: DataFrame, *, key: str = "doc_id", text: str = "text", min_chars: int = 20, min_documents: int = 3, segment_keys: int = 1 << 16) -> DataFrame:
    """doc_id, n_lines, n_dropped and kept (the text that stays) of every row."""
    narrow = _rows(docs, key, text)
    suspected = suspects(docs, key=key, text=text, min_chars=min_chars, segment_keys=segment_keys)
    lists = suspected.groupBy("doc_id", "text_hash").agg(F.collect_set("h").alias("hashes"))
    keys = _with_lists(narrow, lists, "hashes", "inner").mapInArrow(_suspected(min_chars), "doc_id bigint, text_hash bigint, key binary")
    found = save_table(keys.distinct(), "suspected-keys")
    # null ids are one document below all others
    largest = found.select("key", "doc_id").distinct().groupBy("key").agg(F.max("doc_id").alias("last"), F.count("*").alias("n")).where(F.col("n") >= min_documents)
    largest = save_table(largest, "repeated")  # a join of two tables is one that Spark can split at a hot key
    gone = found.join(largest, "key").where(F.col("last").isNotNull() & (F.col("doc_id").isNull() | (F.col("doc_id") < F.col("last"))))
    dropped = save_table(gone.groupBy("doc_id", "text_hash").agg(F.collect_set(F.unhex(F.md5("key"))).alias("gone")), "dropped")
    for t in (suspected, found, largest):
        drop_table(t)
    return _with_lists(narrow, dropped, "gone", "left").mapInArrow(_without(min_chars), "doc_id bigint, n_lines bigint, n_dropped bigint, kept string")


def _with_lists(narrow: DataFrame, lists: DataFrame, name: str, how: str) -> DataFrame:
    """Rows with their lists, by id and text; a document's lists are no longer than its lines."""
    own = lists.select(F.col("doc_id").alias("_id"), F.col("text_hash").alias("_hash"), name)
    same = (F.col("text_hash") == F.col("_hash")) & F.col("doc_id").eqNullSafe(F.col("_id"))
    return narrow.join(own, same, how).select("doc_id", "text", "text_hash", name)
