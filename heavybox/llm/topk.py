"""Exact top-k inner-product search: every query against every row, term at a time, in blocks.

A block holds rows as postings, stored once: for each component that some row has, the rows where it isn't zero and
their weights. A task takes a block of queries and a block of candidates, and for each component that both have
scatters the products of its two posting lists into a dense array of scores; a partition selection finds each query's
k best of the block. A merge over blocks gives the result.

Candidates are packed into blocks in the scan's own tasks, by rows and by postings, so a block's memory follows from
what it holds and not from its longest vector. Blocks are dealt to ``groups``; each block of queries goes to every
group by an equi-join on the group's number, so no side is broadcast, whatever its size, and no pair of single rows
is ever built. Each task keeps k rows a query, so the merge reads queries * blocks * k rows at most.

Edge cases: vectors that are null, empty, or hold null or non-finite components take no part, neither as query
nor as candidate; vectors of different lengths are compared over the components that both have; a candidate with
its query's own id is the query itself and is left out; rows that share an id are candidates of their own, and as
queries they share one list; ties go to the smaller id; an empty table gives no rows. Scores are 64-bit integers.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .textkit import frugal

POSTINGS = 1 << 22  # of a block, if it has more than one row
BLOCK = "ids binary, terms binary, starts binary, rows binary, weights binary, dims int"


def integer_vectors(df: DataFrame, key: str, vector: str, scale: int = 256) -> DataFrame:
    """key and floor(scale * component) as array<bigint>, without rows that take no part."""
    whole = F.col(vector).isNotNull() & (F.size(vector) > 0) & ~F.exists(vector, lambda x: x.isNull() | F.isnan(x) | F.abs(x).isin(float("inf")))
    ints = F.transform(vector, lambda x: F.floor(x.cast("double") * F.lit(scale)).cast("bigint"))
    return df.where(F.col(key).isNotNull() & whole).select(F.col(key).cast("bigint").alias("id"), ints.alias("v"))


def _pack(most: int):
    """Rows to blocks of at most ``most`` rows, ordered by id, as postings."""

    @frugal
    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept, n, size = [], 0, 0

        def blocks():
            whole = pa.Table.from_batches(kept).combine_chunks()
            ids = whole.column("id").to_numpy()
            lists = whole.column("v").chunk(0)
            flat, at = lists.flatten().to_numpy(), lists.offsets.to_numpy() - lists.offsets[0].as_py()
            order = np.argsort(ids, kind="stable")
            length = np.diff(at)[order]
            row = np.repeat(np.arange(len(ids)), length)
            term = np.arange(len(row)) - np.repeat(np.cumsum(length) - length, length)
            value = flat[np.repeat(at[order], length) + term]
            used = value != 0
            row, term, value = row[used], term[used], value[used]
            for first in range(0, len(ids), most):
                last = min(first + most, len(ids))
                a, b = np.searchsorted(row, [first, last])
                by_term = np.argsort(term[a:b], kind="stable")
                terms, starts = np.unique(term[a:b][by_term], return_index=True)
                longest = int(np.bincount(row[a:b] - first, minlength=1).max())
                yield pa.RecordBatch.from_pydict({
                    "ids": [ids[order][first:last].tobytes()], "terms": [terms.astype(np.int32).tobytes()], "starts": [np.append(starts, b - a).astype(np.int64).tobytes()],
                    "rows": [(row[a:b][by_term] - first).astype(np.int32).tobytes()], "weights": [value[a:b][by_term].tobytes()], "dims": pa.array([longest], pa.int32()),
                })

        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                kept.append(part)
                n += part.num_rows
                size += len(part.column(1).flatten())
                if n >= most or size >= POSTINGS:
                    yield from blocks()
                    kept, n, size = [], 0, 0
        if n:
            yield from blocks()

    return pack


class Postings:
    """A block: its ids and, for each term, rows and weights."""

    def __init__(self, row: dict, prefix: str = ""):
        self.ids = np.frombuffer(row[f"{prefix}ids"], np.int64)
        self.terms, self.starts = np.frombuffer(row[f"{prefix}terms"], np.int32), np.frombuffer(row[f"{prefix}starts"], np.int64)
        self.rows, self.weights, self.dims = np.frombuffer(row[f"{prefix}rows"], np.int32), np.frombuffer(row[f"{prefix}weights"], np.int64), row[f"{prefix}dims"]

    def of(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        a, b = self.starts[k], self.starts[k + 1]
        return self.rows[a:b], self.weights[a:b]


def _scores(q: Postings, c: Postings) -> np.ndarray:
    """Term at a time: the products of both posting lists are scattered into all queries' score rows."""
    top = float(np.abs(q.weights).max(initial=0)) * float(np.abs(c.weights).max(initial=0)) * min(q.dims, c.dims)
    kind = np.float32 if top < 2**24 else np.float64 if top < 2**53 else np.int64  # exact in each case
    acc = np.zeros((len(q.ids), len(c.ids)), kind)
    _, mine, theirs = np.intersect1d(q.terms, c.terms, assume_unique=True, return_indices=True)
    part = np.empty_like(acc)
    for i, j in zip(mine, theirs, strict=True):
        (users, a), (posted, b) = q.of(i), c.of(j)
        a, b = a.astype(kind), b.astype(kind)
        if 4 * len(users) * len(posted) > 3 * acc.size:  # most rows are named: lists are spread to whole rows, whose sums need no places
            whole = [np.zeros(n, kind) for n in acc.shape]
            whole[0][users], whole[1][posted] = a, b
            np.multiply.outer(*whole, out=part)
            acc += part
        else:
            acc[np.ix_(users, posted)] += np.multiply.outer(a, b)
    return acc.astype(np.int64)


def _best(score: np.ndarray, ids: np.ndarray, own: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query row, id, score) of each query's k best; ids ascend, so ties keep the smaller column."""
    rows, n = score.shape
    valid = ids[None, :] != own[:, None]
    floor = np.iinfo(np.int64).min
    score = np.where(valid, score, floor)
    take = min(k, n)
    # the k-th best score by partition; above it all, at it the first columns
    edge = np.partition(score, n - take, axis=1)[:, n - take]
    above = score > edge[:, None]
    at = (score == edge[:, None]) & (edge[:, None] > floor)
    room = take - above.sum(1)
    chosen = above | (at & (np.cumsum(at, axis=1) <= room[:, None]))
    r, c = np.nonzero(chosen & valid)
    return r, ids[c], score[r, c]


def _search(k: int):
    @frugal
    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                row = {n: c[i].as_py() for n, c in zip(batch.schema.names, batch.columns, strict=True)}
                q, c = Postings(row, "q_"), Postings(row)
                r, found, score = _best(_scores(q, c), c.ids, q.ids, k)
                yield pa.RecordBatch.from_pydict({"query_id": q.ids[r], "vec_id": found, "score": score})

    return search


def exact_top_k(
    df: DataFrame, is_query: Column, *, key: str = "vec_id", vector: str = "embedding", k: int = 5, scale: int = 256,
    block_rows: int = 4096, query_rows: int = 512, groups: int | None = None,
) -> DataFrame:
    """query_id, rank (from 1), vec_id, score of each query's k highest integer inner products.

    ``is_query`` is a condition on key columns of df; queries and candidates come from the same rows. ``groups``
    is the number of groups to which candidate blocks are dealt (default: the shuffle partitions): each group
    gets all blocks of queries once, so the data moved are candidates + groups * queries.
    """
    spark = df.sparkSession
    groups = groups or int(spark.conf.get("spark.sql.shuffle.partitions"))
    vectors = integer_vectors(df, key, vector, scale)
    asked = integer_vectors(df.where(is_query), key, vector, scale)
    blocks = vectors.mapInArrow(_pack(block_rows), BLOCK).withColumn("group", F.pmod(F.xxhash64("ids"), F.lit(groups)))
    parts = [c.split()[0] for c in BLOCK.split(", ")]
    every = F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(groups - 1).cast("bigint")))
    queries = asked.mapInArrow(_pack(query_rows), BLOCK).select(*(F.col(c).alias(f"q_{c}") for c in parts), every.alias("group"))
    pairs = blocks.join(queries, "group").select(*(f"q_{c}" for c in parts), *parts)
    found = pairs.mapInArrow(_search(k), "query_id bigint, vec_id bigint, score bigint")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    best = found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return best.select("query_id", "rank", "vec_id", "score")
