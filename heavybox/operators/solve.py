"""Solves many small placements in one pass of sorted partitions."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .kernels import heaviest_boxes, range_sums

BATCH = 1 << 16  # points that are solved together, if they are of more than one group


def starts(table: pa.Table, keys: Sequence[str]) -> np.ndarray:
    """Where groups begin in sorted rows."""
    new = np.zeros(table.num_rows, bool)
    new[0] = True
    for k in keys:
        v = table.column(k).combine_chunks()
        v = (v.chunk(0) if isinstance(v, pa.ChunkedArray) else v).dictionary_encode(null_encoding="encode").indices.to_numpy()
        new[1:] |= v[1:] != v[:-1]
    return np.flatnonzero(new)


def whole_groups(batches: Iterator[pa.RecordBatch], keys: Sequence[str], solve: Callable[[pa.Table], pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """What solve makes of rows sorted by keys, given to it in tables of whole groups."""
    held, rows, reach = [], 0, BATCH
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        rows += batch.num_rows
        if rows < reach:
            continue
        table = pa.Table.from_batches(held)
        cut = int(starts(table, keys)[-1])  # the last group may go on
        if cut:
            yield solve(table.slice(0, cut))
        held, rows = table.slice(cut).to_batches(), rows - cut
        reach = max(BATCH, 2 * rows)  # a long group is looked at a few times only
    if held:
        yield solve(pa.Table.from_batches(held))


def _solver(keys: list[str], a: int, b: int, weight: str, schema: pa.Schema):
    """Rows come sorted by keys; a group may span batches. Groups are cut with array comparisons and solved
    together, so a million groups of a few points cost no Python call each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def solve(table: pa.Table) -> pa.RecordBatch:
            x, y, w = (table.column(c).to_numpy() for c in ("x", "y", weight))
            marks = table.column("anchor").to_numpy(zero_copy_only=False) if "anchor" in table.schema.names else None
            first = starts(table, keys)
            group = np.repeat(np.arange(len(first)), np.diff(np.append(first, table.num_rows)))
            known, best, x0, y0 = heaviest_boxes(group, x, y, w, a, b, marks)
            named = table.select(keys).take(pa.array(first[known]))
            found = [*(c.combine_chunks() for c in named.columns), pa.array(x0), pa.array(y0), pa.array(best)]
            return pa.RecordBatch.from_arrays([c.cast(f.type) if not pa.types.is_null(c.type) else pa.nulls(len(c), f.type) for c, f in zip(found, schema, strict=True)], schema=schema)

        yield from whole_groups(batches, keys, solve)

    return run


def solve_groups(points: DataFrame, keys: Sequence[str], a: int, b: int, weight: str = "w", anchored: bool = False) -> DataFrame:
    """keys, x0, y0, solved: the heaviest box of each group (by the column ``weight``)."""
    from pyspark.sql.pandas.types import to_arrow_schema

    keys = list(keys)
    if not keys:
        points, keys = points.selectExpr("0 as _all", "*"), ["_all"]
    out = T.StructType([*(points.schema[k] for k in keys), T.StructField("x0", T.LongType()), T.StructField("y0", T.LongType()), T.StructField("solved", T.LongType())])
    narrow = points.select(*keys, "x", "y", weight, *(["anchor"] if anchored else []))
    dealt = narrow.repartition(*keys).sortWithinPartitions(*keys)
    return dealt.mapInArrow(_solver(keys, a, b, weight, to_arrow_schema(out)), out).drop("_all")


def sum_groups(points: DataFrame, boxes: DataFrame, keys: Sequence[str], weights: Sequence[str], a: int, b: int) -> DataFrame:
    """x0, y0 and the sums of weights that points (keys, x, y, weights) of a group add to its boxes (keys, x0, y0, own).
    Boxes without ``own`` to which nothing is added are left out."""
    keys, weights = list(keys), list(weights)
    out = T.StructType([T.StructField(c, T.LongType()) for c in ("x0", "y0", *weights)])
    rows = points.select(*keys, "x", "y", *weights, F.lit(0).cast("tinyint").alias("_kind")).unionByName(
        boxes.select(*keys, F.col("x0").alias("x"), F.col("y0").alias("y"), *(F.lit(0).cast("bigint").alias(c) for c in weights), F.when(F.col("own"), 2).otherwise(1).cast("tinyint").alias("_kind"))
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def solve(table: pa.Table) -> pa.RecordBatch:
            first = starts(table, keys)
            group = np.repeat(np.arange(len(first)), np.diff(np.append(first, table.num_rows)))
            x, y, kind = (table.column(c).to_numpy() for c in ("x", "y", "_kind"))
            p, q = kind == 0, kind > 0
            sums = range_sums(group[p], x[p], y[p], [table.column(c).to_numpy()[p] for c in weights], group[q], x[q], y[q], a, b)
            told = (kind[q] == 2) | np.any([s != 0 for s in sums], axis=0)
            return pa.RecordBatch.from_arrays([pa.array(c[told]) for c in (x[q], y[q], *sums)], names=out.names)

        yield from whole_groups(batches, keys, solve)

    return rows.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, out)
