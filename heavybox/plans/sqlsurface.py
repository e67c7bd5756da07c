"""Placements for SQL users: scalar, aggregate and table functions, and a data source of fixtures."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from heavybox.operators.kernels import heaviest_box


@F.udf(T.BooleanType(), useArrow=True)
def in_box_udf(x: int, y: int, x0: int, y0: int, a: int, b: int) -> bool:
    return x0 <= x <= x0 + a and y0 <= y <= y0 + b


def heaviest_box_weight(a: int, b: int):
    """A grouped aggregate over columns x, y, w: the weight of the heaviest box. For groups that fit a task."""

    def weight(x: pd.Series, y: pd.Series, w: pd.Series) -> int:
        found = heaviest_box(x.to_numpy(), y.to_numpy(), w.to_numpy(), a, b)
        return found[0] if found else 0

    return F.pandas_udf(weight, T.LongType())


@F.udtf(returnType=T.StructType([T.StructField(c, T.LongType()) for c in ("x0", "y0", "weight")]))
class HeaviestBox:
    """heaviest_box(TABLE(points) PARTITION BY k, a, b): columns x, y, w of each partition."""

    def __init__(self):
        self.rows, self.a, self.b = [], 0, 0

    def eval(self, row, a: int, b: int):
        self.rows.append((row["x"], row["y"], row["w"]))
        self.a, self.b = a, b

    def terminate(self):
        import numpy as np

        if self.rows:
            x, y, w = (np.array(c, np.int64) for c in zip(*self.rows, strict=True))
            weight, x0, y0 = heaviest_box(x, y, w, self.a, self.b)
            yield x0, y0, weight


@F.udtf(returnType=T.StructType([T.StructField("g", T.IntegerType()), T.StructField("i", T.LongType()), T.StructField("j", T.LongType())]))
class GridCells:
    """grid_cells(x, y, a, b): the cell of a point in each of the four grids."""

    def eval(self, x: int, y: int, a: int, b: int):
        for g, (da, db) in enumerate(((0, 0), (1, 0), (1, 1), (0, 1))):
            yield g, -((da * a - x) // (2 * a)), -((db * b - y) // (2 * b))


def register_functions(spark: SparkSession) -> None:
    spark.udf.register("in_box", in_box_udf)
    spark.udtf.register("heaviest_box", HeaviestBox)
    spark.udtf.register("grid_cells", GridCells)
    spark.sql("create or replace temporary function cell_of(x bigint, seed bigint, pitch bigint) returns bigint return cast(ceil((x - seed) / pitch) as bigint)")


class FixturePart(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class FixtureReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.parts = int(options.get("n", 100)), int(options.get("parts", 4))

    def partitions(self):
        size = -(-(self.n + 1) // self.parts)
        return [FixturePart(k, min(k + size, self.n + 1)) for k in range(0, self.n + 1, size)]

    def read(self, part: FixturePart) -> Iterator[tuple]:
        for i in range(part.first, part.last):
            k = i % self.n  # row n repeats the first location: the pair that a sample has to catch
            yield 10 * k, 10 * (7 * k % self.n), 1


class FixtureSource(DataSource):
    """spark.read.format("heavybox_isolated").option("n", 100): isolated points and one pair."""

    @classmethod
    def name(cls) -> str:
        return "heavybox_isolated"

    def schema(self) -> str:
        return "x bigint, y bigint, w bigint"

    def reader(self, schema) -> FixtureReader:
        return FixtureReader(self.options)


def register(add, on, O) -> None:  # noqa: N803
    def sql(text: str, ps: str):
        def run(spark: SparkSession, d: str) -> DataFrame:
            from heavybox.sources.points import load_points

            register_functions(spark)
            load_points(spark, d, ps).createOrReplaceTempView("heavybox_points")
            return spark.sql(text)

        return run

    parts = O.points("part_ps")
    add("op_udf_in_box", sql("select x, y from heavybox_points where in_box(x, y, 90310L, 17L, 500L, 10L)", "part_ps"), f"select x, y from ({parts}) where x between 90310 and 90810 and y between 17 and 27")
    add("op_udtf_box", sql("select x0, y0, weight from heaviest_box(table(select x, y, w from heavybox_points) with single partition, 500L, 10L)", "part_ps"), f"select x0, y0, weight from ({O.best(parts, 500, 10)})")
    add("op_udtf_cells", sql("select p.x, p.y, c.g, c.i, c.j from heavybox_points p, lateral grid_cells(p.x, p.y, 500L, 10L) c", "part_ps"), f"select x, y, g, i, j from ({O.grid_points(parts, 500, 10)})")
    add("op_sql_udf_cell", sql("select x, y, cell_of(x, 500, 1000) as i from heavybox_points", "part_ps"), f"select x, y, {O.ceil_div('x - 500', 1000)} as i from ({parts})")
    keyed = O.points("events_uv", ("grp",))
    add("op_udaf_weight", on("events_uv", lambda p: p.groupBy("grp").agg(heaviest_box_weight(10, 2000)("x", "y", "w").alias("weight"))), f"select grp, weight from ({O.best(keyed, 10, 2000, ('grp',))})")

    def source(spark: SparkSession, d: str) -> DataFrame:
        spark.dataSource.register(FixtureSource)
        return spark.read.format("heavybox_isolated").option("n", 101).load().groupBy("x", "y").agg(F.sum("w").alias("w"))

    add("op_data_source", source, "select cast(10 * (i % 101) as bigint) as x, cast(10 * (7 * (i % 101) % 101) as bigint) as y, count(*) as w from range(102) t(i) group by 1, 2")
