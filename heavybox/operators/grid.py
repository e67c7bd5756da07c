"""Tiles, cells, densities: the aggregates that every method starts from.

Points are grouped once, by tiles of the box's sides; the cells of all four grids are sums of 2 x 2 tiles, so the
points themselves are shuffled as partial sums of one aggregation instead of four.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from heavybox.functions.geometry import GRIDS, cell_id, cell_of_tile, tile_id

By = Sequence[str]
ALL = (0, 1, 2, 3)


def with_tile(points: DataFrame, a: int, b: int) -> DataFrame:
    return points.withColumn("u", tile_id("x", a)).withColumn("v", tile_id("y", b))


def tiles(points: DataFrame, a: int, b: int, by: By = ()) -> DataFrame:
    """u, v, w, n of each non-empty tile."""
    return with_tile(points, a, b).groupBy(*by, "u", "v").agg(F.sum("w").alias("w"), F.sum("n").alias("n"), F.count("*").alias("rows"))


def cell_keys(grids: Sequence[int] = ALL, u: str = "u", v: str = "v") -> Column:
    """An array of (g, i, j): the cell of a tile in each grid."""
    return F.array(*(F.struct(F.lit(g).cast("tinyint").alias("g"), cell_of_tile(u, GRIDS[g][0]).alias("i"), cell_of_tile(v, GRIDS[g][1]).alias("j")) for g in grids))


def with_cells(tiled: DataFrame, grids: Sequence[int] = ALL) -> DataFrame:
    return tiled.withColumn("c", F.explode(cell_keys(grids))).select("*", "c.g", "c.i", "c.j").drop("c")


def cells_from_tiles(tiled: DataFrame, grids: Sequence[int] = ALL, by: By = ()) -> DataFrame:
    """g, i, j, cw (weight), cn (points), rows (locations) of each non-empty cell."""
    return with_cells(tiled, grids).groupBy(*by, "g", "i", "j").agg(F.sum("w").alias("cw"), F.sum("n").alias("cn"), F.sum("rows").alias("rows"))


def cell_weights(points: DataFrame, a: int, b: int, grids: Sequence[int] = ALL, by: By = ()) -> DataFrame:
    return cells_from_tiles(tiles(points, a, b, by), grids, by)


def cell_weights_directly(points: DataFrame, a: int, b: int, grid: int) -> DataFrame:
    """One grid's cells straight from its definition, for comparison with the way over tiles."""
    da, db = GRIDS[grid]
    keyed = points.withColumn("i", cell_id("x", da * a, 2 * a)).withColumn("j", cell_id("y", db * b, 2 * b))
    return keyed.groupBy("i", "j").agg(F.sum("w").alias("cw"), F.sum("n").alias("cn")).select(F.lit(grid).cast("tinyint").alias("g"), "i", "j", "cw", "cn")


def max_cell_weight(cells: DataFrame, by: By = ()) -> DataFrame:
    """t of each grid."""
    return cells.groupBy(*by, "g").agg(F.max("cw").alias("t"))


def dense_cells(cells: DataFrame, rule: str = "ge", threshold: str = "per_grid", by: By = ()) -> DataFrame:
    """Cells with a quarter of the largest weight or more ('gt': with more). The largest is that of the cell's own
    grid, or of all grids ('global'), which some cell around an optimal box still reaches."""
    most = max_cell_weight(cells, by) if threshold == "per_grid" else cells.groupBy(*by).agg(F.max("cw").alias("t"))
    keys = [*by, "g"] if threshold == "per_grid" else list(by)
    marked = cells.join(most if by else F.broadcast(most), keys) if keys else cells.withColumn("t", most.scalar())  # without groups four rows
    quarter = F.col("cw") * 4
    return marked.where(quarter >= F.col("t") if rule == "ge" else quarter > F.col("t"))


def sparse_points(points: DataFrame, dense: DataFrame, a: int, b: int, grid: int) -> DataFrame:
    """The points that a grid leaves out."""
    return _cells_of(points, a, b, grid).join(dense.where(F.col("g") == grid), ["g", "i", "j"], "left_anti").select(*points.columns)


def dense_points(points: DataFrame, dense: DataFrame, a: int, b: int, grid: int) -> DataFrame:
    return _cells_of(points, a, b, grid).join(dense.where(F.col("g") == grid), ["g", "i", "j"], "left_semi").select(*points.columns)


def _cells_of(points: DataFrame, a: int, b: int, grid: int) -> DataFrame:
    return with_cells(with_tile(points, a, b), [grid]).drop("u", "v")


def optimum_bounds(points: DataFrame, a: int, b: int, by: By = ()) -> DataFrame:
    """least and most: the optimum lies between a quarter of the heaviest cell of all grids and all of it."""
    top = cell_weights(points, a, b, by=by).groupBy(*by).agg(F.max("cw").alias("most"))
    return top.where(F.col("most").isNotNull()).select(*by, F.ceil(F.col("most") / 4).cast("bigint").alias("least"), "most")


def covering_grid(x0: Column, y0: Column, a: int, b: int) -> Column:
    """The grid with a cell that contains the whole box with this low corner, and that cell: struct(g, i, j).

    The low corner's tile lies in an even or odd place on each axis; an odd one starts a cell of the unshifted
    grid, an even one of the shifted grid.
    """
    u, v = tile_id(x0, a), tile_id(y0, b)
    even_u, even_v = F.pmod(u, F.lit(2)) == 0, F.pmod(v, F.lit(2)) == 0
    g = F.when(~even_u & ~even_v, 0).when(even_u & ~even_v, 1).when(even_u & even_v, 2).otherwise(3).cast("tinyint")
    i, j = (F.when(even, F.shiftright(n, 1)).otherwise(F.shiftright(n + 1, 1)) for even, n in ((even_u, u), (even_v, v)))
    return F.struct(g.alias("g"), i.alias("i"), j.alias("j"))


def grid_profile(points: DataFrame, a: int, b: int, s: int, by: By = ()) -> DataFrame:
    """The work that a run has before it, for each grid: cells, dense cells, t, dense cells that need no draws,
    and the points that the solver gets."""
    cells = cell_weights(points, a, b, by=by)
    dense = dense_cells(cells, by=by).groupBy(*by, "g").agg(
        F.count("*").alias("dense"), F.sum((F.col("cn") <= s).cast("bigint")).alias("complete"), F.sum(F.least("cn", F.lit(s))).alias("solved")
    )
    return cells.groupBy(*by, "g").agg(F.count("*").alias("cells"), F.max("cw").alias("t"), F.sum("cw").alias("weight")).join(dense, [*by, "g"])
