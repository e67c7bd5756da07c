"""Heaviest boxes in a relational plan that leaves out boxes by bounds before pairs of points are made.

A box's low corner lies in a cell of a fine grid. All boxes of a cell cover a block of cells in common, the core, and
none covers more than a larger block, whose weight bounds them: two range windows give it for every cell. Cells whose
bound is below a weight that some box has are left out; boxes of the rest are weighed on the points between core and
block alone. Cells are so small that a block's fringe weighs about as much as the weights of boxes scatter, so few stay.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from heavybox.storage import drop_table, save_table

from .grid import with_tile

By = Sequence[str]
PROBES = 16  # cells whose best box is weighed first, for each group


def _floor(c: str, pitch: int) -> Column:
    p = F.lit(pitch).cast("bigint")
    return F.call_function("div", F.col(c) - F.pmod(F.col(c), p), p)


def _reaching(df: DataFrame, floor: DataFrame, what: str, by: By) -> DataFrame:
    """Rows of df whose ``what`` is not below their group's weight in floor (by, least)."""
    if by:
        return df.join(floor, list(by)).where(F.col(what) >= F.col("least")).drop("least")
    return df.where(F.col(what) >= floor.select("least").scalar())


def _near(points: DataFrame, tiled: DataFrame, floor: DataFrame, a: int, b: int, by: By) -> DataFrame:
    """The points of tiles that a box of a group's floor or more may touch: with its low corner in a tile it lies in
    that, the next column, and the rows of both and above."""
    block = F.array(*(F.struct((F.col("u") - i).alias("u"), (F.col("v") - j).alias("v")) for i in (0, 1) for j in (0, 1)))
    sums = tiled.withColumn("_t", F.explode(block)).groupBy(*by, "_t.u", "_t.v").agg(F.sum("w").alias("w"))
    back = F.array(*(F.struct((F.col("u") + i).alias("u"), (F.col("v") + j).alias("v")) for i in (0, 1) for j in (0, 1)))
    kept = _reaching(sums, floor, "w", by).withColumn("_t", F.explode(back)).select(*by, "_t.u", "_t.v").distinct()
    return with_tile(points, a, b).join(kept, [*by, "u", "v"], "left_semi").select(*by, "x", "y", "w")


def _runs(changes: DataFrame, part: By, at: str, sums: By) -> DataFrame:
    """Of changes (part, at, sums) the stretches at.._next - 1 on which the running sums stay the same. Each row is
    added once, however many places a span has."""
    w = Window.partitionBy(*part).orderBy(at)
    run = changes.withColumns({c: F.sum(c).over(w) for c in sums} | {"_next": F.lead(at).over(w)})
    return run.where(F.col("_next") > F.col(at))  # of rows at one place the last one; behind the last place all sums are 0


def cell_bounds(points: DataFrame, a: int, b: int, ca: int, cb: int, by: By = (), floor: DataFrame | None = None) -> DataFrame:
    """by, i, j, bound: for each cell (i, j) of sides ca, cb in which a canonical box may have its low corner, the
    weight of all cells that such a box touches; with a floor (by, least) only of cells that reach it."""
    across, up = -(-a // ca), -(-b // cb)
    zero = F.lit(0).cast("bigint")
    step = lambda at, strip, own: F.struct(at.alias("at"), strip.alias("strip"), own.alias("own"))
    # dealt by row, so that sums of cells and of strips need no further shuffle
    cells = points.select(*by, _floor("x", ca).alias("i"), _floor("y", cb).alias("j"), "w").repartition(*by, "j").groupBy(*by, "i", "j").agg(F.sum("w").alias("w"))
    # a low corner may stand where its row has nothing: up to ``across`` cells in front of one that has
    i, w = F.col("i"), F.col("w")
    steps = cells.select(*by, "j", F.explode(F.array(step(i - across, w, zero), step(i, zero, w), step(i + 1, -w, -w))).alias("_c")).select(*by, "j", "_c.*")
    row = _runs(steps, [*by, "j"], "at", ["strip", "own"]).where("strip > 0")
    strips = row.select(*by, "j", "strip", "own", F.explode(F.sequence("at", F.col("_next") - 1)).alias("i")).repartition(*by, "i")
    j, strip, own = F.col("j"), F.col("strip"), F.col("own")
    steps = strips.select(*by, "i", F.explode(F.array(step(j - up, strip, own), step(j + 1, -strip, -own))).alias("_c")).select(*by, "i", "_c.*")
    told = _runs(steps, [*by, "i"], "at", ["strip", "own"]).where("own > 0")
    if floor is not None:
        told = _reaching(told, floor, "strip", by)
    return told.select(*by, "i", F.explode(F.sequence("at", F.col("_next") - 1)).alias("j"), F.col("strip").alias("bound"))


def _spans(df: DataFrame, part: By, at: str, length: int, sums: By, ask: Column) -> DataFrame:
    """The rows of df for which ask holds, with sums taken over all rows from their place to ``length`` behind it."""
    place = F.col(at)
    step = lambda to, sign, asked: F.struct(to.alias("_to"), *((sign * F.col(c)).alias(c) for c in sums), asked.alias("_ask"))
    steps = F.explode(F.array(step(place - length, F.lit(1), F.lit(False)), step(place, F.lit(0), ask), step(place + 1, F.lit(-1), F.lit(False)))).alias("_s")
    rows = df.select(*(c for c in df.columns if c not in sums), steps).select("*", "_s.*").drop("_s").where(F.col("_ask") | (F.col("_to") != place))
    w = Window.partitionBy(*part).orderBy("_to")
    return rows.withColumns({c: F.sum(c).over(w) for c in sums}).where("_ask").drop("_to", "_ask")


def boxes_of_cells(points: DataFrame, cells: DataFrame, a: int, b: int, ca: int, cb: int, by: By = (), floor: DataFrame | None = None) -> DataFrame:
    """by, x0, y0, weight of the canonical boxes with low corners in cells (by, i, j, bound); with a floor (by, least)
    those that don't reach it may be missing."""
    across, up, core_x, core_y = -(-a // ca), -(-b // cb), (a + 1) // ca - 1, (b + 1) // cb - 1
    key = [*by, "i", "j"]
    here = points.select(*by, "x", "y", "w", _floor("x", ca).alias("_i"), _floor("y", cb).alias("_j"))
    wide, high = across + 1, up + 1  # a block lies in two of such spans on either axis
    span = lambda c, n: F.call_function("div", F.col(c) - F.pmod(F.col(c), F.lit(n).cast("bigint")), F.lit(n).cast("bigint"))
    two = lambda c, n: F.explode(F.array(span(c, n), span(c, n) + 1))
    sides = F.explode(F.array(*(F.col("i") + d for d in sorted({0, *range(max(1, core_x + 1), across + 1)}))))
    ends = F.explode(F.array(*(F.col("j") + d for d in sorted({0, *range(max(1, core_y + 1), up + 1)}))))
    in_core = F.col("_i").between(F.col("i") + 1, F.col("i") + core_x)
    column = cells.withColumn("_i", sides).withColumn("_s", two("j", high))
    row = cells.withColumn("_j", ends).withColumn("_s", two("i", wide))
    left = here.withColumn("_s", span("_j", high)).join(column, [*by, "_i", "_s"]).where(F.col("_j").between(F.col("j"), F.col("j") + up))
    low = here.withColumn("_s", span("_i", wide)).join(row, [*by, "_j", "_s"]).where(in_core)
    # a cell's rows are dealt once, for all that follows
    fringe = left.select(*key, "bound", "x", "y", "w").unionByName(low.select(*key, "bound", "x", "y", "w")).repartition(*key)
    # all of the cell's boxes cover the core
    seen = fringe.withColumn("_core", F.col("bound") - F.sum("w").over(Window.partitionBy(*key))).drop("bound")
    if ca == 1:  # a cell is one low edge, and its bound what boxes on it cover at most
        met = seen.withColumn("x0", F.col("i"))
    else:
        # low edges, with what boxes on them cover at most
        edges = _spans(seen, key, "x", a, ["w"], _floor("x", ca) == F.col("i")).withColumn("_most", F.col("_core") + F.col("w"))
        # with y, which asks whether a box of the cell reaches a point on the edge, both uses of fringe are one shuffle
        edges = edges.where(F.col("y") <= (F.col("j") + 1) * cb - 1 + b).select(*key, F.col("x").alias("x0"), "_most").distinct()
        if floor is not None:
            edges = _reaching(edges, floor, "_most", by)
        met = seen.join(edges.drop("_most"), key).where(F.col("x").between(F.col("x0"), F.col("x0") + a))
    on = met.select(*key, "x0", "_core", "y", "w", (F.col("x") == F.col("x0")).cast("bigint").alias("_on"))
    boxes = _spans(on, [*key, "x0"], "y", b, ["w", "_on"], _floor("y", cb) == F.col("j")).where("_on > 0")
    return boxes.select(*by, "x0", F.col("y").alias("y0"), (F.col("_core") + F.col("w")).alias("weight"))


def _heaviest(boxes: DataFrame, by: By) -> DataFrame:
    best = F.max(F.struct("weight", (-F.col("x0")).alias("x"), (-F.col("y0")).alias("y"))).alias("best")
    top = boxes.groupBy(*by).agg(best).where("best is not null")
    return top.select(*by, (-F.col("best.x")).alias("x0"), (-F.col("best.y")).alias("y0"), F.col("best.weight").alias("weight"))


def heaviest_by_bounds(points: DataFrame, a: int, b: int, by: By = ()) -> DataFrame:
    """by, x0, y0, weight: each group's heaviest canonical box with the least x0, then y0. A table in the shared folder;
    what it was made from is deleted."""
    by = list(by)
    whole = save_table(points.select(*by, "x", "y", "w"), "points")  # made once: a source may be dear to read
    tiled = save_table(with_tile(whole, a, b).groupBy(*by, "u", "v").agg(F.sum("w").alias("w"), F.count("*").alias("rows")), "tiles")
    # a tile fits in a box, so some box has the weight of the heaviest one
    floor = tiled.groupBy(*by).agg(F.max("w").alias("least"))
    near = save_table(_near(whole, tiled, floor, a, b, by), "near")
    drop_table(whole)
    root = math.isqrt(tiled.agg(F.max("rows")).first()[0] or 0)
    fine = 2 * root + 1
    coarse = min(fine, root + 8)
    ca, cb = max(1, a // coarse), max(1, b // coarse)
    # cells of side 1 add nothing to a bound along their axis: as many cells as elsewhere are left for the other one
    if ca == 1:
        cb = max(1, b // fine)
    elif cb == 1:
        ca = max(1, a // fine)
    cells = save_table(cell_bounds(near, a, b, ca, cb, by, floor), "cells")
    first = Window.partitionBy(*by).orderBy(F.desc("bound"), "i", "j")
    probes = cells.withColumn("_r", F.row_number().over(first)).where(F.col("_r") <= PROBES).drop("_r") if by else cells.orderBy(F.desc("bound"), "i", "j").limit(PROBES)
    found = save_table(_heaviest(boxes_of_cells(near, probes, a, b, ca, cb, by), by), "probed")
    floor = found.select(*by, F.col("weight").alias("least"))
    kept = save_table(_reaching(cells, floor, "bound", by), "kept_cells")  # of a known size, so that points needn't move if it is small
    rest = boxes_of_cells(near, kept, a, b, ca, cb, by, floor)
    best = save_table(_heaviest(rest.unionByName(found), by), "heaviest")
    for t in (tiled, near, cells, found, kept):
        drop_table(t)
    return best
