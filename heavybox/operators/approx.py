"""Approximate placement: one global sample, samples in dense cells of one grid, and of four shifted grids.

The four grids are one plan with the grid's number as a leading key: points are read once for the tiles' sums, once
for the samples of dense cells, once for the quality of boxes found on samples (unless all cells were complete), and
once for the finalists; no step brings more than tiles, draws or candidates together, and none goes through the driver.
Dense cells, candidates and finalists, all small beside the points, are tables in the shared folder while a method
runs; only its result stays.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from heavybox.functions.geometry import tile_id
from heavybox.functions.sampling import buckets_for, draws_bernoulli, draws_prefix, draws_poisson, draws_reservoir, draws_uniform, draws_with_replacement, sample_bucket, with_poisson
from heavybox.functions.sizes import choose_grouping
from heavybox.storage import drop_table, save_table

from .exact import SLAB_ROWS, By, exact_slabs, exact_sweep
from .grid import ALL, cells_from_tiles, dense_cells, tiles, with_cells, with_tile
from .measure import covered_weight
from .solve import solve_groups

SAMPLERS = {"prefix": draws_prefix, "poisson": draws_poisson}


def global_sample(points: DataFrame, a: int, b: int, s: int, seed: int = 1, mode: str = "wor", n: int | None = None, solve: str = "auto", memory_rows: int = SLAB_ROWS) -> DataFrame:
    """Solves a sample of s rows of the whole set, and weighs the box found on all points: x0, y0, x1, y1, weight,
    sample_size. mode: 'wor' (without replacement), 'wr' (with), 'bernoulli' (share s / n). solve: 'sweep' (in the
    memory of one task), 'slabs' (beyond it), or 'auto', which takes slabs for more than ``memory_rows`` rows."""
    if mode == "wor":
        sample = draws_uniform(points, s, seed)
    elif mode == "wr":
        drawn = draws_with_replacement(points, s, seed)
        sample = drawn.withColumn("w", F.col("w") * F.col("mult")).drop("mult")
    elif mode == "bernoulli":
        sample = draws_bernoulli(points, min(1.0, s / (n if n is not None else max(1, points.count()))), seed)
    else:
        raise ValueError(mode)
    sample = save_table(sample.select("pid", "x", "y", "w"), "sample")
    how = solve if solve != "auto" else "sweep" if s <= memory_rows else "slabs"
    box = {"sweep": exact_sweep, "slabs": exact_slabs}[how](sample, a, b).select("x0", "y0")
    weighed = covered_weight(points, box, a, b)
    made = weighed.select("x0", "y0", (F.col("x0") + a).alias("x1"), (F.col("y0") + b).alias("y1"), "weight").withColumn("sample_size", F.lit(s).cast("bigint"))
    made = save_table(made, "global-sample")
    drop_table(sample)
    return made


def cell_samples(points: DataFrame, dense: DataFrame, a: int, b: int, s: int, seed: int = 1, grids: Sequence[int] = ALL, by: By = (), sampler: str = "prefix", size_rule: str = "points", grouping: str | None = None) -> DataFrame:
    """S(c) of each dense cell: by, g, i, j, pid, x, y, w, mult, full. A cell of at most s points (or locations, with
    size_rule 'rows') gives all of them; any other gives s weighted draws with replacement.

    grouping says how a cell's points come together: 'sort' (ranges of cells and hashes, sorted, which is the order the
    draws need), 'distribute' (hashed by cell and part, unsorted), 'resident' (they don't: reservoirs in the scan's
    tasks, of which s rows a cell and task move), or None (as the planner chooses for the sampler). Sorting and
    distribution draw the same, and no cell is in one task: its parts are.
    """
    if grouping == "resident":
        sampler = "reservoir"
    keys = [*by, "g", "i", "j"]
    size = F.col("cn" if size_rule == "points" else "rows")
    marked = dense.select(*keys, "cw", (size <= s).alias("full"))
    # the part of a point is hashed once, not in each grid
    hashed = points if sampler == "poisson" else points.withColumn("bucket", sample_bucket(buckets_for(dense.agg(F.max("cn")).first()[0])))
    placed = with_cells(with_tile(hashed, a, b), grids).drop("u", "v").join(marked, keys)
    columns = [*keys, "pid", "x", "y", "w"]
    whole = placed.where("full").select(*columns, F.lit(1).cast("bigint").alias("mult"), "full")
    large = placed.where(~F.col("full")).select(*columns, *([] if sampler == "poisson" else ["bucket"]))
    if grouping == "sort":
        large = large.repartitionByRange(*keys, "bucket").sortWithinPartitions(*keys, "bucket", "x", "y")
    elif grouping == "distribute":
        large = large.repartition(*keys, "bucket")
    totals = marked.where(~F.col("full"))
    if sampler == "poisson" and grouping is None:  # one pass over the points: complete cells and draws alike
        return with_poisson(placed, F.lit(float(s)) * F.col("w") / F.col("cw"), seed, keys, F.col("full")).select(*columns, "mult", "full")
    drawn = draws_reservoir(large, keys, s, seed) if sampler == "reservoir" else SAMPLERS[sampler](large, totals, keys, s, seed)
    return whole.unionByName(drawn.select(*columns, F.col("mult").cast("bigint").alias("mult")).withColumn("full", F.lit(False)))


def solve_cells(samples: DataFrame, a: int, b: int, by: By = ()) -> DataFrame:
    """r(c) of each dense cell: the exact placement on a complete cell, the count placement on a sample."""
    keys = [*by, "g", "i", "j", "full"]
    return solve_groups(samples.withColumn("_weight", F.when(F.col("full"), F.col("w")).otherwise(F.col("mult"))), keys, a, b, weight="_weight")


def cell_quality(points: DataFrame, candidates: DataFrame, a: int, b: int, by: By = ()) -> DataFrame:
    """candidates with ``quality``: the weight of the cell's own points in its box. A complete cell's is known from
    its solution; the points of other cells are read once more."""
    keys = [*by, "g", "i", "j"]
    open_ = candidates.where(~F.col("full")).select(*keys, "x0", "y0")
    if open_.isEmpty():
        return candidates.withColumn("quality", F.col("solved"))
    grids = with_cells(with_tile(points, a, b)).drop("u", "v")
    inside = grids.join(open_, keys).where(F.col("x").between(F.col("x0"), F.col("x0") + a) & F.col("y").between(F.col("y0"), F.col("y0") + b))
    sums = inside.groupBy(*keys).agg(F.sum("w").alias("_q"))
    return candidates.join(sums, keys, "left").withColumn("quality", F.when(F.col("full"), F.col("solved")).otherwise(F.coalesce("_q", F.lit(0)))).drop("_q")


def quality_estimate(candidates: DataFrame, dense: DataFrame, samples: DataFrame, by: By = ()) -> DataFrame:
    """As cell_quality from the samples alone, without another scan: the share of draws in the box times the cell's
    weight (rounded down)."""
    keys = [*by, "g", "i", "j"]
    drawn = samples.where(~F.col("full")).groupBy(*keys).agg(F.sum("mult").alias("_s"))
    joined = candidates.join(dense.select(*keys, "cw"), keys).join(drawn, keys, "left")
    share = F.floor(F.col("solved").cast("decimal(19,0)") * F.col("cw").cast("decimal(19,0)") / F.col("_s")).cast("bigint")
    return joined.withColumn("quality", F.when(F.col("full"), F.col("solved")).otherwise(share)).drop("_s", "cw")


def best_cell(candidates: DataFrame, by: By = ()) -> DataFrame:
    """The cell-sample box of the highest quality of each grid; ties go to the least x0, then y0."""
    best = F.max(F.struct("quality", (-F.col("x0")).alias("x"), (-F.col("y0")).alias("y"))).alias("best")
    top = candidates.groupBy(*by, "g").agg(best, F.bool_and("full").alias("full"), F.count("*").alias("dense"))
    return top.select(*by, "g", (-F.col("best.x")).alias("x0"), (-F.col("best.y")).alias("y0"), F.col("best.quality").alias("quality"), "full", "dense")


def pick_grouping(dense: DataFrame, s: int, memory: int | None = None) -> str:
    """The grouping that fits cells (of all grids and groups), their samples and ``memory`` points of memory."""
    row = dense.agg(F.count("*").alias("cells"), F.coalesce(F.sum("cn"), F.lit(0)).alias("n")).first()
    return choose_grouping(row.cells, s, row.n, memory=memory)


def grid_finalists(points: DataFrame, a: int, b: int, s: int, *, grids: Sequence[int] = ALL, seed: int = 1, rule: str = "ge", threshold: str = "per_grid", sampler: str = "prefix", quality: str = "exact", grouping: str | None = None, memory: int | None = None, by: By = ()) -> DataFrame:
    """A row for each grid: its best box, quality, whether all its dense cells were complete, and their number. A table.

    grouping 'auto' chooses by the number of cells, s and ``memory`` (points; a tenth of them if not said).
    """
    dense = save_table(dense_cells(cells_from_tiles(tiles(points, a, b, by), grids, by), rule, threshold, by), "dense")
    if grouping == "auto":
        grouping = pick_grouping(dense, s, memory)
    if quality == "exact":
        candidates = save_table(solve_cells(cell_samples(points, dense, a, b, s, seed, grids, by, sampler, grouping=grouping), a, b, by), "candidates")
        scored, made = cell_quality(points, candidates, a, b, by), [dense, candidates]
    else:
        samples = save_table(cell_samples(points, dense, a, b, s, seed, grids, by, sampler, grouping=grouping), "samples")
        candidates = save_table(solve_cells(samples, a, b, by), "candidates")
        scored, made = quality_estimate(candidates, dense, samples, by), [dense, samples, candidates]
    best = save_table(best_cell(scored, by), "finalists")
    for t in made:
        drop_table(t)
    return best


def grid_sample(points: DataFrame, a: int, b: int, s: int, grid: int = 0, **options) -> DataFrame:
    """Samples in the dense cells of one grid: x0, y0, x1, y1, quality, is_exact, dense."""
    best = grid_finalists(points, a, b, s, grids=[grid], **options)
    return best.select(*options.get("by", ()), "x0", "y0", (F.col("x0") + a).alias("x1"), (F.col("y0") + b).alias("y1"), "quality", F.col("full").alias("is_exact"), "dense")


def finalists_covered(points: DataFrame, finalists: DataFrame, a: int, b: int, by: By = ()) -> DataFrame:
    """finalists with ``weight``: all that they cover, in one scan of the points. Each covers a point, its corner's."""
    u, v = tile_id("x0", a), tile_id("y0", b)
    reach = F.array(*(F.struct((u + i).alias("u"), (v + j).alias("v")) for i in (0, 1) for j in (0, 1)))
    asked = finalists.withColumn("_t", F.explode(reach)).select("*", "_t.u", "_t.v").drop("_t")
    inside = F.col("x").between(F.col("x0"), F.col("x0") + a) & F.col("y").between(F.col("y0"), F.col("y0") + b)
    met = with_tile(points.select(*by, "x", "y", "w"), a, b).join(asked, [*by, "u", "v"]).where(inside)
    return met.groupBy(*finalists.columns).agg(F.sum("w").alias("weight"))


def shifted_grid_sample(points: DataFrame, a: int, b: int, s: int, *, by: By = (), **options) -> DataFrame:
    """Samples in the dense cells of four shifted grids: x0, y0, x1, y1, weight, sample_size, is_exact.

    With s from sample_size(n, eps) the box covers at least (1 - eps) of the optimum with a chance of 1 - 1/n;
    is_exact says that every dense cell was complete, and the box an optimum.
    """
    finalists = grid_finalists(points, a, b, s, by=by, **options)
    weighed = finalists_covered(points, finalists, a, b, by)
    best = F.max(F.struct("weight", (-F.col("x0")).alias("x"), (-F.col("y0")).alias("y"))).alias("best")
    top = weighed.groupBy(*by).agg(best, F.bool_and("full").alias("is_exact")).where("best is not null")
    x0, y0 = -F.col("best.x"), -F.col("best.y")
    made = top.select(*by, x0.alias("x0"), y0.alias("y0"), (x0 + a).alias("x1"), (y0 + b).alias("y1"), F.col("best.weight").alias("weight"), F.lit(s).cast("bigint").alias("sample_size"), "is_exact")
    made = save_table(made, "shifted-grid-sample")
    drop_table(finalists)
    return made
