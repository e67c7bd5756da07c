"""Exact engines. All return x0, y0, x1, y1, weight (a row for each group of ``by``), the same box: the heaviest
one whose low edges touch covered points, with the least x0, then y0."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from heavybox.functions.geometry import tile_id

from .bounds import heaviest_by_bounds
from .grid import ALL, cells_from_tiles, dense_cells, tiles, with_cells, with_tile
from .solve import solve_groups

By = Sequence[str]
SLAB_ROWS = 1 << 17


def _result(boxes: DataFrame, a: int, b: int, by: By, weight: str = "solved") -> DataFrame:
    """The best of candidate boxes (x0, y0, weight) for each group."""
    best = F.max(F.struct(F.col(weight).alias("w"), (-F.col("x0")).alias("x"), (-F.col("y0")).alias("y"))).alias("best")
    top = boxes.groupBy(*by).agg(best).where("best is not null")
    x0, y0 = -F.col("best.x"), -F.col("best.y")
    return top.select(*by, x0.alias("x0"), y0.alias("y0"), (x0 + a).alias("x1"), (y0 + b).alias("y1"), F.col("best.w").alias("weight"))


def exact_point(points: DataFrame, by: By = ()) -> DataFrame:
    """Both sides 0: the heaviest location."""
    return _result(points.groupBy(*by, "x", "y").agg(F.sum("w").alias("solved")).withColumnsRenamed({"x": "x0", "y": "y0"}), 0, 0, by)


def exact_line(points: DataFrame, a: int, b: int, by: By = ()) -> DataFrame:
    """One side 0: the heaviest segment along the other axis, one window for each line."""
    along, across, side = ("y", "x", b) if a == 0 else ("x", "y", a)
    w = Window.partitionBy(*by, across).orderBy(along).rangeBetween(0, side)
    return _result(points.withColumn("solved", F.sum("w").over(w)).withColumnsRenamed({"x": "x0", "y": "y0"}), a, b, by)


def anchored_boxes(points: DataFrame, a: int, b: int, by: By = ()) -> DataFrame:
    """x0, y0, weight of every canonical box, as a relational plan: each point meets the points of six tiles (its
    own and the next column, three rows), and a range window over the strip gives the covered weights."""
    here = with_tile(points, a, b)
    reach = F.array(*(F.struct((F.col("u") + du).alias("u"), (F.col("v") + dv).alias("v")) for du in (0, 1) for dv in (-1, 0, 1)))
    asked = here.select(*by, F.col("x").alias("px"), F.col("y").alias("py"), F.explode(reach).alias("t")).select(*by, "px", "py", "t.u", "t.v")
    met = asked.join(here.select(*by, "u", "v", F.col("x").alias("qx"), F.col("y").alias("qy"), "w"), [*by, "u", "v"])
    near = met.where(F.col("qx").between(F.col("px"), F.col("px") + a) & F.col("qy").between(F.col("py") - b, F.col("py") + b))
    strip = Window.partitionBy(*by, "px", "py").orderBy("qy").rangeBetween(0, b)
    sums = near.withColumn("weight", F.sum("w").over(strip)).where("qy <= py")
    return sums.select(*by, F.col("px").alias("x0"), F.col("qy").alias("y0"), "weight")


def exact_rel(points: DataFrame, a: int, b: int, by: By = ()) -> DataFrame:
    """Relational engine: equi-joins and windows, no Python. Boxes are left out by bounds before pairs of points meet."""
    found = heaviest_by_bounds(points, a, b, by)
    return found.select(*by, "x0", "y0", (F.col("x0") + a).alias("x1"), (F.col("y0") + b).alias("y1"), "weight")


def exact_sweep(points: DataFrame, a: int, b: int, by: By = ()) -> DataFrame:
    """Baseline in memory: one plane sweep for each group, in one task. For points that fit a task's memory."""
    return _result(solve_groups(points, by, a, b), a, b, by)


def exact_tiled(points: DataFrame, a: int, b: int, by: By = (), grids: Sequence[int] = ALL) -> DataFrame:
    """Sweeps within cells of the four grids. Some cell contains an optimal box, and only cells with at least a
    quarter of the heaviest one's weight can hold it, so others are left out before any point moves."""
    dense = dense_cells(cells_from_tiles(tiles(points, a, b, by), grids, by), threshold="global", by=by)
    keyed = with_cells(with_tile(points, a, b), grids).join(dense.select(*by, "g", "i", "j"), [*by, "g", "i", "j"], "left_semi")
    return _result(solve_groups(keyed, [*by, "g", "i", "j"], a, b), a, b, by)


def exact_slabs(points: DataFrame, a: int, b: int, slabs: int | None = None, slab_rows: int = SLAB_ROWS) -> DataFrame:
    """Baseline for data beyond memory: divide along x, sweep along y. The x axis is cut into slabs of about
    ``slab_rows`` points, as many as there are points for. Of a point's rectangle (the low corners that cover it) a
    slab gets the two parts that end within it, for its tree; a slab that the rectangle spans gets it as a step of the
    sum that is added to the slab's depth, at its place on the sweep's line (kernels: rectangles that span a tree).
    The borders are approximate quantiles: only balance depends on them."""
    if slabs is None:
        slabs = max(1, -(-points.count() // slab_rows))
    cuts = points.agg(F.array_distinct(F.percentile_approx("x", [k / slabs for k in range(1, slabs)], 100 * slabs)).alias("_cuts")) if slabs > 1 else None
    if cuts is None:
        return exact_sweep(points, a, b)
    slab = lambda v: F.size(F.filter("_cuts", lambda c: c < v))
    placed = points.join(F.broadcast(cuts)).select("x", "y", "w", slab(F.col("x") - a).alias("_first"), slab(F.col("x")).alias("_own"))  # one row of cuts
    spread = placed.withColumn("slab", F.explode(F.sequence("_first", "_own")))
    return _result(solve_groups(spread.withColumn("anchor", F.col("slab") == F.col("_own")), ["slab"], a, b, anchored=True), a, b, ())


def exact_brute(points: DataFrame, a: int, b: int) -> DataFrame:
    """Every pair of coordinates against every point. For checks on a few points only."""
    xs, ys = points.select(F.col("x").alias("x0")).distinct(), points.select(F.col("y").alias("y0")).distinct()
    boxes = xs.crossJoin(ys).crossJoin(points).where(F.col("x").between(F.col("x0"), F.col("x0") + a) & F.col("y").between(F.col("y0"), F.col("y0") + b))
    # canonical boxes only: both low edges touch a covered point
    sums = boxes.groupBy("x0", "y0").agg(F.sum("w").alias("weight"), F.min("x").alias("mx"), F.min("y").alias("my")).where("mx = x0 and my = y0")
    return _result(sums, a, b, (), "weight")


def all_optima(points: DataFrame, a: int, b: int, by: By = ()) -> DataFrame:
    """Every canonical box of the largest weight with its slack: it may move left by up to slack_x and down by up to
    slack_y (until its last covered points touch its high edges) and cover the same points."""
    boxes = anchored_boxes(points, a, b, by).distinct()
    tied = boxes.withColumn("r", F.rank().over(Window.partitionBy(*by).orderBy(F.desc("weight")))).where("r = 1").drop("r") if by else boxes.where(F.col("weight") == boxes.agg(F.max("weight")).scalar())
    u, v = tile_id("x0", a), tile_id("y0", b)
    reach = F.array(*(F.struct((u + i).alias("u"), (v + j).alias("v")) for i in (0, 1) for j in (0, 1)))
    asked = tied.withColumn("t", F.explode(reach)).select(*by, "x0", "y0", "weight", "t.u", "t.v")
    met = with_tile(points.drop("w"), a, b).join(asked, [*by, "u", "v"])
    inside = met.where(F.col("x").between(F.col("x0"), F.col("x0") + a) & F.col("y").between(F.col("y0"), F.col("y0") + b))
    ends = inside.groupBy(*by, "x0", "y0", "weight").agg(F.max("x").alias("_x"), F.max("y").alias("_y"))
    return ends.select(*by, "x0", "y0", "weight", (F.col("x0") + a - F.col("_x")).alias("slack_x"), (F.col("y0") + b - F.col("_y")).alias("slack_y"))


def exact_solve(points: DataFrame, a: int, b: int, method: str = "auto", by: By = ()) -> DataFrame:
    if a < 0 or b < 0:
        raise ValueError("sides are 0 or more")
    if a == 0 and b == 0:
        return exact_point(points, by)
    if a == 0 or b == 0:
        return exact_line(points, a, b, by)
    engines = {"auto": exact_tiled, "tiled": exact_tiled, "rel": exact_rel, "sweep": exact_sweep}
    if method == "slabs":
        return exact_slabs(points, a, b)
    return engines[method](points, a, b, by)


def unit_weights(points: DataFrame) -> DataFrame:
    """Count placement: every source row weighs 1, so a location weighs its number of rows."""
    return points.withColumn("w", F.col("n"))


def exact_square(points: DataFrame, a: int, **options) -> DataFrame:
    return exact_solve(points, a, a, **options)


def best_site(points: DataFrame, side: int, **options) -> DataFrame:
    """The centre of the best delivery square, in half units: (2x, 2y, weight)."""
    box = exact_square(points, side, **options)
    return box.select(*options.get("by", ()), (F.col("x0") * 2 + side).alias("centre_x2"), (F.col("y0") * 2 + side).alias("centre_y2"), "weight")


def peak_density(points: DataFrame, side: int, **options) -> DataFrame:
    """Rows in the fullest square, and the square's area."""
    return exact_square(unit_weights(points), side, **options).select(*options.get("by", ()), F.col("weight").alias("rows"), F.lit(side * side).cast("bigint").alias("area"))
