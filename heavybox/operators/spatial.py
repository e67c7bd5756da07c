"""The stabbing dual, joins by range and order, and the relational operators that users of placements need."""

from __future__ import annotations

import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from heavybox.functions.geometry import tile_id

from .bounds import heaviest_by_bounds
from .exact import exact_solve
from .grid import cell_weights, dense_cells, tiles, with_tile
from .measure import covered_weight


def vicinity_rects(points: DataFrame, a: int, b: int) -> DataFrame:
    """The dual: for each point the a x b rectangle around it, in half units so that its borders are integers."""
    return points.select("pid", "w", (F.col("x") * 2 - a).alias("left2"), (F.col("x") * 2 + a).alias("right2"), (F.col("y") * 2 - b).alias("low2"), (F.col("y") * 2 + b).alias("high2"))


def stab_depth(rects: DataFrame, probes: DataFrame, a: int, b: int) -> DataFrame:
    """Probes (ox2, oy2, in half units) with the weight of the rectangles that they stab; 0 where none."""
    probes = probes.select("ox2", "oy2").distinct()
    u, v = tile_id("ox2", 2 * a), tile_id("oy2", 2 * b)
    here = probes.withColumn("u", u).withColumn("v", v)
    reach = F.array(*(F.struct((tile_id("left2", 2 * a) + i).alias("u"), (tile_id("low2", 2 * b) + j).alias("v")) for i in (0, 1) for j in (0, 1)))
    met = rects.withColumn("t", F.explode(reach)).select("*", "t.u", "t.v").join(here, ["u", "v"])
    inside = met.where(F.col("ox2").between(F.col("left2"), F.col("right2")) & F.col("oy2").between(F.col("low2"), F.col("high2")))
    sums = inside.groupBy("ox2", "oy2").agg(F.sum("w").alias("depth"))
    return probes.join(sums, ["ox2", "oy2"], "left").withColumn("depth", F.coalesce("depth", F.lit(0).cast("bigint")))


def deepest_stab(rects: DataFrame, a: int, b: int) -> DataFrame:
    """ox2, oy2, depth: the point, in half units, that stabs the most weight of rectangles; of several the one with the
    least ox2, then oy2. Solved on the rectangles' edges alone: some deepest point lies on the right edge of one of them
    and on the high edge of another, and stabs those whose right and high edges are within 2a and 2b behind it. Places
    are left out by bounds on their depth before edges meet (bounds)."""
    found = heaviest_by_bounds(rects.select(F.col("right2").alias("x"), F.col("high2").alias("y"), "w"), 2 * a, 2 * b)
    return found.select(F.col("x0").alias("ox2"), F.col("y0").alias("oy2"), F.col("weight").alias("depth"))


def solve_dual(points: DataFrame, a: int, b: int) -> DataFrame:
    """The placement by way of its dual: x0, y0, weight of the box around the deepest stabbing point."""
    deep = deepest_stab(vicinity_rects(points, a, b), a, b)
    return deep.select(F.expr(f"(ox2 - {a}) div 2").alias("x0"), F.expr(f"(oy2 - {b}) div 2").alias("y0"), F.col("depth").alias("weight"))


def sweep_status(points: DataFrame, a: int, b: int, y: int) -> DataFrame:
    """The intervals that a sweep's line has when the boxes' low edge is at x, and the strip starts at y: start,
    finish and depth, from the edges of rectangles [x, x + a] of points with y in [.., y + b] of the strip."""
    near = points.where(F.lit(y).between(F.col("y"), F.col("y") + b))
    edges = near.select(F.col("x").alias("at"), F.col("w").alias("d")).union(near.select(F.col("x") + a, -F.col("w")))
    steps = edges.groupBy("at").agg(F.sum("d").alias("d"))
    along = Window.orderBy("at")  # the status of one line: what a sweep holds in memory
    depth = F.sum("d").over(along.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return steps.select(F.col("at").alias("start"), F.lead("at").over(along).alias("finish"), depth.alias("depth")).where("finish is not null")


def points_in_box(points: DataFrame, x0: int, y0: int, a: int, b: int) -> DataFrame:
    """A range query; as a filter on plain columns it reaches the scan."""
    return points.where(F.col("x").between(x0, x0 + a) & F.col("y").between(y0, y0 + b))


def range_stats(points: DataFrame, x0: int, y0: int, a: int, b: int) -> DataFrame:
    inside = points_in_box(points, x0, y0, a, b)
    return inside.agg(F.count("*").alias("locations"), F.coalesce(F.sum("w"), F.lit(0)).alias("weight"), F.min("w").alias("least"), F.max("w").alias("most"), F.coalesce(F.sum("n"), F.lit(0)).alias("rows"))


def near_pairs(left: DataFrame, right: DataFrame, a: int, b: int) -> DataFrame:
    """Pairs of points at most a apart in x and b in y: an equi-join on tiles, never a nested loop."""
    one = with_tile(left, a, b).select("u", "v", F.col("x").alias("px"), F.col("y").alias("py"), F.col("w").alias("pw"))
    reach = F.array(*(F.struct((F.col("u") + i).alias("u"), (F.col("v") + j).alias("v")) for i in (-1, 0, 1) for j in (-1, 0, 1)))
    two = with_tile(right, a, b).withColumn("t", F.explode(reach)).select("t.u", "t.v", F.col("x").alias("qx"), F.col("y").alias("qy"), F.col("w").alias("qw"))
    return one.join(two, ["u", "v"]).where((F.abs(F.col("px") - F.col("qx")) <= a) & (F.abs(F.col("py") - F.col("qy")) <= b)).drop("u", "v")


def range_join(points: DataFrame, boxes: DataFrame, a: int, b: int) -> DataFrame:
    """Points and the boxes (x0, y0) that cover them."""
    reach = F.array(*(F.struct((tile_id("x0", a) + i).alias("u"), (tile_id("y0", b) + j).alias("v")) for i in (0, 1) for j in (0, 1)))
    asked = boxes.withColumn("t", F.explode(reach)).select("x0", "y0", "t.u", "t.v")
    met = with_tile(points, a, b).join(asked, ["u", "v"])
    return met.where(F.col("x").between(F.col("x0"), F.col("x0") + a) & F.col("y").between(F.col("y0"), F.col("y0") + b)).drop("u", "v")


def as_of_join(left: DataFrame, right: DataFrame, at: str, keys: Sequence[str], values: Sequence[str], strict: bool = False) -> DataFrame:
    """left with the ``values`` of the last row of right with its keys at or before ``at`` (before, if strict):
    one sort over both sides and a running last value; no join of ranges."""
    order = F.lit(0) if not strict else F.lit(2)
    packed = right.select(*keys, at, order.alias("_side"), F.struct(*values).alias("_v"))
    both = left.withColumn("_side", F.lit(1)).unionByName(packed, allowMissingColumns=True)
    w = Window.partitionBy(*keys).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("_v", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").select(*left.columns, *(F.col(f"_v.{v}").alias(v) for v in values))


def top_disjoint_boxes(points: DataFrame, a: int, b: int, k: int, method: str = "auto") -> DataFrame:
    """Greedy: the heaviest box, then the heaviest on what it leaves uncovered, k times."""
    rest, found = points, None
    for rank in range(1, k + 1):
        box = exact_solve(rest, a, b, method).withColumn("rank", F.lit(rank)).persist()
        found = box if found is None else found.unionByName(box)
        got = box.first()
        if got is None:
            break
        rest = rest.where(~(F.col("x").between(got.x0, got.x1) & F.col("y").between(got.y0, got.y1)))
    return found.select("rank", "x0", "y0", "weight")


def compare_cells(one: DataFrame, other: DataFrame) -> DataFrame:
    """Cells (g, i, j, cw) of two sets side by side."""
    both = one.select("g", "i", "j", F.col("cw").alias("left_w")).join(other.select("g", "i", "j", F.col("cw").alias("right_w")), ["g", "i", "j"], "full_outer")
    return both.select("g", "i", "j", F.coalesce("left_w", F.lit(0)).alias("left_w"), F.coalesce("right_w", F.lit(0)).alias("right_w"))


def neighbour_tiles(tiled: DataFrame) -> DataFrame:
    """Each tile's weight beside those of the tiles before and behind in its row."""
    w = Window.partitionBy("v").orderBy("u")
    beside = lambda f, step: F.when(f("u").over(w) == F.col("u") + step, f("w").over(w))
    return tiled.select("u", "v", "w", beside(F.lag, -1).alias("before"), beside(F.lead, 1).alias("behind"))


def rank_cells(cells: DataFrame) -> DataFrame:
    w = Window.partitionBy("g").orderBy(F.desc("cw"), "i", "j")
    tied = Window.partitionBy("g").orderBy(F.desc("cw"))
    ranks = {"rn": F.row_number().over(w), "rk": F.rank().over(tied), "dr": F.dense_rank().over(tied), "quarter": F.ntile(4).over(w), "share": F.percent_rank().over(tied)}
    return cells.select("g", "i", "j", "cw", *(c.alias(n) for n, c in ranks.items()))


def register(add, on, O, SIDES) -> None:  # noqa: N803
    from heavybox.sources.points import load_points, raw_points

    a, b = SIDES["part_ps"][0]
    ps = O.points("part_ps")
    ev, (ea, eb) = O.points("events_tv"), SIDES["events_tv"][0]
    add("op_range_query", on("orders_dp", lambda p: points_in_box(p, 400, 10_000_000, 100, 5_000_000).select("x", "y", "w")), f"select x, y, w from ({O.points('orders_dp')}) where x between 400 and 500 and y between 10000000 and 15000000")
    add("op_range_stats", on("orders_dp", lambda p: range_stats(p, 400, 10_000_000, 100, 5_000_000)),
        f"select count(*) as locations, cast(coalesce(sum(w), 0) as bigint) as weight, min(w) as least, max(w) as most, cast(coalesce(sum(n), 0) as bigint) as rows from ({O.points('orders_dp')}) where x between 400 and 500 and y between 10000000 and 15000000")
    add("op_near_pairs", on("part_ps", lambda p: near_pairs(p, p, 30, 2).where("(px, py) < (qx, qy)")),
        f"select p.x as px, p.y as py, p.w as pw, q.x as qx, q.y as qy, q.w as qw from ({ps}) p join ({ps}) q on abs(p.x - q.x) <= 30 and abs(p.y - q.y) <= 2 and (p.x, p.y) < (q.x, q.y)")
    add("op_range_join_all_boxes", on("part_ps", lambda p: range_join(p, p.select(F.col("x").alias("x0"), F.col("y").alias("y0")), a, b).select("x0", "y0", "x", "y")),
        f"select q.x as x0, q.y as y0, p.x, p.y from ({ps}) p join ({ps}) q on p.x between q.x and q.x + {a} and p.y between q.y and q.y + {b}")

    def last_purchase(spark, d):
        e = spark.read.parquet(f"{d}/events.parquet").select("user_id", "ts", "event_id", "event_type", "value")
        return as_of_join(e.where("event_type <> 'purchase'").select("user_id", "ts", "event_id"), e.where("event_type = 'purchase'").withColumnRenamed("value", "paid"), "ts", ["user_id"], ["paid"]).select("event_id", "paid")

    add("op_asof_events", last_purchase,
        """select e.event_id, p.value as paid from (select * from events where event_type <> 'purchase') e
           asof left join (select * from events where event_type = 'purchase') p on e.user_id = p.user_id and e.ts >= p.ts""")  # fmt: skip
    add("op_topk_cells", on("events_tv", lambda p: cell_weights(p, ea, eb).orderBy(F.desc("cw"), "g", "i", "j").limit(10).select("g", "i", "j", "cw")), f"select g, i, j, cw from ({O.cells(ev, ea, eb)}) order by cw desc, g, i, j limit 10")
    add("op_topk_disjoint", on("part_ps", lambda p: top_disjoint_boxes(p, 500, 10, 1)), f"select 1 as rank, x0, y0, weight from ({O.best(ps, 500, 10)})")
    add("op_topk_disjoint_5", on("part_ps", lambda p: top_disjoint_boxes(p, 500, 10, 5)))  # rounds aren't one SQL; tests compare with brute force
    add("op_rank_cells", on("part_ps", lambda p: rank_cells(cell_weights(p, a, b))),
        f"""select g, i, j, cw, row_number() over (partition by g order by cw desc, i, j) as rn, rank() over (partition by g order by cw desc) as rk,
            dense_rank() over (partition by g order by cw desc) as dr, percent_rank() over (partition by g order by cw desc) as share, ntile(4) over (partition by g order by cw desc, i, j) as quarter from ({O.cells(ps, a, b)})""")  # fmt: skip
    tiled = f"select {O.ceil_div('x', ea)} as u, {O.ceil_div('y', eb)} as v, cast(sum(w) as bigint) as w from ({ev}) group by 1, 2"
    add("op_window_neighbours", on("events_tv", lambda p: neighbour_tiles(tiles(p, ea, eb))), f"select t.*, l.w as before, r.w as behind from ({tiled}) t left join ({tiled}) l on l.u = t.u - 1 and l.v = t.v left join ({tiled}) r on r.u = t.u + 1 and r.v = t.v")
    add("op_rollup_tiles", on("events_tv", lambda p: tiles(p, ea, eb).rollup("u", "v").agg(F.sum("w").alias("w"), F.grouping_id().alias("level"))), f"select u, v, cast(sum(w) as bigint) as w, grouping_id(u, v) as level from ({tiled}) group by rollup(u, v)")

    def cube(spark, d):
        return raw_points(spark, d, "events_type").withColumn("day", tile_id("x", ea)).cube("grp", "day").agg(F.sum("w").alias("w"), F.count("*").alias("n"))

    raw = O.raw("events_type")
    add("op_cube_cells", cube, f"select grp, day, cast(sum(w) as bigint) as w, count(*) as n from (select *, {O.ceil_div('x', ea)} as day from ({raw})) group by cube(grp, day)")

    def sets(spark, d):
        p = raw_points(spark, d, "events_type").withColumn("day", tile_id("x", ea))
        return spark.sql("select grp, day, sum(w) as w from {p} group by grouping sets ((grp), (day), ())", p=p)

    add("op_grouping_sets", sets, f"select grp, day, cast(sum(w) as bigint) as w from (select *, {O.ceil_div('x', ea)} as day from ({raw})) group by grouping sets ((grp), (day), ())")
    both = lambda p, r: dense_cells(cell_weights(p, ea, eb), r).select("i", "j")
    dge, dgt = (f"select i, j from ({O.dense(ev, ea, eb, rule=r)})" for r in (">=", ">"))
    add("op_except_dense", on("events_tv", lambda p: cell_weights(p, ea, eb).select("i", "j").exceptAll(both(p, "ge"))), f"select i, j from ({O.cells(ev, ea, eb)}) except all ({dge})")
    add("op_intersect_dense", on("events_tv", lambda p: both(p, "ge").intersect(both(p, "gt"))), f"({dge}) intersect ({dgt})")
    add("op_full_outer_flags", lambda s, d: (lambda p: compare_cells(*(cell_weights(p.where(F.col("grp") == f), 400_000, 100) for f in ("A", "R"))))(load_points(s, d, "lineitem_flag")),
        "select coalesce(l.g, r.g) as g, coalesce(l.i, r.i) as i, coalesce(l.j, r.j) as j, coalesce(l.cw, 0) as left_w, coalesce(r.cw, 0) as right_w from "
        + " full join ".join(f"({O.cells(O.points('select * from (' + O.raw('lineitem_flag') + f') where grp = ' + chr(39) + f + chr(39)), 400_000, 100)}) {n}" for f, n in (("A", "l"), ("R", "r")))
        + " on l.g = r.g and l.i = r.i and l.j = r.j")
    add("op_pivot_cells", on("part_ps", lambda p: cell_weights(p, 500, 10).groupBy("i").pivot("g", [0, 1, 2, 3]).agg(F.sum("cw")).select("i", *(F.col(str(g)).alias(f"g{g}") for g in range(4)))),
        "select i, " + ", ".join(f"cast(sum(cw) filter (g = {g}) as bigint) as g{g}" for g in range(4)) + f" from ({O.cells(ps, 500, 10)}) group by i")
    add("op_unpivot_bounds", on("part_ps", lambda p: range_stats(p, 0, 0, 10**9, 10**9).unpivot([], ["locations", "weight", "rows"], "what", "value").withColumn("value", F.col("value").cast("bigint"))),
        f"select unnest(['locations', 'weight', 'rows']) as what, unnest([count(*), cast(sum(w) as bigint), cast(sum(n) as bigint)]) as value from ({ps})")
    add("op_json_weight", lambda s, d: s.read.parquet(f"{d}/events.parquet").select("event_id", (F.from_json("props", "k bigint").k + 1).alias("w")), "select event_id, cast(json_extract(props, '$.k') as bigint) + 1 as w from events")
    add("op_array_axes", lambda s, d: s.read.parquet(f"{d}/embeddings.parquet").select("vec_id", *(F.floor(F.element_at("embedding", k).cast("double") * 1e6).alias(n) for k, n in ((1, "x"), (2, "y")))),
        "select vec_id, cast(floor(cast(embedding[1] as double) * 1e6) as bigint) as x, cast(floor(cast(embedding[2] as double) * 1e6) as bigint) as y from embeddings")
    add("op_distinct_cells", on("docs_len", lambda p: cell_weights(p, 200, 40).agg(F.countDistinct("i", "j", "g").alias("cells"))), f"select count(*) as cells from (select distinct g, i, j from ({O.cells(O.points('docs_len'), 200, 40)}))")
    add("op_box_json", on("part_ps", lambda p: exact_solve(p, 500, 10).select(F.to_json(F.struct("x0", "y0", "weight")).alias("box"))),
        f"""select '{{"x0":' || x0 || ',"y0":' || y0 || ',"weight":' || weight || '}}' as box from ({O.best(ps, 500, 10)})""")
    add("op_covered_many", on("part_ps", lambda p: covered_weight(p, p.select(F.col("x").alias("x0"), F.col("y").alias("y0")), a, b)), O.covered(ps, f"select x as x0, y as y0 from ({ps})", a, b))

    # sources and sinks
    from heavybox.sources import sinks
    from heavybox.sources.points import read_points
    from heavybox.storage import new_folder

    cells_sql = f"select g, i, j, cw, cn from ({O.cells(ps, a, b)})"
    cells_ddl = "i bigint, j bigint, cw bigint, cn bigint, g tinyint"

    def some_cells(s, d):
        return cell_weights(load_points(s, d, "part_ps"), a, b).drop("rows")

    def partitioned(s, d):
        path = new_folder(s, "cells")
        sinks.write_cells(some_cells(s, d), path)
        return sinks.read_back(s, path, cells_ddl).where("g = 2").select("g", "i", "j", "cw", "cn")

    def bucketed(s, d):
        """A join of two bucketed tables on the cell."""
        number = uuid.uuid4().hex  # a name that no earlier run's folder has
        one = sinks.save_cells(some_cells(s, d), f"heavybox_cells_{number}")
        other = sinks.save_cells(dense_cells(cell_weights(load_points(s, d, "part_ps"), a, b)), f"heavybox_dense_{number}")
        return one.join(other.select("g", "i", "j", "t"), ["g", "i", "j"]).select("g", "i", "j", "cw", "t")

    def round_trip(fmt):
        def run(s, d):
            path = new_folder(s, f"cells-{fmt}")
            sinks.write_runs(some_cells(s, d).select("i", "j", "cw", "cn", "g"), path, fmt)
            return sinks.read_back(s, path, cells_ddl, fmt).select("g", "i", "j", "cw", "cn")

        return run

    def clustered(s, d):
        path = new_folder(s, "points")
        sinks.write_clustered(load_points(s, d, "orders_dp"), path, 30, 1_000_000)
        return points_in_box(read_points(s, path, x="x", y="y", w="w"), 400, 10_000_000, 100, 5_000_000)

    add("op_sink_partitioned", partitioned, f"select * from ({cells_sql}) where g = 2")
    add("op_sink_bucketed", bucketed, f"select g, i, j, cw, t from ({O.dense(ps, a, b)})")
    for fmt in ("json", "csv", "orc"):
        add(f"op_sink_{fmt}", round_trip(fmt), cells_sql)
    add("op_sink_clustered", clustered, f"select x, y, w from ({O.points('orders_dp')}) where x between 400 and 500 and y between 10000000 and 15000000")
    add("op_read_points", lambda s, d: read_points(s, f"{d}/lineitem.parquet", x="l_quantity", y="datediff(l_shipdate, date'1995-01-01')", w="l_linenumber", where="l_returnflag = 'R'"),
        "select cast(l_quantity as bigint) as x, date_diff('day', timestamp '1995-01-01', l_shipdate) as y, cast(l_linenumber as bigint) as w from lineitem where l_returnflag = 'R'")

    # common table expressions, hints, approximate counts, maps
    def recursive(s, d):
        """Tiles that points take at sides that double: the sides come from a recursive expression."""
        text = """with recursive sides(k, side) as (select 0, 50L union all select k + 1, side * 2 from sides where k < 6),
                  tiled as (select side, ceil(x / side) as u, ceil(y / side) as v from sides cross join {p}) select side, count(distinct u, v) as tiles from tiled group by side"""
        return s.sql(text, p=load_points(s, d, "part_ps").select("x", "y"))

    add("op_cte_recursive", recursive,
        f"""with recursive sides(k, side) as (select 0, cast(50 as bigint) union all select k + 1, side * 2 from sides where k < 6)
            select side, count(distinct (ceil(x / side), ceil(y / side))) as tiles from sides cross join ({ps}) group by side""")  # fmt: skip
    for hint in ("broadcast", "shuffle_hash", "merge"):
        add(f"op_hint_{hint}", on("events_tv", lambda p, hint=hint: (lambda c: c.join(dense_cells(c).select("g", "i", "j", "t").hint(hint), ["g", "i", "j"]).select("g", "i", "j", "cw", "t"))(cell_weights(p, ea, eb))), f"select g, i, j, cw, t from ({O.dense(ev, ea, eb)})")
    add("op_approx_cells", on("docs_len", lambda p: cell_weights(p, 200, 40).agg((F.abs(F.approx_count_distinct(F.struct("g", "i", "j"), 0.02) / F.count("*") - 1) < 0.1).alias("close"), F.count("*").alias("cells"))), f"select true as close, count(*) as cells from ({O.cells(O.points('docs_len'), 200, 40)})")
    add("op_map_of_maxima", on("part_ps", lambda p: cell_weights(p, a, b).groupBy("g").agg(F.max("cw").alias("t")).agg(F.map_from_entries(F.collect_list(F.struct("g", "t"))).alias("m")).select(*(F.element_at("m", F.lit(g).cast("tinyint")).alias(f"t{g}") for g in range(4)))),
        "select " + ", ".join(f"max(cw) filter (g = {g}) as t{g}" for g in range(4)) + f" from ({O.cells(ps, a, b)})")
    add("op_persisted_tiles", on("part_ps", lambda p: (lambda t: t.join(t.groupBy("v").agg(F.max("w").alias("top")), "v").where("w = top").select("u", "v", "w"))(tiles(p, a, b).persist())),
        f"with t as (select {O.ceil_div('x', a)} as u, {O.ceil_div('y', b)} as v, cast(sum(w) as bigint) as w from ({ps}) group by 1, 2) select u, v, w from t qualify w = max(w) over (partition by v)")
