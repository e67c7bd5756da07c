"""The catalogue of queries: a Spark plan and, where SQL can express it, the DuckDB SQL that must agree."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from heavybox import oracles as O
from heavybox.functions import sampling
from heavybox.functions.geometry import u48
from heavybox.functions.sizes import io_model, sample_size
from heavybox.operators import approx, exact, grid, measure, spatial
from heavybox.plans import sqlsurface, workloads
from heavybox.sources import points as pts
from heavybox.streaming import windows as streams

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

#: Box sides on the point sets, small and large.
SIDES = {
    "events_tv": [(86400, 500), (259200, 2000)], "orders_dp": [(30, 1_000_000), (120, 4_000_000)], "emb_01": [(50_000, 50_000), (100_000, 100_000)],
    "docs_len": [(200, 40), (800, 150)], "part_ps": [(100, 3), (500, 10)],
}
SETS = list(SIDES)


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


def load(ps: str, unit: bool = False) -> Query:
    return lambda spark, d: pts.load_points(spark, d, ps, unit=unit)


def on(ps: str, f: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, d: f(pts.load_points(spark, d, ps))


# Points

for ps, spec in pts.POINT_SETS.items():
    by = tuple(spec.by)
    add(f"pts_{ps}", lambda s, d, ps=ps, by=by: pts.load_points(s, d, ps).select(*by, "x", "y", "w", "n"), O.points(ps, by))
add("pts_rescaled_lineitem", on("lineitem_pd", lambda p: pts.rescale(p).select("x", "y", "w", "n")), O.rescaled("lineitem_pd"))
add("pts_rescaled_embeddings", on("emb_01", lambda p: pts.rescale(p).select("x", "y", "w", "n")), O.rescaled("emb_01"))
add("pts_unit_events", lambda s, d: pts.load_points(s, d, "events_tv", unit=True).select("x", "y", "w", "n"), O.points("events_tv", unit=True))
add("pts_quantised_orders", on("orders_dp", lambda p: pts.quantised(p, 100_000).select("x", "y", "w", "n")),
    f"select x - ((x % 100000) + 100000) % 100000 as x, y - ((y % 100000) + 100000) % 100000 as y, cast(sum(w) as bigint) as w, cast(sum(n) as bigint) as n from ({O.points('orders_dp')}) group by 1, 2")
_BAD = "select cast(c_nationkey as bigint) as x, cast(round(c_acctbal*100) as bigint) as y, cast(case when c_custkey % 7 = 0 then null when c_custkey % 11 = 0 then -1 when c_custkey % 13 = 0 then 0 else 1 end as bigint) as w from {customer}"
add("pts_invalid_dropped", lambda s, d: pts.coalesce_points(pts.checked(s.sql(_BAD, customer=s.read.parquet(f"{d}/customer.parquet")), "drop")).select("x", "y", "w", "n"),
    f"select x, y, cast(sum(w) as bigint) as w, count(*) as n from ({_BAD.replace('{customer}', 'customer')}) where w > 0 group by x, y")
add("pts_swapped_part", on("part_ps", lambda p: pts.swapped(p).select("x", "y", "w")), f"select y as x, x as y, w from ({O.points('part_ps')})")
add("pts_shifted_part", on("part_ps", lambda p: pts.shifted(p, -1000, 7).select("x", "y", "w")), f"select x - 1000 as x, y + 7 as y, w from ({O.points('part_ps')})")

# Grids and densities

A, B = SIDES["events_tv"][0]
P = O.points("events_tv")
add("tiles_events", on("events_tv", lambda p: grid.tiles(p, A, B).select("u", "v", "w", "n")),
    f"select {O.ceil_div('x', A)} as u, {O.ceil_div('y', B)} as v, cast(sum(w) as bigint) as w, cast(sum(n) as bigint) as n from ({P}) group by 1, 2")
for g in range(4):
    add(f"cells_g{g}_events", on("events_tv", lambda p, g=g: grid.cell_weights_directly(p, A, B, g).drop("g")), f"select i, j, cw, cn from ({O.cells(P, A, B, (g,))})")
for ps, sides in SIDES.items():
    a, b = sides[0]
    p = O.points(ps)
    add(f"cells_from_tiles_{ps}", on(ps, lambda f, a=a, b=b: grid.cell_weights(f, a, b).drop("rows")), O.cells(p, a, b))
    add(f"cell_max_{ps}", on(ps, lambda f, a=a, b=b: grid.max_cell_weight(grid.cell_weights(f, a, b))), f"select g, max(cw) as t from ({O.cells(p, a, b)}) group by g")
    add(f"dense_ge_{ps}", on(ps, lambda f, a=a, b=b: grid.dense_cells(grid.cell_weights(f, a, b)).select("g", "i", "j", "cw", "t")), f"select g, i, j, cw, t from ({O.dense(p, a, b)})")
    add(f"dense_gt_{ps}", on(ps, lambda f, a=a, b=b: grid.dense_cells(grid.cell_weights(f, a, b), "gt").select("g", "i", "j", "cw")), f"select g, i, j, cw from ({O.dense(p, a, b, rule='>')})")
    add(f"dense_global_{ps}", on(ps, lambda f, a=a, b=b: grid.dense_cells(grid.cell_weights(f, a, b), threshold="global").select("g", "i", "j", "cw")), f"select g, i, j, cw from ({O.dense(p, a, b, threshold='global')})")
    add(f"bounds_{ps}", on(ps, lambda f, a=a, b=b: grid.optimum_bounds(f, a, b)), f"select cast((max(cw) + 3) // 4 as bigint) as least, max(cw) as most from ({O.cells(p, a, b)})")
    add(f"grid_profile_{ps}", on(ps, lambda f, a=a, b=b: grid.grid_profile(f, a, b, 50)),
        f"""select c.g, cells, c.t, weight, dense, complete, solved from
            (select g, count(*) as cells, max(cw) as t, cast(sum(cw) as bigint) as weight from ({O.cells(p, a, b)}) group by g) c join
            (select g, count(*) as dense, count(*) filter (cn <= 50) as complete, cast(sum(least(cn, 50)) as bigint) as solved from ({O.dense(p, a, b)}) group by g) d on c.g = d.g""")  # fmt: skip
add("covering_grid_part", on("part_ps", lambda p: p.select("x", "y", grid.covering_grid(F.col("x"), F.col("y"), 100, 3).alias("c")).select("x", "y", "c.g", "c.i", "c.j")),
    # the only grid whose half-open cell holds the whole box: its low edge is at most one side behind the cell's
    f"""select x, y, g, i, j from ({O.grid_points(O.points('part_ps'), 100, 3)}) where x - ((i - 1) * 200 + case when g in (1, 2) then 100 else 0 end) <= 100
        and y - ((j - 1) * 6 + case when g in (2, 3) then 3 else 0 end) <= 3""")  # fmt: skip
add("op_anti_sparse", on("events_tv", lambda p: grid.sparse_points(p, grid.dense_cells(grid.cell_weights(p, A, B)), A, B, 0).select("x", "y", "w")),
    f"select x, y, w from ({O.grid_points(P, A, B, (0,))}) where (i, j) not in (select (i, j) from ({O.dense(P, A, B, (0,))}))")
add("op_semi_dense", on("events_tv", lambda p: grid.dense_points(p, grid.dense_cells(grid.cell_weights(p, A, B)), A, B, 0).select("x", "y", "w")),
    f"select x, y, w from ({O.grid_points(P, A, B, (0,))}) where (i, j) in (select (i, j) from ({O.dense(P, A, B, (0,))}))")

# Exact engines: one meaning, one oracle

for ps, sides in SIDES.items():
    for size, (a, b) in zip(("small", "large"), sides, strict=True):
        want = O.best(O.points(ps), a, b)
        engines = ["rel", "sweep", "tiled", "slabs"] if size == "large" else ["tiled", "rel"]
        for e in engines:
            add(f"exact_{e}_{ps}_{size}", on(ps, lambda p, a=a, b=b, e=e: exact.exact_solve(p, a, b, e)), want)
    a, b = sides[1]
    add(f"exact_count_{ps}", on(ps, lambda p, a=a, b=b: exact.exact_solve(exact.unit_weights(p), a, b)), O.best(O.points(ps, unit=True), a, b))
add("exact_tiled_lineitem", on("lineitem_pd", lambda p: exact.exact_tiled(p, 100_000, 25)), O.best(O.points("lineitem_pd"), 100_000, 25))
add("exact_ties_part", on("part_ps", lambda p: exact.all_optima(p, 100, 3)),
    f"""with t as (select x0, y0, weight from ({O.boxes(O.points('part_ps'), 100, 3)}) qualify rank() over (order by weight desc) = 1)
        select x0, y0, weight, x0 + 100 - max(x) as slack_x, y0 + 3 - max(y) as slack_y from t join ({O.points('part_ps')}) p on x between x0 and x0 + 100 and y between y0 and y0 + 3 group by x0, y0, weight""")  # fmt: skip
_LINE = "select *, row_number() over (order by weight desc, x0, y0) as r from (select x as x0, y as y0, cast(sum(w) over (partition by x order by y range between current row and 50000 following) as bigint) as weight from ({p}))"
add("exact_line_customer", on("cust_na", lambda p: exact.exact_solve(p, 0, 50_000)), f"select x0, y0, x0 as x1, y0 + 50000 as y1, weight from ({_LINE.format(p=O.points('cust_na'))}) where r = 1")
add("exact_point_documents", on("docs_len", lambda p: exact.exact_solve(p, 0, 0)), f"select x as x0, y as y0, x as x1, y as y1, w as weight from ({O.points('docs_len')}) order by w desc, x, y limit 1")
add("exact_per_event_type", on("events_type", lambda p: exact.exact_tiled(p, 259_200, 2000, ["grp"])), O.best(O.points("events_type", ("grp",)), 259_200, 2000, ("grp",)))
add("exact_per_user_axis", on("events_uv", lambda p: exact.exact_rel(p, 10, 2000, ["grp"])), O.best(O.points("events_uv", ("grp",)), 10, 2000, ("grp",)))
add("exact_per_region", on("supp_na", lambda p: exact.exact_sweep(p, 5, 200_000, ["grp"])), O.best(O.points("supp_na", ("grp",)), 5, 200_000, ("grp",)))
add("exact_per_returnflag", on("lineitem_flag", lambda p: exact.exact_tiled(p, 400_000, 100, ["grp"])), O.best(O.points("lineitem_flag", ("grp",)), 400_000, 100, ("grp",)))
add("site_per_region", on("supp_na", lambda p: exact.best_site(p, 400, by=["grp"])), f"select grp, x0 * 2 + 400 as centre_x2, y0 * 2 + 400 as centre_y2, weight from ({O.best(O.points('supp_na', ('grp',)), 400, 400, ('grp',))})")
add("peak_density_embeddings", on("emb_01", lambda p: exact.peak_density(p, 100_000)), f"select weight as rows, cast(10000000000 as bigint) as area from ({O.best(O.points('emb_01', unit=True), 100_000, 100_000)})")
add("exact_brute_benchmark", on("bench_len", lambda p: exact.exact_brute(p, 60, 10)), O.best(O.points("bench_len"), 60, 10))
add("dual_depth_events", on("events_tv", lambda p: spatial.stab_depth(spatial.vicinity_rects(p, A, B), p.select((F.col("x") * 2).alias("ox2"), (F.col("y") * 2).alias("oy2")), A, B)),
    f"select q.x * 2 as ox2, q.y * 2 as oy2, cast(sum(p.w) as bigint) as depth from ({P}) q join ({P}) p on 2 * abs(p.x - q.x) <= {A} and 2 * abs(p.y - q.y) <= {B} group by q.x, q.y")
add("dual_equals_primal", on("part_ps", lambda p: spatial.solve_dual(p, 500, 10)), f"select x0, y0, weight from ({O.best(O.points('part_ps'), 500, 10)})")
add("dual_solve_events", on("events_tv", lambda p: spatial.solve_dual(p, A, B)), f"select x0, y0, weight from ({O.best(P, A, B)})")
add("sweep_status_part", on("part_ps", lambda p: spatial.sweep_status(p, 500, 10, 25)),
    f"""with e as (select x as pos, sum(w) as d from ({O.points('part_ps')}) where 25 between y and y + 10 group by x union all
        select x + 500, -sum(w) from ({O.points('part_ps')}) where 25 between y and y + 10 group by x),
        s as (select pos, sum(d) as d from e group by pos)
        select pos as start, lead(pos) over (order by pos) as finish, cast(sum(d) over (order by pos) as bigint) as depth from s qualify finish is not null""")  # fmt: skip

# Sampling

add("u48_events", on("events_tv", lambda p: p.select("x", "y", u48(7, "x", "y").alias("u"))), f"select x, y, {O.u48('7', 'x', 'y')} as u from ({P})")
add("draws_uniform_events", on("events_tv", lambda p: sampling.draws_uniform(p, 300, 5).select("x", "y", "w")), f"select x, y, w from ({P}) order by {O.u48('5', 'x', 'y')}, x, y limit 300")
add("draws_bernoulli_events", on("events_tv", lambda p: sampling.draws_bernoulli(p, 0.25, 5).select("x", "y", "w")), f"select x, y, w from ({P}) where {O.u48('5', 'x', 'y')} < {1 << 46}")
for ps in ("events_tv", "orders_dp"):
    a, b = SIDES[ps][1]
    add(f"draws_prefix_{ps}", on(ps, lambda p, a=a, b=b: approx.cell_samples(p, grid.dense_cells(grid.cell_weights(p, a, b)), a, b, 60).select("g", "i", "j", "x", "y", "mult", "full")),
        f'select g, i, j, x, y, mult, cf as "full" from ({O.samples(O.points(ps), a, b, 60)})')
_A2, _B2 = SIDES["events_tv"][1]


def _sizes(sampler: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        p = pts.load_points(spark, d, "events_tv")
        s = approx.cell_samples(p, grid.dense_cells(grid.cell_weights(p, _A2, _B2)), _A2, _B2, 60, sampler=sampler)
        return s.where(~F.col("full")).groupBy("g", "i", "j").agg(F.sum("mult").alias("draws"))

    return run


_SIZES = f"select g, i, j, cast(60 as bigint) as draws from ({O.dense(P, _A2, _B2)}) where cn > 60"
add("draw_sizes_prefix", _sizes("prefix"), _SIZES)
add("draw_sizes_reservoir", _sizes("reservoir"), _SIZES)
add("draw_sizes_poisson", _sizes("poisson"))  # its hash (xxhash64) isn't in SQL; tests check mean and spread
_EPS = (25, 50, 100, 200, 400, 800)
add("sample_size_table", lambda s, d: s.createDataFrame([(n, e, sample_size(n, e / 1e4), sample_size(n, e / 1e4, kappa=0.08)) for n in (10_000, 60_000, 2_200_000, 20_000_000) for e in _EPS], "n bigint, eps_bp bigint, s bigint, s_safe bigint"),
    "select n, eps_bp, cast(ceil(round(0.01 * log2(n) / (eps_bp / 10000.0) ** 2, 9)) as bigint) as s, cast(ceil(round(0.08 * log2(n) / (eps_bp / 10000.0) ** 2, 9)) as bigint) as s_safe from (values (10000::bigint), (60000), (2200000), (20000000)) a(n), (values (25::bigint), (50), (100), (200), (400), (800)) b(eps_bp)")
add("sample_size_theory", lambda s, d: s.createDataFrame([(n, e, sample_size(n, e / 1e4, "theory")) for n in (10_000, 20_000_000) for e in _EPS], "n bigint, eps_bp bigint, s bigint"),
    "select n, eps_bp, cast(ceil(round((ln(8 / (eps_bp / 10000.0)) + ln(n)) / (eps_bp / 80000.0) ** 2, 9)) as bigint) as s from (values (10000::bigint), (20000000)) a(n), (values (25::bigint), (50), (100), (200), (400), (800)) b(eps_bp)")

# Approximate placement, its draws replayed in SQL

for ps, sides in SIDES.items():
    a, b = sides[1]
    p = O.points(ps)
    add(f"shifted_grid_full_{ps}", on(ps, lambda f, a=a, b=b: approx.shifted_grid_sample(f, a, b, 10**9)), f"select *, cast(1000000000 as bigint) as sample_size, true as is_exact from ({O.best(p, a, b)})")
for ps in ("events_tv", "orders_dp", "docs_len"):
    a, b = SIDES[ps][1]
    p = O.points(ps)
    add(f"shifted_grid_{ps}", on(ps, lambda f, a=a, b=b: approx.shifted_grid_sample(f, a, b, 80)), O.shifted(p, a, b, 80))
    for g in range(4) if ps == "events_tv" else (0,):
        add(f"grid_sample_g{g}_{ps}", on(ps, lambda f, a=a, b=b, g=g: approx.grid_sample(f, a, b, 80, g)),
            f"select x0, y0, x0 + {a} as x1, y0 + {b} as y1, quality, complete as is_exact, dense from ({O.finalists(p, a, b, 80, grids=(g,))})")
    add(f"global_sample_{ps}", on(ps, lambda f, a=a, b=b: approx.global_sample(f, a, b, 400)),
        f"""with s as (select * from ({p}) order by {O.u48('1', 'x', 'y')}, x, y limit 400), k as ({O.best('select * from s', a, b).strip()})
            select x0, y0, x0 + {a} as x1, y0 + {b} as y1, weight, cast(400 as bigint) as sample_size from ({O.covered(p, 'select x0, y0 from k', a, b)})""")  # fmt: skip
add("finalists_events", on("events_tv", lambda p: approx.finalists_covered(p, approx.grid_finalists(p, _A2, _B2, 80), _A2, _B2).select("g", "x0", "y0", "quality", "weight")),
    f"with f as ({O.finalists(P, _A2, _B2, 80)}) select g, x0, y0, quality, weight from f join ({O.covered(P, 'select x0, y0 from f', _A2, _B2)}) using (x0, y0)")


def _candidates(p: DataFrame, s: int = 80) -> tuple[DataFrame, DataFrame, DataFrame]:
    dense = grid.dense_cells(grid.cell_weights(p, _A2, _B2))
    drawn = approx.cell_samples(p, dense, _A2, _B2, s)
    return dense, drawn, approx.solve_cells(drawn, _A2, _B2)


add("cell_quality_events", on("events_tv", lambda p: approx.cell_quality(p, _candidates(p)[2], _A2, _B2).select("g", "i", "j", "x0", "y0", "solved", "quality")),
    f"select g, i, j, x0, y0, solved, quality from ({O.candidates(P, _A2, _B2, 80)})")


def _estimate(p: DataFrame) -> DataFrame:
    dense, drawn, found = _candidates(p)
    return approx.quality_estimate(found, dense, drawn).select("g", "i", "j", "quality")


add("quality_estimate_events", on("events_tv", _estimate),
    f"select c.g, c.i, c.j, case when cf then solved else cast((cast(solved as hugeint) * cw) // 80 as bigint) end as quality from ({O.candidates(P, _A2, _B2, 80)}) c join ({O.dense(P, _A2, _B2)}) d on c.g = d.g and c.i = d.i and c.j = d.j")
add("is_exact_flags", on("events_tv", lambda p: approx.grid_finalists(p, A, B, 100).select("g", F.col("full").alias("is_exact"))), f"select g, bool_and(cn <= 100) as is_exact from ({O.dense(P, A, B)}) group by g")
for eps in (1, 2, 4, 8):

    def _guarantee(spark: SparkSession, d: str, eps: int = eps) -> DataFrame:
        p = pts.load_points(spark, d, "events_tv").persist()
        found = approx.shifted_grid_sample(p, _A2, _B2, sample_size(p.count(), eps / 100, kappa=0.08))
        best = exact.exact_tiled(p, _A2, _B2).select(F.col("weight").alias("m_star"))
        return found.join(F.broadcast(best)).select("m_star", measure.is_approx(F.col("weight"), F.col("m_star"), eps * 100).alias("ok"))  # one row each

    add(f"shifted_grid_ok_eps{eps}", _guarantee, f"select {O.optimum(P, _A2, _B2)} as m_star, true as ok")
add("shifted_grid_per_type", on("events_type", lambda p: approx.shifted_grid_sample(p, 259_200, 2000, 10**9, by=["grp"]).select("grp", "x0", "y0", "weight", "is_exact")),
    f"select grp, x0, y0, weight, true as is_exact from ({O.best(O.points('events_type', ('grp',)), 259_200, 2000, ('grp',))})")

# Measures

add("ratio_table", on("part_ps", lambda p: (lambda boxes: boxes.select("x0", "y0", *measure.error_columns(F.col("weight"), boxes.agg(F.max("weight")).scalar(), 2000)))(exact.anchored_boxes(p, 500, 10).distinct())),
    f"""with b as ({O.boxes(O.points('part_ps'), 500, 10).strip()}), m as (select *, max(weight) over () as m from b)
        select x0, y0, m - weight as error, cast((m - weight) * 10000 // m as bigint) as error_bp, cast(m * 2000 // 10000 as bigint) as permitted,
               cast(weight * 10000 // m as bigint) as ratio_bp, weight * 10000 >= m * 8000 as ok from m""")  # fmt: skip
add("io_model_table", lambda s, d: s.createDataFrame([(m, n, round(io_model(m, n), 3)) for n in (10_000, 2_200_000, 20_000_000) for m in ("scan", "exact_disk", "grid_sort", "grid_distribute", "grid_resident", "shifted_sort", "shifted_one_scan")], "method string, n bigint, blocks double"),
    """with b as (select n, n / 128.0 as s, n // 10 / 128.0 as fan from (values (10000::bigint), (2200000), (20000000)) t(n)),
       c as (select *, s * greatest(1, ln(s) / ln(fan)) as srt from b)
       select unnest(['scan', 'exact_disk', 'grid_sort', 'grid_distribute', 'grid_resident', 'shifted_sort', 'shifted_one_scan']) as method, n,
              unnest([round(s, 3), round(srt, 3), round(srt + s, 3), round(3 * s, 3), round(s, 3), round(4 * (srt + s) + s, 3), round(2 * s, 3)]) as blocks from c""")  # fmt: skip

# of the boxes at all locations
add("covered_weight_all_boxes", on("orders_dp", lambda p: measure.covered_weight(p, p.select(F.col("x").alias("x0"), F.col("y").alias("y0")), 30, 1_000_000)), O.covered_at_points(O.points("orders_dp"), 30, 1_000_000))


def _all_gaps(p: DataFrame) -> DataFrame:
    k = p.withColumn("k", F.lit(0))
    s = sampling.draws_prefix(k, k.groupBy("k").agg(F.sum("w").alias("cw")), ["k"], 2000, 3)
    gaps = measure.sample_discrepancy(p, s, p.select(F.col("x").alias("x0"), F.col("y").alias("y0")), _A2, _B2)
    return gaps.agg(F.max("gap").alias("gap"), (F.max("gap") < 0.05).alias("within"), F.count("*").alias("boxes"))


add("discrepancy_all_boxes", on("events_tv", _all_gaps))


spatial.register(add, on, O, SIDES)
workloads.register(add, O, SIDES)
sqlsurface.register(add, on, O)
streams.register(add)
