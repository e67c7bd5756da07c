"""The experiments: calibrated sides, accuracy curves over many runs, times, transfers, growth.

Runs of a randomised method differ only in their seed, so all runs of a setting are one plan in which the run's
number is a leading key of every grouping: a curve point costs one job instead of twenty.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from heavybox.functions.geometry import u48
from heavybox.functions.sampling import draws_uniform
from heavybox.functions.sizes import choose_grouping, io_model, sample_size
from heavybox.operators import approx, exact, grid, measure
from heavybox.operators.kernels import heaviest_box
from heavybox.sources import points as pts
from heavybox.storage import drop_table, save_table

EPS_BP = (25, 50, 100, 200, 400, 800)
TARGETS = (256, 512, 1024, 2048, 4096, 8192, 16384)
RUNS = 20
BLOCK_BYTES = 4096


def optimum(points: DataFrame, a: int, b: int, method: str = "sweep") -> int:
    row = exact.exact_solve(points, a, b, method).select("weight").first()
    return row.weight if row else 0


def calibrate_side(points: DataFrame, target: int, top: int = 10**9, method: str = "slabs") -> int | None:
    """The least integer side whose best square holds the target weight or more, by bisection: the optimum grows
    with the side. Bounds from the cells' weights spare most exact solutions: a side is too small if four cells'
    worth is, and large enough if a quarter of a cell is. None if the whole set weighs less."""
    if (points.agg(F.sum("w")).first()[0] or 0) < target:
        return None
    lo, hi = 0, top
    while hi - lo > 1:
        mid = (lo + hi) // 2
        bounds = grid.optimum_bounds(points, mid, mid).first()
        if bounds.most < target:
            lo = mid
        elif bounds.least >= target or optimum(points, mid, mid, method) >= target:
            hi = mid
        else:
            lo = mid
    return hi


def calibrate_sides(points: DataFrame, targets: Sequence[int], top: int = 10**9) -> DataFrame:
    """m_star (target), side, reached (the best weight with it), under (that with one less) for each target that the set
    can reach: bisections side by side, a task for each target. For sets that fit a task; calibrate_side has no bound."""

    def bisect(table: pa.Table) -> pa.Table:
        x, y, w = (table.column(c).to_numpy() for c in ("x", "y", "w"))
        target = table.column("m_star")[0].as_py()
        best = lambda side: heaviest_box(x, y, w, side, side)[0]
        lo, hi, rows = 0, top, []
        if w.sum() >= target:
            while hi - lo > 1:
                mid = (lo + hi) // 2
                lo, hi = (lo, mid) if best(mid) >= target else (mid, hi)
            rows = [(target, hi, best(hi), best(lo))]
        return pa.table({n: pa.array([r[i] for r in rows], pa.int64()) for i, n in enumerate(("m_star", "side", "reached", "under"))})

    spread = points.withColumn("m_star", F.explode(F.array(*(F.lit(t).cast("bigint") for t in targets))))
    return spread.select("m_star", "x", "y", "w").groupBy("m_star").applyInArrow(bisect, "m_star bigint, side bigint, reached bigint, under bigint")


def miniature(points: DataFrame, share: float, seed: int = 11) -> DataFrame:
    """A uniform part of a set, by hash."""
    return points.where(u48(seed, "pid") < int(share * (1 << 48)))


def over_runs(points: DataFrame, runs: int = RUNS) -> DataFrame:
    return points.withColumn("run", F.explode(F.sequence(F.lit(1), F.lit(runs))))


def shifted_runs(points: DataFrame, a: int, b: int, s: int, runs: int = RUNS, **options) -> DataFrame:
    """run, covered of as many runs of the four-grid method."""
    found = approx.shifted_grid_sample(over_runs(points, runs), a, b, s, by=["run"], **options)
    return found.select("run", F.col("weight").alias("covered"), "is_exact")


def single_grid_runs(points: DataFrame, a: int, b: int, s: int, g: int, runs: int = RUNS, **options) -> DataFrame:
    """run, covered of as many runs of one grid alone."""
    spread = over_runs(points, runs)
    best = approx.grid_finalists(spread, a, b, s, grids=[g], by=["run"], **options)
    return approx.finalists_covered(spread, best, a, b, ["run"]).select("run", F.col("weight").alias("covered"))


def global_runs(points: DataFrame, a: int, b: int, s: int, runs: int = RUNS) -> DataFrame:
    """run, covered of as many global samples of s locations without replacement."""
    spread = over_runs(points, runs)
    sample = uniform_by_run(spread, s)
    box = exact.exact_sweep(sample, a, b, ["run"]).select("run", "x0", "y0")
    return measure.covered_weight(spread, box, a, b, ["run"]).select("run", F.col("weight").alias("covered"))


def uniform_by_run(spread: DataFrame, s: int) -> DataFrame:
    """Of each run its own s points: the run is part of the hash, there is no other seed."""
    return draws_uniform(spread, s, None, by=["run"])


def curve(points: DataFrame, a: int, b: int, method: str, sizes: Sequence[int], runs: int = RUNS, name: str = "") -> DataFrame:
    """A row for each run and size: dataset, method, s, run, covered, m_star."""
    best = optimum(points, a, b, "tiled")
    out = None
    for s in sizes:
        made = (shifted_runs if method == "shifted" else global_runs)(points, a, b, s, runs).select("run", "covered")
        made = made.select(F.lit(name).alias("dataset"), F.lit(method).alias("method"), F.lit(s).cast("bigint").alias("s"), "run", "covered", F.lit(best).cast("bigint").alias("m_star"))
        out = made if out is None else out.unionByName(made)
    return out


def required_global(points: DataFrame, a: int, b: int, eps_bp: int, n: int, shares: Sequence[float] = (0.1, 0.3, 0.5, 0.7, 0.9), runs: int = 5) -> int:
    """The smallest of the tried shares of n with which global sampling keeps to an error on average; n if none does."""
    tried = measure.achieved_eps(curve(points, a, b, "global", [max(1, int(n * f)) for f in shares], runs), "mean")
    row = measure.required_sample(tried, eps_bp).first()
    return row.s if row else n


def timed(f: Callable[[], DataFrame], repeat: int = 1) -> float:
    """Mean seconds of running a plan to its end."""
    start = time.perf_counter()
    for _ in range(repeat):
        f().write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - start) / repeat


def moved_blocks(spark: SparkSession, f: Callable[[], DataFrame]) -> int:
    """Blocks of 4 KB that a plan reads, shuffles and spills, from Spark's own stage figures."""
    def stages() -> list:
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
        found = spark.sparkContext._jsc.sc().statusStore().stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
        return [found.apply(i) for i in range(found.size())]

    last = max((s.stageId() for s in stages()), default=-1)  # older ones may be forgotten meanwhile
    f().write.format("noop").mode("overwrite").save()
    new = [s for s in stages() if s.stageId() > last]
    return sum(s.inputBytes() + s.shuffleReadBytes() + s.shuffleWriteBytes() + s.diskBytesSpilled() for s in new) // BLOCK_BYTES


def match_runtime(points: DataFrame, a: int, b: int, seconds: float, n: int) -> int:
    """A global sample's size that takes about as long as given, by doubling."""
    s = 64
    while s < n and timed(lambda s=s: approx.global_sample(points, a, b, s)) < seconds:
        s *= 2
    return min(s, n)


def compare_methods(spark: SparkSession, points: DataFrame, a: int, b: int, eps_bp: int, n: int, global_s: int, transfers: bool = False, runs: int = 1) -> list[tuple]:
    """(method, eps_bp, s, seconds or blocks) of the three methods at one setting, the mean of runs with seeds of their
    own. Every run works from the points; nothing of one is left to the next."""
    s = sample_size(n, eps_bp / 10_000)
    plans = {
        "exact": lambda seed: exact.exact_slabs(points, a, b), "shifted": lambda seed: approx.shifted_grid_sample(points, a, b, s, seed=seed, sampler="poisson"),
        "global": lambda seed: approx.global_sample(points, a, b, min(n, global_s), seed=seed),
    }
    cost = (lambda f: float(moved_blocks(spark, f))) if transfers else timed
    size = {"exact": n, "shifted": s, "global": min(n, global_s)}
    return [(m, eps_bp, size[m], sum(cost(lambda f=f, k=k: f(k)) for k in range(1, runs + 1)) / runs) for m, f in plans.items()]


MEASURED = "dataset string, method string, eps_bp int, m_star bigint, side bigint, n bigint, s bigint"


def sweep(spark: SparkSession, sf_dir: str, *, sets: Sequence[str], eps: Sequence[int] = (100,), targets: Sequence[int] = (), sides: Sequence[int] = (), shares: Sequence[float] = (1.0,), transfers: bool = False, runs: int = 1, curve_runs: int = 5) -> DataFrame:
    """One experiment over rescaled sets and squares: every combination of permissible errors, targets (or sides) and
    miniatures. Rows: MEASURED, seconds or blocks, and how many times less than exact (``gain``). The sample of global
    sampling is the smallest share that keeps to the error on average (required_global). With transfers the block
    model's figure stands beside."""
    rows = []
    for ps in sets:
        whole = save_table(pts.rescale(pts.load_points(spark, sf_dir, ps)), "points")
        found = [(r.m_star, r.side) for r in calibrate_sides(whole, targets).collect()] if targets else []
        for share in shares:
            p = miniature(whole, share) if share < 1 else whole
            n = p.count()
            for target, side in [*found, *((None, x) for x in sides)]:
                for e in eps:
                    need = required_global(p, side, side, e, n, runs=curve_runs)
                    made = compare_methods(spark, p, side, side, e, n, need, transfers, runs)
                    base = made[0][3]
                    model = {"exact": "exact_disk", "shifted": "shifted_one_scan", "global": "global_sample"}
                    rows += [(ps, m, e, target, side, n, s, c, round(base / c, 3) if c else None, round(io_model(model[m], n, s=s), 1)) for m, _, s, c in made]
        drop_table(whole)
    return spark.createDataFrame(rows, f"{MEASURED}, {'blocks' if transfers else 'seconds'} double, gain double, model_blocks double")


def time_matched(points: DataFrame, a: int, b: int, eps_bp: int, runs: int = RUNS, name: str = "") -> DataFrame:
    """Errors of both sampling methods over many runs, global sampling with as many points as it can solve in the time
    of the four grids: dataset, method, s, run, covered, m_star."""
    n = points.count()
    s = sample_size(n, eps_bp / 10_000)
    seconds = timed(lambda: approx.shifted_grid_sample(points, a, b, s, sampler="poisson"))
    matched = match_runtime(points, a, b, seconds, n)
    return curve(points, a, b, "shifted", [s], runs, name).unionByName(curve(points, a, b, "global", [matched], runs, name))


def register(add, O, SIDES) -> None:  # noqa: N803
    """Queries. Accuracy on fixed seeds; times and transfers are measured and so have no SQL."""
    small = {"events_tv": 1, "orders_dp": 1, "emb_01": 1, "docs_len": 1, "part_ps": 1}
    SETS = list(small)  # noqa: N806

    def all_sides(spark: SparkSession, d: str) -> DataFrame:
        """The least sides for every target on the five sets, with the weights that show it."""
        out = None
        for ps in SETS:
            found = calibrate_sides(pts.rescale(pts.load_points(spark, d, ps)), TARGETS).withColumn("dataset", F.lit(ps))
            out = found if out is None else out.unionByName(found)
        return out.select("dataset", "m_star", (F.col("reached") >= F.col("m_star")).alias("reached"), (F.col("under") < F.col("m_star")).alias("minimal"))

    targets = ", ".join(f"({t})" for t in TARGETS)
    add("w0_sides", all_sides, " union all ".join(
        f"select '{ps}' as dataset, cast(t as bigint) as m_star, true as reached, true as minimal from (values {targets}) v(t) where t <= (select sum(w) from ({O.points(ps)}))" for ps in SETS))

    def side_by_driver(spark: SparkSession, d: str) -> DataFrame:
        """The bisection that has no bound on the set's size against the one in a task."""
        p = pts.rescale(pts.load_points(spark, d, "emb_01"))
        one, other = calibrate_side(p, 256), calibrate_sides(p, [256]).first()
        return spark.createDataFrame([(256, one == (other and other.side))], "m_star bigint, same boolean")

    add("w0_side_emb_01", side_by_driver, "select cast(256 as bigint) as m_star, true as same")

    def curve_query(ps: str, method: str, shares: tuple[float, ...], runs: int, raw: bool = False):
        def run(spark: SparkSession, d: str) -> DataFrame:
            p = pts.load_points(spark, d, ps)
            n = p.count()
            sizes = [max(1, int(n * f)) for f in shares] if method == "global" else [sample_size(n, 0.5, "multiple", k=int(k)) for k in shares]
            made = curve(p, *SIDES[ps][small[ps]], method, sizes, runs, ps)
            return made if raw else measure.achieved_eps(made, "strict" if method == "shifted" else "mean")

        return run

    def eps_sql(raw_sql: str, made: str) -> str:
        return f"""select dataset, method, s, cast(ceil(round({made}((m_star - covered) * 10000 / m_star), 6)) as bigint) as eps_bp,
                   avg(cast(m_star = covered as int)) as optimal_rate, count(*) as runs from ({raw_sql}) group by all"""  # fmt: skip

    for ps in SETS:
        shares, sides_, few = (0.1, 0.3, 0.5, 0.7, 0.9), SIDES[ps][1], 4
        add(f"w1_global_curve_{ps}", curve_query(ps, "global", shares, few), eps_sql(O.global_curve(ps, *sides_, shares, few), "avg"))
    for ps, few in (("emb_01", 4), ("docs_len", 4), ("part_ps", 2)):
        add(f"w2_grid_curve_{ps}", curve_query(ps, "shifted", (2, 10, 100), few), eps_sql(O.grid_curve(ps, *SIDES[ps][1], (2, 10, 100), few), "max"))
    add("w5_error_dist_part", curve_query("part_ps", "shifted", (2,), 5, raw=True), O.grid_curve("part_ps", *SIDES["part_ps"][1], (2,), 5))
    add("w5_time_matched", lambda s, d: time_matched(pts.load_points(s, d, "docs_len"), *SIDES["docs_len"][1], 100, 5, "docs_len"))
    a, b = SIDES["docs_len"][1]
    pd_, covered = O.points("docs_len"), "{}"
    add("w1_global_covered_docs", lambda s, d: global_runs(pts.load_points(s, d, "docs_len"), a, b, 100, 5),
        f"""with sp as (select unnest(range(1, 6)) as run, p.* from ({pd_}) p),
            sm as (select * from sp qualify row_number() over (partition by run order by {O.u48('run', "x || '|' || y")}, x, y) <= 100),
            k as ({O.best('select * from sm', a, b, ('run',)).strip()})
            select cast(k.run as integer) as run, cast(sum(p.w) as bigint) as covered from k join ({pd_}) p on p.x between k.x0 and k.x0 + {a} and p.y between k.y0 and k.y0 + {b} group by k.run""")  # fmt: skip
    del covered

    def always(spark: SparkSession, d: str) -> DataFrame:
        """With s = 100 log2 n every run finds an optimum."""
        p = pts.load_points(spark, d, "docs_len")
        best = exact.exact_tiled(p, a, b).select(F.col("weight").alias("m_star"))
        runs = shifted_runs(p, a, b, sample_size(p.count(), 0.5, "multiple", k=100), RUNS)
        return runs.join(F.broadcast(best)).select("run", (F.col("covered") == F.col("m_star")).alias("optimal"))

    add("w2_always_optimal_docs", always, "select cast(unnest(range(1, 21)) as integer) as run, true as optimal")

    def rate(spark: SparkSession, d: str) -> DataFrame:
        p = pts.load_points(spark, d, "events_tv")
        ea, eb = SIDES["events_tv"][1]
        n = p.count()
        made = curve(p, ea, eb, "shifted", [sample_size(n, 0.08), sample_size(n, 0.08, kappa=0.08)], 10, "events_tv")
        return measure.success_rate(made, 800)

    add("w2_success_rate_events", rate)

    def ablation(spark: SparkSession, d: str) -> DataFrame:
        """The whole method against each of its grids alone; complete cells, so only the grids matter."""
        p = pts.load_points(spark, d, "events_tv")
        ea, eb = SIDES["events_tv"][0]
        one = approx.grid_finalists(p, ea, eb, 10**4)
        return approx.finalists_covered(p, one, ea, eb).select("g", "quality", "weight")

    ea, eb = SIDES["events_tv"][0]
    ev = O.points("events_tv")
    add("w14_ablation_grids", ablation, f"with f as ({O.finalists(ev, ea, eb, 10**4)}) select g, quality, weight from f join ({O.covered(ev, 'select x0, y0 from f', ea, eb)}) using (x0, y0)")
    for how in ("per_grid", "global"):
        add(f"w14_threshold_{how}", lambda s, d, how=how: approx.shifted_grid_sample(pts.load_points(s, d, "events_tv"), ea, eb, 10**9, threshold=how).select("x0", "y0", "weight"), f"select x0, y0, weight from ({O.best(ev, ea, eb)})")

    fixture = "select x, y, count(*) as w, count(*) as n from (select 10 * i as x, 10 * (7 * i % 101) as y from range(101) t(i) union all select 0, 0) group by x, y"
    adversary = lambda s: pts.coalesce_points(pts.adversarial_points(s, 101))
    add("adversarial_optimum", lambda s, d: approx.shifted_grid_sample(adversary(s), 1, 1, 4).select("x0", "y0", "weight", "is_exact"), "select cast(0 as bigint) as x0, cast(0 as bigint) as y0, cast(2 as bigint) as weight, true as is_exact")
    add("adversarial_misses", lambda s, d: global_runs(adversary(s), 1, 1, 50),
        f"""with p as ({fixture}), sp as (select unnest(range(1, 21)) as run, p.* from p),
            k as (select run, x, y, row_number() over (partition by run order by {O.u48('run', "x || '|' || y")}, x, y) as r from sp)
            select cast(run as integer) as run, cast(max(case when x = 0 and y = 0 and r <= 50 then 2 else 1 end) as bigint) as covered from k group by run""")  # fmt: skip

    def scale(spark: SparkSession, d: str) -> DataFrame:
        made = sweep(spark, d, sets=["orders_dp"], sides=[50_000_000], eps=[200], shares=(0.25, 1.0), curve_runs=2)
        return measure.scaling_slope(made)

    add("w6_scale_slopes", scale)
    # measured, so without SQL: two settings each; experiments.py has the whole lists
    add("w3_time_eps", lambda s, d: sweep(s, d, sets=["docs_len"], targets=[64], eps=(100, 800), curve_runs=2))
    add("w4_time_mstar", lambda s, d: sweep(s, d, sets=["docs_len"], targets=[64, 256], curve_runs=2))
    add("w7_time_side", lambda s, d: sweep(s, d, sets=["emb_01"], sides=(10**6, 10**8), curve_runs=2))
    add("w8_io_eps", lambda s, d: sweep(s, d, sets=["docs_len"], targets=[64], eps=(100, 800), transfers=True, curve_runs=2))
    add("w9_io_mstar", lambda s, d: sweep(s, d, sets=["docs_len"], targets=[64, 256], transfers=True, curve_runs=2))
    add("w10_io_scale", lambda s, d: sweep(s, d, sets=["docs_len"], sides=[50_000_000], shares=(0.25, 1.0), transfers=True, curve_runs=2))
    add("w11_io_side", lambda s, d: sweep(s, d, sets=["emb_01"], sides=(10**6, 10**8), transfers=True, curve_runs=2))

    def sides(spark: SparkSession, d: str) -> DataFrame:
        """Squares of growing side on the rescaled set: the optimum and the bounds from cells."""
        p = pts.rescale(pts.load_points(spark, d, "emb_01"))
        out = None
        for side in (10**6, 10**7, 10**8):
            box = exact.exact_square(p, side).select(F.lit(side).cast("bigint").alias("side"), "weight")
            made = box.join(F.broadcast(grid.optimum_bounds(p, side, side))).select("side", "weight", "least", "most")  # one row each
            out = made if out is None else out.unionByName(made)
        return out

    re = O.rescaled("emb_01")
    add("w7_side_optima", sides, " union all ".join(
        f"select cast({k} as bigint) as side, weight, (select cast((max(cw) + 3) // 4 as bigint) from ({O.cells(re, k, k)})) as least, (select max(cw) from ({O.cells(re, k, k)})) as most from ({O.best(re, k, k)})" for k in (10**6, 10**7, 10**8)))

    def memory(spark: SparkSession, d: str) -> DataFrame:
        """Which grouping a tenth of the points' memory allows, and its transfers."""
        rows = []
        for ps in ("events_tv", "orders_dp", "emb_01"):
            p = pts.load_points(spark, d, ps)
            cells, n = grid.cell_weights(p, *SIDES[ps][1], grids=[0]).count(), p.count()
            how = choose_grouping(cells, 50, n)
            rows.append((ps, cells, how, round(io_model(f"grid_{how}", n), 3)))
        return spark.createDataFrame(rows, "dataset string, cells bigint, grouping string, blocks double")

    add("w12_memory_grouping", memory)
    for how in ("sort", "distribute"):
        add(f"w12_grouping_{how}", lambda s, d, how=how: approx.shifted_grid_sample(pts.load_points(s, d, "docs_len"), a, b, 80, grouping=how), O.shifted(O.points("docs_len"), a, b, 80))
    add("w12_grouping_resident", lambda s, d: approx.shifted_grid_sample(pts.load_points(s, d, "docs_len"), a, b, 80, grouping="resident").select("sample_size", "is_exact"), "select cast(80 as bigint) as sample_size, false as is_exact")
    add("w12_resident_complete", lambda s, d: approx.shifted_grid_sample(pts.load_points(s, d, "docs_len"), a, b, 10**6, grouping="resident").select("x0", "y0", "weight", "is_exact"), f"select x0, y0, weight, true as is_exact from ({O.best(O.points('docs_len'), a, b)})")
    # with a tenth of the points' memory; sorted or distributed, the draws are the same
    add("w12_grouping_auto", lambda s, d: approx.shifted_grid_sample(pts.load_points(s, d, "docs_len"), a, b, 80, grouping="auto"), O.shifted(O.points("docs_len"), a, b, 80))

    def chosen(spark: SparkSession, d: str) -> DataFrame:
        """The grouping that is chosen for a memory of a tenth of the dense cells' points, of 64 blocks, and of all."""
        p = pts.load_points(spark, d, "docs_len")
        dense = grid.dense_cells(grid.cell_weights(p, a, b))
        return spark.createDataFrame([(m or 0, approx.pick_grouping(dense, 80, m)) for m in (None, 64 * 128, 10**6)], "memory bigint, grouping string")

    add("w12_grouping_choice", chosen,
        f"""select memory, case when cells * 80 <= m then 'resident' when cells <= m // 128 - 1 then 'distribute' else 'sort' end as grouping from
            (select cast(memory as bigint) as memory, case when memory = 0 then greatest(256, n // 10) else memory end as m, cells from
             (select count(*) as cells, sum(cn) as n from ({O.dense(O.points('docs_len'), a, b)})) cross join (values (0), (8192), (1000000)) v(memory))""")  # fmt: skip
    for rule, threshold in (("gt", "per_grid"), ("ge", "global"), ("gt", "global")):
        add(f"w14_sampled_{rule}_{threshold}", lambda s, d, rule=rule, threshold=threshold: approx.shifted_grid_sample(pts.load_points(s, d, "docs_len"), a, b, 80, rule=rule, threshold=threshold),
            O.shifted(O.points("docs_len"), a, b, 80, rule=">" if rule == "gt" else ">=", threshold=threshold))
