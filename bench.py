"""Headline times at $BENCH_SF_DIR on local[$BENCH_CPUS]: prints one JSON line.

queries: seconds of single methods, each from the points on, nothing kept from a warm-up. speedup: seconds of the exact
engines (the plane sweep in one task, as published; the slabs; the tiled one) and of the sampling methods on squares of
a target weight, with how many times faster the four grids are. accuracy: errors over 20 seeds under the published
sample size and a safer one, and the sample that global sampling needs. transfers: blocks of 4 KB read, shuffled and
spilled. Sections in order of importance; what $BENCH_BUDGET_S leaves out is listed as skipped.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(x for x in (ROOT, os.environ.get("PYTHONPATH")) if x)


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "12g")
        .config("spark.checkpoint.dir", tempfile.mkdtemp(prefix="bench-")).getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")

    from heavybox.functions.sizes import sample_size
    from heavybox.operators import approx, exact, grid, measure
    from heavybox.plans import workloads as W
    from heavybox.sources import points as pts
    from heavybox.storage import save_table

    out: dict = {}
    began, budget, skipped = time.perf_counter(), float(os.environ.get("BENCH_BUDGET_S", "300")), []

    def room(what: str) -> bool:
        """Whether there is time left for a further section; what is left out is said in the result."""
        if time.perf_counter() - began < budget:
            return True
        skipped.append(what)
        return False

    def timed(name: str, f, store: dict = out) -> float:
        start = time.perf_counter()
        f().write.format("noop").mode("overwrite").save()
        store[name] = round(time.perf_counter() - start, 3)
        return store[name]

    load = lambda ps: pts.load_points(spark, sf, ps)
    small = load("part_ps")  # the warm-up has other points, sides and samples than anything timed
    approx.shifted_grid_sample(small, 500, 10, 40).collect()
    approx.shifted_grid_sample(small, 500, 10, 40, sampler="poisson").collect()
    exact.exact_slabs(small, 500, 10, 3).collect()
    exact.exact_tiled(small, 500, 10).collect()

    timed("q_tiles_lineitem", lambda: grid.tiles(load("lineitem_pd"), 400_000, 100))
    timed("q_cells_lineitem", lambda: grid.cell_weights(load("lineitem_pd"), 400_000, 100))
    timed("q_bounds_lineitem", lambda: grid.optimum_bounds(load("lineitem_pd"), 400_000, 100))
    timed("q_exact_slabs_events", lambda: exact.exact_slabs(load("events_tv"), 259_200, 2000))
    timed("q_exact_tiled_events", lambda: exact.exact_tiled(load("events_tv"), 259_200, 2000))
    timed("q_shifted_events", lambda: approx.shifted_grid_sample(load("events_tv"), 259_200, 2000, 300))
    timed("q_shifted_poisson_events", lambda: approx.shifted_grid_sample(load("events_tv"), 259_200, 2000, 300, sampler="poisson"))
    timed("q_global_events", lambda: approx.global_sample(load("events_tv"), 259_200, 2000, 50_000))

    # the methods on rescaled sets, read from Parquet by each
    square = save_table(pts.rescale(load("lineitem_pd")), "points")
    n, total = square.agg(F.count("*"), F.sum("w")).first()
    speed: dict = {}
    # sides for which the best square holds about the targets: the weight of a square grows with its area
    for target in (16384, 262144, 4096):
        if not room(f"target {target}"):
            continue
        side, made = int(10**9 * (target / total) ** 0.5), {}
        sweep = timed("exact_sweep", lambda side=side: exact.exact_sweep(square, side, side), made)
        slabs = timed("exact_slabs", lambda side=side: exact.exact_slabs(square, side, side), made)
        for eps in (100, 800):
            s = sample_size(n, eps / 10_000)
            at = timed(f"shifted_eps{eps}bp", lambda side=side, s=s: approx.shifted_grid_sample(square, side, side, s, sampler="poisson"), made)
            made[f"speedup_over_sweep_eps{eps}bp"], made[f"speedup_over_slabs_eps{eps}bp"] = round(sweep / at, 2), round(slabs / at, 2)
        timed("global_half", lambda side=side: approx.global_sample(square, side, side, n // 2), made)
        made["side"] = side
        speed[str(target)] = made

    accuracy: dict = {}
    docs = load("docs_len")
    rows = docs.count()
    for eps, kappa in ((100, 0.01), (800, 0.01), (800, 0.08)):
        if not room(f"eps {eps} kappa {kappa}"):
            continue
        s = sample_size(rows, eps / 10_000, kappa=kappa)
        made = save_table(W.curve(docs, 800, 150, "shifted", [s], 20, "docs_len"), "runs")
        r = measure.success_rate(made, eps).join(measure.achieved_eps(made), ["dataset", "method", "s"]).first()
        accuracy[f"eps{eps}bp_kappa{kappa}"] = {"s": s, "success": round(r.success, 3), "worst_bp": r.eps_bp, "optimal": round(r.optimal_rate, 3)}
    if room("global need"):
        accuracy["global_need_share_eps100bp"] = round(W.required_global(docs, 800, 150, 100, rows) / rows, 2)

    transfers: dict = {}
    if room("transfers"):
        side = int(10**9 * (262144 / total) ** 0.5)
        transfers = {m: int(c) for m, _, _, c in W.compare_methods(spark, square, side, side, 800, n, n // 2, transfers=True)}

    try:
        from heavybox.llm.queries import QUERIES as LLM
    except ImportError:
        LLM = {}  # noqa: N806
    for name in [f for k in range(1, 11) for f in LLM if f.startswith(f"op{k}_")]:
        if room(name):
            timed(name, lambda name=name: LLM[name](spark, sf))

    print(json.dumps({"metric": "total_seconds", "value": round(sum(out.values()), 3), "unit": "sec", "queries": out, "sf": os.path.basename(sf.rstrip("/")), "speedup": speed, "accuracy": accuracy, "transfers": transfers, "points": n, "skipped": skipped}))


if __name__ == "__main__":
    main()
