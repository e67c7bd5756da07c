"""The experiments with their whole lists: five sets, six errors, seven targets, sides and sizes, as CSV on stdout.

    python experiments.py time_eps time_mstar time_scale time_side io_eps io_mstar io_scale io_side \\
        global_curve grid_curve time_matched --data /root/testdata/sf0.1 --runs 20

Without names all of them run, which takes hours; --sets narrows the sets.
"""

from __future__ import annotations

import argparse
import os
import sys
import tempfile

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(x for x in (ROOT, os.environ.get("PYTHONPATH")) if x)

SETS = ("lineitem_pd", "events_tv", "orders_dp", "emb_01", "docs_len")
SHARES = tuple(k / 10 for k in range(1, 10))
SIDES = (10**3, 10**4, 10**5, 10**6, 10**7, 10**8)


def main() -> None:
    from pyspark.sql import SparkSession

    from heavybox.functions.sizes import sample_size
    from heavybox.operators import measure
    from heavybox.plans import workloads as W
    from heavybox.sources import points as pts

    sweeps = {
        "eps": {"eps": W.EPS_BP, "targets": [16384]}, "mstar": {"targets": W.TARGETS}, "scale": {"targets": [16384], "shares": (0.1, 0.25, 0.5, 1.0)}, "side": {"sides": SIDES},
    }
    names = [f"{cost}_{by}" for cost in ("time", "io") for by in sweeps] + ["global_curve", "grid_curve", "time_matched"]
    ask = argparse.ArgumentParser(description=__doc__)
    ask.add_argument("names", nargs="*", choices=[*names, []], default=names)
    ask.add_argument("--data", default="/root/testdata/sf0.1")
    ask.add_argument("--runs", type=int, default=W.RUNS)
    ask.add_argument("--sets", nargs="*", default=SETS)
    ask.add_argument("--target", type=int, default=16384, help="the weight that the curves' square holds")
    given = ask.parse_args()
    made = SparkSession.builder.config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false")
    if "SPARK_MASTER" not in os.environ:
        made = made.master("local[*]").config("spark.checkpoint.dir", tempfile.mkdtemp(prefix="experiments-")).config("spark.driver.memory", "12g")
    spark = made.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")

    for name in given.names:
        cost, _, by = name.partition("_")
        if by in sweeps:
            frame = W.sweep(spark, given.data, sets=given.sets, transfers=cost == "io", runs=given.runs, curve_runs=given.runs, **sweeps[by])
        else:
            frame = None
            for ps in given.sets:
                p = pts.rescale(pts.load_points(spark, given.data, ps))
                n, found = p.count(), W.calibrate_sides(p, [given.target]).first()
                if found is None:
                    continue
                side = found.side
                if name == "time_matched":
                    one = W.time_matched(p, side, side, 100, given.runs, ps)
                elif name == "global_curve":
                    one = measure.achieved_eps(W.curve(p, side, side, "global", [int(n * f) for f in SHARES], given.runs, ps), "mean")
                else:
                    one = measure.achieved_eps(W.curve(p, side, side, "shifted", [sample_size(n, 0.5, "multiple", k=k) for k in range(10, 101, 10)], given.runs, ps), "strict")
                frame = one if frame is None else frame.unionByName(one)
        if frame is not None:
            print(f"# {name}")
            print(frame.toPandas().to_csv(index=False), flush=True)


if __name__ == "__main__":
    main()
