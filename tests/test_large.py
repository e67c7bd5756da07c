"""Work of the plans that grow with pairs of points, on small inputs."""

import random
import re

import numpy as np
import pytest
from heavybox.functions import sampling
from heavybox.operators import bounds, exact, kernels, measure, spatial
from heavybox.sources import points as pts
from pyspark.sql import functions as F


def frame(spark, rows):
    return pts.coalesce_points(pts.frame_of(spark, rows))


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_gaps_of_all_boxes_meet_no_pairs(spark):
    rng = random.Random(11)
    rows = [(rng.randrange(-300, 300), rng.randrange(-40, 40), rng.randrange(1, 9)) for _ in range(500)]
    p = frame(spark, rows)
    drawn = p.where("x % 3 = 0").withColumn("mult", F.col("w") % 4)
    gaps = measure.sample_discrepancy(p, drawn, p.select(F.col("x").alias("x0"), (F.col("y") - 1).alias("y0")), 90, 15)
    assert "Join" not in plan(gaps)
    at = {(r.x, r.y): r.w for r in p.collect()}
    cover = lambda q: [(k, w) for k, w in at.items() if q[0] <= k[0] <= q[0] + 90 and q[1] <= k[1] <= q[1] + 15]
    want = {(x, y - 1): (sum(w % 4 for k, w in cover((x, y - 1)) if k[0] % 3 == 0), sum(w for _, w in cover((x, y - 1)))) for x, y in at}
    got = gaps.collect()
    assert {(r.x0, r.y0): (r.draws, r.weight) for r in got} == want and len(got) == len(want)
    draws, all_w = sum(w % 4 for (x, _), w in at.items() if x % 3 == 0), sum(at.values())
    assert all(r.gap == pytest.approx(abs(r.draws / draws - r.weight / all_w)) for r in got)


def test_draws_look_through_frames_that_only_grow(spark):
    p = frame(spark, [(i, i * 7 % 50, 1 + i % 3) for i in range(50)]).withColumn("k", F.lit(0))
    drawn = sampling.draws_prefix(p, p.groupBy("k").agg(F.sum("w").alias("cw")), ["k"], 30, 3)
    assert "unboundedfollowing" not in plan(drawn).lower() and drawn.agg(F.sum("mult")).first()[0] == 30


def some_points(n=600, seed=12):
    rng = random.Random(seed)
    return [(rng.randrange(-90, 90), rng.randrange(-900, 900), rng.randrange(1, 9)) for _ in range(n)]


def best(spark, rows, a, b):
    at = [(r.x, r.y, r.w) for r in frame(spark, rows).collect()]
    return kernels.heaviest_box(*(np.array(c) for c in zip(*at, strict=True)), a, b)


@pytest.mark.parametrize("a,b", [(120, 1000), (3, 40)])
def test_relational_engine_pairs_only_points_of_cells_that_reach_a_known_weight(spark, monkeypatch, a, b):
    rows, met = some_points(), []
    weigh = bounds.boxes_of_cells
    monkeypatch.setattr(bounds, "boxes_of_cells", lambda points, cells, *k: (met.append(cells.count()), weigh(points, cells, *k))[1])
    got = exact.exact_rel(frame(spark, rows), a, b).first()
    assert (got.weight, got.x0, got.y0) == best(spark, rows, a, b)
    assert met[0] <= bounds.PROBES and met[1] < 200  # of 600 points
    everywhere = bounds.cell_bounds(frame(spark, rows), a, b, max(1, a // 9), b // 9)
    boxes = exact.anchored_boxes(frame(spark, rows), a, b).selectExpr("floor(x0 / {}) as i".format(max(1, a // 9)), f"floor(y0 / {b // 9}) as j", "weight")
    lost = boxes.join(everywhere, ["i", "j"], "left").where("bound is null or bound < weight")
    assert lost.isEmpty()


def test_dual_leaves_places_out_by_bounds(spark, monkeypatch):
    rows, met = some_points(seed=13), []
    weigh = bounds.boxes_of_cells
    monkeypatch.setattr(bounds, "boxes_of_cells", lambda points, cells, *k: (met.append(cells.count()), weigh(points, cells, *k))[1])
    got = spatial.solve_dual(frame(spark, rows), 61, 333).first()
    assert (got.weight, got.x0, got.y0) == best(spark, rows, 61, 333) and met[1] < 200


def sliding(df):
    """Frames of values whose sums are made anew for each row."""
    return [x for x in re.findall(r"specifiedwindowframe\(RangeFrame, (\S+),", plan(df)) if "unboundedpreceding" not in x.lower()]


def test_bounds_of_cells_come_from_running_sums(spark):
    rows = [(x, y, w, "ab"[x % 2]) for x, y, w in some_points(150, 14)]
    p = spark.createDataFrame(rows, "x bigint, y bigint, w bigint, grp string")
    a, b, ca, cb = 25, 130, 4, 33
    across, up = -(-a // ca), -(-b // cb)
    told = bounds.cell_bounds(p, a, b, ca, cb, ["grp"])
    assert not sliding(told)
    at, want = {}, {}
    for x, y, w, g in rows:
        at[g, x // ca, y // cb] = at.get((g, x // ca, y // cb), 0) + w
    for g, i, j in {(g, i, j - k) for g, i, j in at for k in range(up + 1)}:
        want[g, i, j] = sum(at.get((g, i + m, j + k), 0) for m in range(across + 1) for k in range(up + 1))
    got = {(r.grp, r.i, r.j): r.bound for r in told.collect()}
    assert got == want
    least = sorted(want.values())[-20]
    floor = spark.createDataFrame([("a", least), ("b", least)], "grp string, least bigint")
    kept = bounds.cell_bounds(p, a, b, ca, cb, ["grp"], floor).collect()
    assert {(r.grp, r.i, r.j): r.bound for r in kept} == {k: v for k, v in want.items() if v >= least}


def test_points_are_made_once_for_all_steps(spark):
    rows, seen = some_points(seed=15), spark.sparkContext.accumulator(0)
    weight = F.udf(lambda w: (seen.add(1), w)[1], "bigint").asNondeterministic()
    p = pts.frame_of(spark, rows).withColumn("w", weight("w"))
    got = exact.exact_rel(pts.coalesce_points(p), 40, 300).first()
    assert (got.weight, got.x0, got.y0) == best(spark, rows, 40, 300) and seen.value == len(rows)


@pytest.mark.parametrize("ca,cb", [(1, 20), (3, 50), (9, 1)])
def test_boxes_of_cells_come_from_running_sums(spark, ca, cb):
    p = frame(spark, some_points(120, 16))
    boxes = bounds.boxes_of_cells(p, bounds.cell_bounds(p, 31, 222, ca, cb), 31, 222, ca, cb)
    assert not sliding(boxes)
    got, want = ({(r.x0, r.y0, r.weight) for r in df.collect()} for df in (boxes, exact.anchored_boxes(p, 31, 222)))
    assert got == want
