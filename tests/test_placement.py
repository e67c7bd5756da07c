import random

import numpy as np
import pytest

from heavybox.functions.sizes import choose_grouping, io_model, sample_size
from heavybox.operators import approx, exact, grid, measure, spatial
from heavybox.operators import kernels as K
from heavybox.sources import points as pts
from pyspark.sql import functions as F

F1 = [(10, 10), (11, 12), (12, 11), (13, 10), (14, 13), (0, 0), (2, 1), (1, 3), (20, 2)]
F2 = [(1, 1), (1, 2), (2, 1), (2, 2), (3, 3), (3, 4), (4, 3), (4, 4), (2, 3), (3, 2), (1, 4), (4, 1), (5, 1), (6, 2), (7, 3), (8, 4), (1, 5), (2, 6), (3, 7), (9, 9), (10, 10), (11, 11), (13, 13), (14, 14), (17, 1)]
F5 = [(0, 0), (1, 1), (2, 2)]
F6 = [(1, 1, 50), (3, 1, 1), (1, 3, 1), (3, 3, 1), (2, 2, 47)]
F7 = [(-5, -5, 2), (-4, -4, 3), (-1, -1, 1), (0, 0, 1), (3, -2, 4), (4, -1, 4)]
F8 = [(1, 1, 1), (1, 1, 2), (1, 4, 3), (1, 6, 2), (5, 1, 4), (5, 9, 1)]


def frame(spark, rows):
    return pts.coalesce_points(pts.frame_of(spark, rows))


def brute(rows, a, b):
    w = [(r[0], r[1], r[2] if len(r) > 2 else 1) for r in rows]
    best = None
    for x0 in {r[0] for r in w}:
        for y0 in {r[1] for r in w}:
            inside = [r for r in w if x0 <= r[0] <= x0 + a and y0 <= r[1] <= y0 + b]
            if inside and min(r[0] for r in inside) == x0 and min(r[1] for r in inside) == y0:
                t = (sum(r[2] for r in inside), -x0, -y0)
                best = t if best is None or t > best else best
    return best and (best[0], -best[1], -best[2])


def only(df, *columns):
    return tuple(df.select(*columns).first())


@pytest.mark.parametrize("seed", range(6))
def test_kernels_equal_brute_force(seed):
    rng = random.Random(seed)
    span = rng.choice([6, 30, 300])
    rows = [(rng.randrange(-span, span), rng.randrange(-span, span), rng.randrange(1, 6)) for _ in range(120)]
    x, y, w = (np.array(c, np.int64) for c in zip(*rows, strict=True))
    for a, b in ((1, 1), (span // 3, span // 2), (2 * span, 3), (0, 4)):
        want = brute(rows, a, b)
        assert K.heaviest_box(x, y, w, a, b) == want
    # many groups at once, some of them without an anchor
    group, anchors = np.array([rng.randrange(25) for _ in rows]), np.array([rng.random() < 0.7 for _ in rows])
    a, b = span // 2, span // 3
    found = {int(g): (int(m), int(x0), int(y0)) for g, m, x0, y0 in zip(*K.heaviest_boxes(group, x, y, w, a, b, anchors))}
    for g in range(25):
        mine = [(r, anchors[i]) for i, r in enumerate(rows) if group[i] == g]
        places = {r[0] for r, anchor in mine if anchor}
        best = None
        for x0 in places:
            for y0 in {r[1] for r, _ in mine}:
                inside = [(r, k) for r, k in mine if x0 <= r[0] <= x0 + a and y0 <= r[1] <= y0 + b]
                if inside and min(r[1] for r, _ in inside) == y0 and any(r[0] == x0 and k for r, k in inside):
                    best = max(best or (0, 0, 0), (sum(r[2] for r, _ in inside), -x0, -y0))
        assert found.get(g) == (best and (best[0], -best[1], -best[2]))


@pytest.mark.parametrize("rows,a,b,weight", [(F1, 4, 3, 5), (F2, 2, 2, 7), (F5, 2, 2, 3), (F6, 1, 1, 97), (F7, 2, 2, 8)])
def test_engines_agree_on_worked_examples(spark, rows, a, b, weight):
    p = frame(spark, rows).persist()
    want = brute(rows, a, b)
    assert want[0] == weight
    for df in (exact.exact_rel(p, a, b), exact.exact_sweep(p, a, b), exact.exact_tiled(p, a, b), exact.exact_slabs(p, a, b, 3), exact.exact_brute(p, a, b), approx.shifted_grid_sample(p, a, b, 10**6)):
        assert only(df, "weight", "x0", "y0") == want


def test_ratio_of_the_first_example(spark):
    p = frame(spark, F1)
    other = measure.covered_weight(p, spark.createDataFrame([(0, 0), (500, 500)], "x0 long, y0 long"), 4, 3)
    assert {r.x0: r.weight for r in other.collect()} == {0: 3, 500: 0}
    row = other.where("x0 = 0").select(*measure.error_columns(F.col("weight"), F.lit(5), 4000)).first()
    assert (row.ratio_bp, row.error, row.ok) == (6000, 2, True)


def test_densities_of_the_grid_example(spark):
    cells = grid.cell_weights(frame(spark, F2), 2, 2, [0]).persist()
    assert {(r.i, r.j): r.cw for r in cells.collect()} == {(1, 1): 12, (2, 1): 4, (1, 2): 3, (3, 3): 3, (4, 4): 2, (5, 1): 1}
    assert grid.dense_cells(cells).count() == 4
    p = frame(spark, F2)
    s = approx.cell_samples(p, grid.dense_cells(cells), 2, 2, 4, grids=[0])
    assert {(r.i, r.j) for r in s.where("not full").collect()} == {(1, 1)}
    assert s.where("not full").agg(F.sum("mult")).first()[0] == 4


def test_dense_rules_differ_at_a_quarter(spark):
    cells = grid.cell_weights(frame(spark, [(1, 1), (1, 4), (4, 1), (4, 4), (9, 1)]), 2, 2, [0])
    assert grid.dense_cells(cells, "ge").count() == 2 and grid.dense_cells(cells, "gt").count() == 1


def test_one_grid_holds_what_the_others_split(spark):
    per = {r.g: r.quality for r in approx.grid_finalists(frame(spark, F5), 2, 2, 100).collect()}
    assert per[2] == 3 and all(per[g] < 3 for g in (0, 1, 3))


def test_weighted_draws_follow_the_weights(spark):
    p = frame(spark, F6)
    for sampler in ("prefix", "reservoir", "poisson"):
        s = approx.cell_samples(p, grid.dense_cells(grid.cell_weights(p, 4, 4, [0])), 4, 4, 4, grids=[0], sampler=sampler, seed=3)
        if sampler != "poisson":
            assert s.agg(F.sum("mult")).first()[0] == 4
    from heavybox.functions.sampling import draws_prefix, draws_reservoir

    k = p.withColumn("k", F.lit(1))
    for drawn in (draws_prefix(k, k.groupBy("k").agg(F.sum("w").alias("cw")), ["k"], 2000, 9), draws_reservoir(k, ["k"], 2000, 9)):
        got = {(r.x, r.y): r.mult for r in drawn.collect()}
        assert sum(got.values()) == 2000
        assert abs(got[1, 1] / 2000 - 0.50) < 0.04 and abs(got[2, 2] / 2000 - 0.47) < 0.04


@pytest.mark.parametrize("mean", [0.05, 1.5, 20.0, 50.0])
def test_poisson_numbers_have_their_mean_and_spread(spark, mean):
    from heavybox.functions.sampling import with_poisson

    k = spark.range(20_000).select(F.col("id").alias("x"), (F.col("id") * 3).alias("y"))
    r = with_poisson(k, F.lit(mean), 5, []).agg(F.sum("mult").alias("s"), F.sum(F.col("mult") * F.col("mult")).alias("q")).first()
    got, n = r.s / 20_000, 20_000
    assert abs(got - mean) < 5 * (mean / n) ** 0.5 + 0.01
    assert abs(r.q / n - got**2 - mean) < 0.1 * mean + 0.02


def test_uniform_samples_are_those_of_the_least_hashes(spark):
    from heavybox.functions.geometry import u48
    from heavybox.functions.sampling import draws_uniform

    p = frame(spark, [(i, i * i % 97) for i in range(500)]).withColumn("run", F.explode(F.array(F.lit(1), F.lit(2))))
    for s in (0, 1, 7, 300, 500, 900):
        got = {(r.run, r.x, r.y) for r in draws_uniform(p, s, 3, by=["run"]).collect()}
        hashed = p.select("run", "x", "y", u48(3, "run", "pid").alias("u")).collect()
        want = {(r.run, r.x, r.y) for run in (1, 2) for r in sorted((h for h in hashed if h.run == run), key=lambda h: h.u)[:s]}
        assert got == want


def test_sides_are_the_least_that_reach_their_targets(spark):
    from heavybox.plans.workloads import calibrate_side, calibrate_sides, required_global

    rng = random.Random(3)
    rows = [(rng.randrange(1000), rng.randrange(1000), rng.randrange(1, 5)) for _ in range(150)]
    p = frame(spark, rows)
    found = {r.m_star: r for r in calibrate_sides(p, [1, 20, 100, 10**6], top=4000).collect()}
    assert set(found) == {1, 20, 100}
    for t, r in found.items():
        assert brute(rows, r.side, r.side)[0] == r.reached >= t and (r.side == 1 or brute(rows, r.side - 1, r.side - 1)[0] == r.under < t)
    assert calibrate_side(p, 20, top=4000) == found[20].side and calibrate_side(p, 10**6) is None
    assert 1 <= required_global(p, 200, 200, 5000, p.count(), runs=2) <= p.count()


def test_slabs_and_chosen_solvers_agree(spark):
    rng = random.Random(12)
    rows = [(rng.randrange(300), rng.randrange(300), rng.randrange(1, 9)) for _ in range(600)] + [(150, rng.randrange(300), 3) for _ in range(200)]
    p = frame(spark, rows)
    want = brute(rows, 60, 40)
    for slabs in (None, 1, 2, 13, 60):
        assert only(exact.exact_slabs(p, 60, 40, slabs), "weight", "x0", "y0") == want
    assert only(exact.exact_slabs(p, 60, 40, slab_rows=37), "weight", "x0", "y0") == want
    for how in ("sweep", "slabs", "auto"):
        assert only(approx.global_sample(p, 60, 40, 10**6, solve=how, memory_rows=50), "weight", "x0", "y0") == want
    for grouping in ("sort", "distribute", "resident", "auto"):
        assert only(approx.shifted_grid_sample(p, 60, 40, 10**6, grouping=grouping, memory=100), "weight", "x0", "y0") == want
    draws = {g: sorted(map(tuple, approx.cell_samples(p, grid.dense_cells(grid.cell_weights(p, 60, 40)), 60, 40, 20, grouping=g).collect())) for g in (None, "sort", "distribute")}
    assert draws[None] == draws["sort"] == draws["distribute"]


def test_negative_cells(spark):
    cells = grid.cell_weights(frame(spark, F7), 2, 2, [0])
    assert {(r.i, r.j): r.cw for r in cells.collect()} == {(-1, -1): 5, (0, 0): 2, (1, 0): 8}


def test_zero_sides(spark):
    p = frame(spark, F8)
    for b, want in ((3, (6, 1, 1)), (5, (8, 1, 1)), (0, (4, 5, 1))):
        assert only(exact.exact_solve(p, 0, b), "weight", "x0", "y0") == want
    assert only(exact.exact_solve(pts.swapped(p), 3, 0), "weight", "x0", "y0") == (6, 1, 1)


def test_bad_rows(spark):
    rows = spark.createDataFrame([(1.0, 1.0, 1.0), (None, 1.0, 1.0), (1.0, float("nan"), 1.0), (1.0, 1.0, 0.0), (1.0, 1.0, -1.0)], "x double, y double, w double")
    assert pts.checked(rows, "drop").count() == 1
    with pytest.raises(Exception, match="not a point"):
        pts.checked(rows).collect()


def test_empty_and_single(spark):
    none = frame(spark, F1).limit(0)
    for f in (exact.exact_tiled, exact.exact_sweep, exact.exact_rel, exact.exact_slabs):
        assert f(none, 2, 2).count() == 0
    assert approx.shifted_grid_sample(none, 2, 2, 5).count() == 0
    assert only(approx.shifted_grid_sample(frame(spark, [(5, 5, 9)] * 3), 2, 2, 5), "weight", "x0", "y0") == (27, 5, 5)


def test_invariants_on_random_points(spark):
    rng = random.Random(8)
    rows = [(rng.randrange(-50, 50), rng.randrange(-50, 50), rng.randrange(1, 9)) for _ in range(400)]
    p = frame(spark, rows).persist()
    a, b = 7, 9
    m = brute(rows, a, b)[0]
    low = grid.optimum_bounds(p, a, b).first()
    assert low.least <= m <= low.most <= 4 * m
    cells = grid.cell_weights(p, a, b).persist()
    assert {r.s for r in cells.groupBy("g").agg(F.sum("cw").alias("s")).collect()} == {sum(r[2] for r in rows)}
    assert only(exact.exact_tiled(pts.shifted(p, 2 * a * 3, -2 * b * 5), a, b), "weight") == (m,)
    assert only(exact.exact_tiled(p.withColumn("w", F.col("w") * 3), a, b), "weight") == (3 * m,)
    assert only(spatial.solve_dual(p, a, b), "weight", "x0", "y0") == brute(rows, a, b)
    assert only(approx.global_sample(p, a, b, p.count()), "weight") == (m,)
    box = only(exact.exact_tiled(p, a, b), "x0", "y0")
    c = p.select(grid.covering_grid(F.lit(box[0]).cast("bigint"), F.lit(box[1]).cast("bigint"), a, b).alias("c")).first().c
    assert cells.where((F.col("g") == c.g) & (F.col("i") == c.i) & (F.col("j") == c.j)).first().cw >= m
    best = {approx.shifted_grid_sample(p.repartition(k), a, b, 12, seed=4).first() for k in (1, 5)}
    assert len(best) == 1
    one = approx.shifted_grid_sample(p, a, b, 12, seed=4).first()
    each = approx.finalists_covered(p, approx.grid_finalists(p, a, b, 12, seed=4), a, b).collect()
    assert one.weight == max(r.weight for r in each) <= m and all(r.quality <= r.weight for r in each)


def test_adversary(spark):
    p = pts.coalesce_points(pts.adversarial_points(spark, 101))
    assert only(approx.shifted_grid_sample(p, 1, 1, 4), "weight", "is_exact") == (2, True)


def test_groups(spark):
    rows = [(g, x, y, 1) for g in "ab" for x in range(5) for y in range(5 if g == "a" else 3)]
    raw = spark.createDataFrame(rows, "grp string, x long, y long, w long")
    p = pts.coalesce_points(raw, ["grp"])
    for f in (exact.exact_tiled, exact.exact_sweep, exact.exact_rel):
        assert {r.grp: r.weight for r in f(p, 3, 3, ["grp"]).collect()} == {"a": 16, "b": 12}
    assert {r.grp: r.weight for r in approx.shifted_grid_sample(p, 3, 3, 100, by=["grp"]).collect()} == {"a": 16, "b": 12}


def test_sizes():
    assert [sample_size(2_200_000, e) for e in (0.0025, 0.005, 0.01, 0.02, 0.04, 0.08)] == [33711, 8428, 2107, 527, 132, 33]
    assert sample_size(60_000, 0.01) == 1588
    assert sample_size(10_000, 0.08, "theory") > 10_000
    assert io_model("shifted_resident", 10**6) < io_model("exact_disk", 10**6, memory=10**5) * 4
    assert choose_grouping(10, 10, 10**6) == "resident" and choose_grouping(100, 10**6, 10**6) == "distribute" and choose_grouping(10**5, 10**4, 10**6) == "sort"


def test_plans_have_no_nested_loops(spark):
    p = frame(spark, F1)
    for df in (exact.exact_rel(p, 4, 3), approx.shifted_grid_sample(p, 4, 3, 5), spatial.near_pairs(p, p, 2, 2)):
        text = df._jdf.queryExecution().executedPlan().toString()
        assert "NestedLoop" not in text and "Cartesian" not in text
