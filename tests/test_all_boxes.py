import random

import pytest
from heavybox import queries
from heavybox.sources import points as pts

from .test_placement import brute


@pytest.fixture
def fixture_points(spark, monkeypatch):
    """Makes the catalogue load the given points in the place of any set."""

    def use(rows):
        monkeypatch.setattr(pts, "load_points", lambda *_, **__: pts.coalesce_points(pts.frame_of(spark, rows)))
        return lambda name: queries.QUERIES[name](spark, "").collect()

    return use


def merged(rows):
    out = {}
    for x, y, w in rows:
        out[x, y] = out.get((x, y), 0) + w
    return out


def inside(p, x0, y0, a, b):
    return {q: w for q, w in p.items() if x0 <= q[0] <= x0 + a and y0 <= q[1] <= y0 + b}


def test_boxes_of_all_points_equal_brute_force(fixture_points):
    rng = random.Random(6)
    rows = [(rng.randrange(200), rng.randrange(4_000_000), rng.randrange(1, 6)) for _ in range(250)]
    p = merged(rows)
    got = {(r.x0, r.y0): r.weight for r in fixture_points(rows)("covered_weight_all_boxes")}
    assert got == {q: sum(inside(p, *q, 30, 1_000_000).values()) for q in p}
    rows = [(rng.randrange(600), rng.randrange(12), rng.randrange(1, 6)) for _ in range(250)]
    p = merged(rows)
    a, b = queries.SIDES["part_ps"][0]
    got = sorted(tuple(r) for r in fixture_points(rows)("op_range_join_all_boxes"))
    assert got == sorted((*q, *r) for q in p for r in inside(p, *q, a, b))


def test_discrepancy_looks_at_the_boxes_of_all_points(fixture_points, spark):
    from heavybox.functions import sampling
    from pyspark.sql import functions as F

    rng = random.Random(7)
    rows = [(rng.randrange(900_000), rng.randrange(9000), rng.randrange(1, 6)) for _ in range(250)]
    p = merged(rows)
    row = fixture_points(rows)("discrepancy_all_boxes")[0]
    k = pts.coalesce_points(pts.frame_of(spark, rows)).withColumn("k", F.lit(0))
    drawn = {(r.x, r.y): r.mult for r in sampling.draws_prefix(k, k.groupBy("k").agg(F.sum("w").alias("cw")), ["k"], 2000, 3).collect()}
    a, b = queries.SIDES["events_tv"][1]
    share = lambda m, q: sum(inside(m, *q, a, b).values()) / sum(m.values())
    worst = max(abs(share(drawn, q) - share(p, q)) for q in p)
    assert row.boxes == len(p) and row.gap == pytest.approx(worst) and row.within == (worst < 0.05)


def test_five_disjoint_boxes_equal_brute_force(fixture_points):
    rng = random.Random(8)
    rows = [(rng.randrange(3000), rng.randrange(60), rng.randrange(1, 6)) for _ in range(90)]
    left, want = merged(rows), []
    for rank in range(1, 6):
        weight, x0, y0 = brute([(*q, w) for q, w in left.items()], 500, 10)
        want.append((rank, x0, y0, weight))
        left = {q: w for q, w in left.items() if q not in inside(left, x0, y0, 500, 10)}
    assert sorted(tuple(r) for r in fixture_points(rows)("op_topk_disjoint_5")) == want
    few = [(0, 0, 2), (5000, 50, 1)]
    assert sorted(tuple(r) for r in fixture_points(few)("op_topk_disjoint_5")) == [(1, 0, 0, 2), (2, 5000, 50, 1)]
