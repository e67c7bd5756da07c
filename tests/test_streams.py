import math
import random
from collections import Counter
from datetime import datetime, timedelta

from heavybox.queries import QUERIES
from heavybox.streaming.windows import EVENTS

START = datetime(2024, 1, 1)


def events(n=300, seed=4):
    rng = random.Random(seed)
    return [(i, START + timedelta(seconds=rng.randrange(6 * 86400)), rng.randrange(40), "view", rng.randrange(9000) / 100, f'{{"k": {rng.randrange(5)}}}') for i in range(n)]


def shuffled_files(spark, rows, folder):
    """Files out of time order, each with events of one day and a few of any."""
    rng = random.Random(1)
    rng.shuffle(rows)
    part = lambda r: 6 if r[0] % 7 == 0 else r[1].day
    for day in sorted({part(r) for r in rows}, key=lambda d: d * 7 % 10):
        spark.createDataFrame([r for r in rows if part(r) == day], EVENTS).coalesce(1).write.mode("append").parquet(f"{folder}/events.parquet")


def weight(r):
    return int(r[5][6:-1]) + 1


def test_streams_of_many_files_lose_nothing(spark, tmp_path):
    rows = events()
    shuffled_files(spark, rows, tmp_path)
    got = {tuple(r)[:3]: r.w for r in QUERIES["st_running_densities"](spark, str(tmp_path)).collect()}
    want = Counter()
    for r in rows:
        u, v = math.ceil(r[2] / 10), math.ceil(round(r[4] * 100) / 2000)
        for g in range(4):
            want[g, (u if g in (1, 2) else u + 1) // 2, (v if g in (2, 3) else v + 1) // 2] += weight(r)
    assert got == dict(want)
    once = QUERIES["st_dedup"](spark, str(tmp_path)).collect()
    assert sorted(r.event_id for r in once) == sorted(r[0] for r in rows)


def test_late_rows_are_those_behind_the_watermark(spark, tmp_path):
    rows = [(10 * i, START + timedelta(minutes=7 * i), *r[2:]) for i, r in enumerate(events(1000))]
    shuffled_files(spark, [(*r[:1], r[1].replace(microsecond=0), *r[2:]) for r in rows], tmp_path)
    arrival = lambda r: r[1] + timedelta(hours=2 * (r[0] % 50 == 0))
    first, last = min(map(arrival, rows)), max(map(arrival, rows))
    want, seen, spans = [], None, [[] for _ in range(8)]
    for r in rows:
        spans[int((arrival(r) - first) * 8 / (last - first + timedelta(microseconds=1)))].append(r)
    for k, span in enumerate(spans):
        want.append((k, len(span), sum(seen is not None and r[1] <= seen - timedelta(minutes=30) for r in span)))
        seen = max([*(x[1] for x in span), *([seen] if seen else [])])
    got = [tuple(r) for r in QUERIES["st_late_dropped"](spark, str(tmp_path)).orderBy("batch").collect()]
    assert got == want and 0 < sum(w[2] for w in want) < sum(r[0] % 50 == 0 for r in rows)
