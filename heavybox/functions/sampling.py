"""Weighted draws with replacement within cells, and uniform samples; all from hashed uniforms, so that a retry, a
different partitioning or another SQL engine draws the same."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from heavybox.functions.geometry import scaled_draw, u48

BUCKETS, MOST_BUCKETS = 64, 1 << 16


def sample_bucket(buckets: int = BUCKETS) -> Column:
    """The part of its cell that a point is in."""
    return F.pmod(u48("x", "y"), F.lit(buckets))


def buckets_for(largest: int | None) -> int:
    """The number of parts of cells: one for 16 points of the largest one, from 64 to 65536, a power of two."""
    return min(MOST_BUCKETS, max(BUCKETS, 1 << (-(-(largest or 1) // 16) - 1).bit_length()))


def draws_prefix(points: DataFrame, totals: DataFrame, keys: Sequence[str], s: int, seed: int, buckets: int = BUCKETS) -> DataFrame:
    """points that are drawn, with ``mult``: exactly s draws for each row of totals (keys, cw), with replacement
    and in proportion to w.

    The points of a cell stand in the order (bucket, x, y), bucket being a hash; draw k falls at
    floor(u(seed, key, k) * cw). Running sums are taken first over the totals of buckets; only points of buckets that a
    draw falls in are ordered, in a window of a bucket, so a cell with a third of all points is work for as many tasks
    as it has buckets. Draws meet points in a window over both, ordered by position, which is a merge and no join of
    all with all. ``points`` may bring their ``bucket``.
    """
    placed = points if "bucket" in points.columns else points.withColumn("bucket", sample_bucket(buckets))
    sums = placed.groupBy(*keys, "bucket").agg(F.sum("w").alias("bw"))
    before = Window.partitionBy(*keys).orderBy("bucket").rowsBetween(Window.unboundedPreceding, Window.currentRow)  # a row for each bucket
    bases = sums.withColumn("end", F.sum("bw").over(before)).withColumn("base", F.col("end") - F.col("bw")).select(*keys, "bucket", "base", "end")

    # s, said with a column: a sequence of constants would be worked out, and kept, in the plan
    upto = F.least(F.lit(s), F.greatest(F.col("cw"), F.lit(s))).cast("int")
    draws = totals.select(*keys, "cw", F.explode(F.sequence(F.lit(1), upto)).alias("_draw"))
    draws = draws.withColumn("tau", scaled_draw(u48(seed, *keys, "_draw"), F.col("cw")))
    landed = draws.join(bases, list(keys)).where((F.col("tau") >= F.col("base")) & (F.col("tau") < F.col("end")))
    marks = landed.groupBy(*keys, "bucket", (F.col("tau") - F.col("base")).alias("at")).agg(F.count("*").alias("m"))
    inner = Window.partitionBy(*keys, "bucket").orderBy("x", "y").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    run = placed.join(marks.select(*keys, "bucket").distinct(), [*keys, "bucket"], "left_semi").withColumn("upto", F.sum("w").over(inner))
    # a point owns [upto - w, upto): the owner of a draw is the first point after it, at a strictly greater sum
    rest = [c for c in run.columns if c not in (*keys, "bucket", "upto")]
    both = run.select(*keys, "bucket", F.col("upto").alias("at"), F.lit(0).alias("kind"), F.lit(0).cast("bigint").alias("m"), F.struct(*rest).alias("p")).unionByName(
        marks.select(*keys, "bucket", "at", F.lit(1).alias("kind"), "m"), allowMissingColumns=True
    )
    # seen from the end, so that the frame only grows: one that shrinks is gone through again for each row
    after = Window.partitionBy(*keys, "bucket").orderBy(F.desc("at"), F.desc("kind")).rowsBetween(Window.unboundedPreceding, -1)
    owner = F.last(F.when(F.col("kind") == 0, F.col("p")), ignorenulls=True).over(after)
    hit = both.withColumn("owner", owner).where("kind = 1")
    return hit.groupBy(*keys, "owner").agg(F.sum("m").alias("mult")).select(*keys, "owner.*", "mult")


def draws_poisson(points: DataFrame, totals: DataFrame, keys: Sequence[str], s: int, seed: int) -> DataFrame:
    """As draws_prefix in expectation: each point's multiplicity is Poisson with mean s * w / cw, by inversion of one
    hashed uniform. No shuffle of points; the size of a sample is random with mean s."""
    joined = points.join(totals.select(*keys, "cw"), list(keys))
    return with_poisson(joined, F.lit(float(s)) * F.col("w") / F.col("cw"), seed, keys).drop("cw")


def with_poisson(rows: DataFrame, mean: Column, seed: int, keys: Sequence[str], also: Column | None = None) -> DataFrame:
    """The rows that get a Poisson number above 0, as ``mult``, for their mean and the hash of (seed, keys, x, y); rows
    for which ``also`` holds get 1. Most points of a large cell go at the first comparison of their uniform; those that
    stay count the terms of the distribution that it exceeds. Beyond a mean of 32, where the first term would
    underflow, it is a rounded normal number."""
    whole = F.lit(False) if also is None else also
    hashed = lambda c: F.shiftrightunsigned(c, 16).cast("double") / float(1 << 48)
    own = F.xxhash64(F.lit(seed), *keys, "x", "y")
    made = rows.withColumn("_m", mean).withColumn("_u", hashed(own) + 0.5 / float(1 << 48))
    made = made.where(whole | (F.col("_u") >= F.exp(-F.col("_m"))))
    u, m = F.col("_u"), F.col("_m")
    most = F.ceil(m + 12 * F.sqrt(m) + 12).cast("int")  # beyond it lies less than 2^-48
    state = F.struct(F.exp(-m).alias("p"), F.exp(-m).alias("c"), F.lit(0).alias("k"))
    grown = F.aggregate(
        F.sequence(F.lit(1), most), state,
        lambda a, k: F.when(u < a.c, a).otherwise(F.struct((a.p * m / k).alias("p"), (a.c + a.p * m / k).alias("c"), k.alias("k"))),
    )
    normal = F.greatest(F.round(m + F.sqrt(m) * F.sqrt(-2 * F.log(u)) * F.cos(2 * 3.141592653589793 * hashed(F.xxhash64(own)))), F.lit(0.0)).cast("bigint")
    mult = F.when(whole, F.lit(1).cast("bigint")).when(m > 32, normal).otherwise(grown.k.cast("bigint"))
    return made.withColumn("mult", mult).where("mult > 0").drop("_m", "_u")


def draws_uniform(points: DataFrame, s: int, seed: int | None, by: Sequence[str] = ()) -> DataFrame:
    """s points without replacement (of each group of ``by``): those with the least hashes of (seed, by, pid).

    The s-th hash is found by counting the hashes' leading 16 bits; all points with smaller ones are taken as they
    stand, and only those of the bucket in which the count is reached, a 65536th, are ordered. Points don't move.
    """
    if s < 1:
        return points.where(F.lit(False))
    keyed = points.withColumn("_u", u48(*([] if seed is None else [seed]), *by, "pid")).withColumn("_b", F.shiftright("_u", 32)).withColumn("_all", F.lit(0))
    keys = ["_all", *by]
    along = Window.partitionBy(*keys).orderBy("_b").rowsBetween(Window.unboundedPreceding, Window.currentRow)  # at most 65536 rows a group
    counts = keyed.groupBy(*keys, "_b").agg(F.count("*").alias("_n")).withColumn("_upto", F.sum("_n").over(along))
    cut = counts.where((F.col("_upto") >= s) & (F.col("_upto") - F.col("_n") < s)).select(*keys, F.col("_b").alias("_cut"), (F.lit(s) - F.col("_upto") + F.col("_n")).alias("_rest"))
    placed = keyed.join(cut, keys, "left")
    whole = placed.where(F.col("_cut").isNull() | (F.col("_b") < F.col("_cut")))
    rank = F.row_number().over(Window.partitionBy(*keys).orderBy("_u", "x", "y"))
    edge = placed.where(F.col("_b") == F.col("_cut")).withColumn("_r", rank).where(F.col("_r") <= F.col("_rest"))
    return whole.select(*points.columns).unionByName(edge.select(*points.columns))


def draws_bernoulli(points: DataFrame, share: float, seed: int) -> DataFrame:
    """Each point with a chance of share; a filter that needs no shuffle."""
    return points.where(u48(seed, "pid") < int(share * (1 << 48)))


def draws_with_replacement(points: DataFrame, s: int, seed: int) -> DataFrame:
    """s uniform draws over rows with replacement, as points with ``mult``."""
    ones = points.withColumn("_w", F.col("w")).withColumn("w", F.lit(1).cast("bigint")).withColumn("_all", F.lit(0))
    totals = ones.groupBy("_all").agg(F.sum("w").alias("cw"))
    return draws_prefix(ones, totals, ["_all"], s, seed).drop("_all", "w").withColumnRenamed("_w", "w")


def reservoir_kernel(keys: list[str], s: int, seed: int):
    """For mapInArrow over (keys, pid, x, y, w): one pass that keeps, for each cell, s slots of one weighted draw each,
    so that the weight of a cell needn't be known before. A slot holds the point with the largest log(u) / w over
    uniforms of its own; such partial reservoirs merge by taking the larger value a slot.

    Points aren't tried one by one: of a batch's points of a cell the winner of a slot is one weighted draw, and its
    value log(u) / (their weight), since the largest value doesn't depend on which point has it. So a batch costs its
    points and s draws a cell, and a cell of few points is sent as it is met.
    """
    import hashlib

    import numpy as np
    import pyarrow as pa

    def run(batches):
        best: dict[tuple, list] = {}
        for batch in batches:
            if not batch.num_rows:
                continue
            names = [batch.column(k).to_pylist() for k in keys]
            place: dict[tuple, int] = {}
            group = np.array([place.setdefault(t, len(place)) for t in zip(*names, strict=True)])
            x, y, w = (batch.column(c).to_numpy() for c in ("x", "y", "w"))
            order = np.lexsort((y, x, group))
            edges = np.concatenate([np.flatnonzero(np.diff(group[order], prepend=-1)), [len(order)]])
            for key, (a, b) in zip(place, zip(edges[:-1], edges[1:], strict=True), strict=True):
                rows = order[a:b]
                text = f"{seed}|{'|'.join(map(str, key))}|{x[rows[0]]}|{y[rows[0]]}|{len(rows)}"
                rng = np.random.Generator(np.random.PCG64(int.from_bytes(hashlib.md5(text.encode(), usedforsecurity=False).digest()[:8], "big")))
                upto = np.cumsum(w[rows])
                pick = rows[np.searchsorted(upto, rng.random(s) * upto[-1], "right").clip(0, len(rows) - 1)]
                value = np.log(rng.random(s)) / upto[-1]
                if key not in best:
                    best[key] = [value, x[pick], y[pick], w[pick]]
                    continue
                new = value > best[key][0]
                for held, fresh in zip(best[key], (value, x[pick], y[pick], w[pick]), strict=True):
                    held[new] = fresh[new]
        for key, (value, x, y, w) in best.items():
            slots = pa.array(np.arange(s))
            fixed = [pa.array([k] * s) for k in key]
            yield pa.RecordBatch.from_arrays([*fixed, slots, pa.array(value), pa.array(x), pa.array(y), pa.array(w)], [*keys, "slot", "value", "x", "y", "w"])

    return run


def draws_reservoir(points: DataFrame, keys: Sequence[str], s: int, seed: int) -> DataFrame:
    """s weighted draws with replacement for each cell in one pass: only s rows a task and cell are shuffled."""
    keys = list(keys)
    kinds = {f.name: f.dataType.simpleString() for f in points.schema.fields}
    wide = {k: "bigint" if kinds[k] in ("tinyint", "smallint", "int") else kinds[k] for k in keys}  # as Arrow has Python's integers
    narrow = points.select(*(F.col(k).cast(wide[k]).alias(k) for k in keys), "x", "y", "w")
    schema = ", ".join(f"{k} {wide[k]}" for k in keys) + ", slot bigint, value double, x bigint, y bigint, w bigint"
    partial = narrow.mapInArrow(reservoir_kernel(keys, s, seed), schema)
    slot = partial.groupBy(*keys, "slot").agg(F.max(F.struct("value", "x", "y", "w")).alias("p"))
    drawn = slot.groupBy(*keys, "p.x", "p.y", "p.w").agg(F.count("*").alias("mult"))
    return drawn.select(*(F.col(k).cast(kinds[k]).alias(k) for k in keys), F.concat_ws("|", "x", "y").alias("pid"), "x", "y", "w", "mult")
