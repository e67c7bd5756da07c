"""Accuracy and cost measures."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from heavybox.functions.geometry import tile_id

from .grid import with_tile
from .solve import sum_groups


def covered_weight(points: DataFrame, boxes: DataFrame, a: int, b: int, by: Sequence[str] = ()) -> DataFrame:
    """The distinct boxes (by, x0, y0) with ``weight``: all weight on or inside them (0 for an empty box).

    A closed box lies in four half-open tiles of its own size, so boxes and points meet in an equi-join on tiles; a
    few boxes are broadcast by Spark, many are not.
    """
    boxes = boxes.select(*by, "x0", "y0").distinct()
    u, v = tile_id("x0", a), tile_id("y0", b)
    reach = F.array(*(F.struct((u + i).alias("u"), (v + j).alias("v")) for i in (0, 1) for j in (0, 1)))
    asked = boxes.withColumn("t", F.explode(reach)).select(*by, "x0", "y0", "t.u", "t.v")
    met = with_tile(points, a, b).join(asked, [*by, "u", "v"])
    inside = met.where(F.col("x").between(F.col("x0"), F.col("x0") + a) & F.col("y").between(F.col("y0"), F.col("y0") + b))
    sums = inside.groupBy(*by, "x0", "y0").agg(F.sum("w").alias("weight"))
    return boxes.join(sums, [*by, "x0", "y0"], "left").withColumn("weight", F.coalesce("weight", F.lit(0).cast("bigint")))


def is_approx(weight: Column, optimum: Column, eps_bp: int) -> Column:
    """weight >= (1 - eps) * optimum, eps in basis points, in integers."""
    return weight * 10_000 >= optimum * (10_000 - eps_bp)


def error_columns(weight: Column, optimum: Column, eps_bp: int) -> list[Column]:
    """Absolute error, errors in basis points, what is permitted, and the verdict."""
    return [
        (optimum - weight).alias("error"), F.floor((optimum - weight) * 10_000 / optimum).cast("bigint").alias("error_bp"),
        F.floor(optimum * eps_bp / 10_000).cast("bigint").alias("permitted"), F.floor(weight * 10_000 / optimum).cast("bigint").alias("ratio_bp"), is_approx(weight, optimum, eps_bp).alias("ok"),
    ]


def sample_discrepancy(points: DataFrame, samples: DataFrame, boxes: DataFrame, a: int, b: int) -> DataFrame:
    """Of boxes, the gap between their share of a weighted sample (x, y, mult) and of the weight: ``gap``.

    Boxes may be as many as points, and are not met with the points that they cover: sample and points come together
    by tiles, each box goes to the four tiles that it touches, and what a tile adds to its boxes is read off running
    sums (kernels: range_sums).
    """
    none = F.lit(0).cast("bigint")
    both = points.select("x", "y", F.col("w").alias("weight"), none.alias("draws")).unionByName(samples.select("x", "y", none.alias("weight"), F.col("mult").cast("bigint").alias("draws")))
    u, v = tile_id("x0", a), tile_id("y0", b)
    reach = F.array(*(F.struct((u + i).alias("u"), (v + j).alias("v"), F.lit(i + j == 0).alias("own")) for i in (0, 1) for j in (0, 1)))
    asked = boxes.select("x0", "y0").distinct().withColumn("t", F.explode(reach)).select("x0", "y0", "t.u", "t.v", "t.own")
    parts = sum_groups(with_tile(both, a, b), asked, ["u", "v"], ["draws", "weight"], a, b)
    sums = parts.groupBy("x0", "y0").agg(F.sum("draws").alias("draws"), F.sum("weight").alias("weight"))
    all_draws, all_weight = samples.agg(F.sum("mult")).scalar(), points.agg(F.sum("w")).scalar()
    gap = F.abs(F.col("draws") / all_draws - F.col("weight") / all_weight)
    return sums.select("x0", "y0", "draws", "weight", gap.alias("gap"))


def achieved_eps(runs: DataFrame, rule: str = "strict", keys: Sequence[str] = ("dataset", "method", "s")) -> DataFrame:
    """The error (basis points) that a configuration's runs (covered, m_star) reach: the largest of all runs
    ('strict') or their mean ('mean'), with the share of runs that were optimal and their number."""
    error = (F.col("m_star") - F.col("covered")) * 10_000 / F.col("m_star")
    made = F.max(error) if rule == "strict" else F.avg(error)
    return runs.groupBy(*keys).agg(F.ceil(F.round(made, 6)).cast("bigint").alias("eps_bp"), F.avg((F.col("m_star") == F.col("covered")).cast("int")).alias("optimal_rate"), F.count("*").alias("runs"))


def success_rate(runs: DataFrame, eps_bp: int, keys: Sequence[str] = ("dataset", "method", "s")) -> DataFrame:
    return runs.groupBy(*keys).agg(F.avg(is_approx(F.col("covered"), F.col("m_star"), eps_bp).cast("int")).alias("success"), F.count("*").alias("runs"))


def required_sample(curve: DataFrame, eps_bp: int, keys: Sequence[str] = ("dataset", "method")) -> DataFrame:
    """The smallest s of a curve (s, eps_bp) that reaches an error."""
    return curve.where(F.col("eps_bp") <= eps_bp).groupBy(*keys).agg(F.min("s").alias("s"))


def speedup(times: DataFrame, baseline: str = "exact", keys: Sequence[str] = ("dataset",)) -> DataFrame:
    """seconds of the baseline over those of each method."""
    base = times.where(F.col("method") == baseline).groupBy(*keys).agg(F.avg("seconds").alias("_b"))
    return times.groupBy(*keys, "method").agg(F.avg("seconds").alias("seconds")).join(base, list(keys)).withColumn("speedup", F.col("_b") / F.col("seconds")).drop("_b")


def scaling_slope(times: DataFrame, keys: Sequence[str] = ("method",)) -> DataFrame:
    """The exponent of growth: the slope of ln(seconds) over ln(n)."""
    return times.groupBy(*keys).agg(F.regr_slope(F.log("seconds"), F.log(F.col("n").cast("double"))).alias("slope"))
