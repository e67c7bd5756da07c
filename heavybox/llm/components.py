"""Connected components of a graph given as pairs, by alternating large-star and small-star."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import drop_table, save_table


def _closest(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("u").agg(F.min("v").alias("m"))


def _large_star(e: DataFrame) -> DataFrame:
    """Each node hands its larger neighbours to the smallest node around it."""
    both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
    around = _closest(both).select("u", F.least("m", "u").alias("m"))
    return both.where(F.col("v") > F.col("u")).join(around, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _small_star(e: DataFrame) -> DataFrame:
    """Each node hands its smaller neighbours, and itself, to the smallest of them."""
    least = _closest(e)
    handed = e.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return handed.union(least.select("u", F.col("m").alias("v"))).where("u <> v").distinct()


def connected_components(pairs: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """node, component (the smallest node of its component) for each node that some pair joins to another, as a
    saved table.

    Every round is two rounds of joins on nodes; minima are pre-aggregated, and a node with very many neighbours
    is a skewed join key with a single row on the other side, which Spark splits. Rounds are cut by tables in the
    shared folder; the number of rounds grows with the logarithm of the size. The driver sees two numbers a round.
    """
    e = pairs.where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b)))
    e = save_table(e.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct(), "edges")
    state = None
    while True:
        mark = e.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first()
        if tuple(mark) == state:
            roots = e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
            whole = save_table(e.select(F.col("u").alias("node"), F.col("v").alias("component")).union(roots), "components")
            drop_table(e)
            return whole
        state = tuple(mark)
        following = save_table(_small_star(_large_star(e)), "edges")
        drop_table(e)
        e = following
