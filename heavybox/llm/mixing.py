"""Mixing sources to target weights: hierarchical budgets and seeded epochs.

A tree of domains, languages and sources has a weight at each node (1 unless given). The budget flows down by the
shares of weights among siblings. A leaf can give at most ``max_epochs`` times its tokens; what it can't give is
shared among its siblings by weight, as far as they can take it, and only what is left then goes to the siblings
of its parent, and so on to the root. In each node this is one water-filling: children whose share exceeds what
they hold are filled up, and the rest is shared anew among the others. A level of the tree is one aggregation up and
one window down (children in the order of what they hold for their weight), so a tree may have any number of leaves.

A leaf's quota is taken from seeded epochs: whole passes over its documents, then a prefix of one more, in the
order of a seeded hash of (epoch, id, text). The prefix ends before the first document that the quota can't hold.

The prefix isn't found by sorting a leaf: documents fall into 256 buckets by the leading bits of their hash, sums of
(leaf, bucket) are pre-aggregated, and their running sum names the one bucket in which the prefix ends. That bucket
is cut again by the next bits, until a single hash is left: a window never has more than 256 rows a leaf, and each
round reads a 256th of the documents of the round before it.

Edge cases: a null domain, language or source is a value of its own; null and empty texts have 0 tokens, and go
with the epoch they fall in; null ids are ordered by their text; equal rows share a hash and are taken together,
or stay out together when they don't all fit; a budget above what all leaves can give takes all they can; an
empty table gives an empty result; further columns are kept, names that begin with "_mix" or "mix" aside.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import drop_table, save_table

Path = tuple[str | None, ...]
BITS = 8


def words(text: Column) -> Column:
    """White-space tokens of a text: word starts, counted without an array of them."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("bigint")


def _node(path: Column, depth: int) -> Column:
    """The name of a path's node at a depth: nulls are told apart from any string."""
    return F.to_json(F.slice(path, 1, depth)) if depth else F.lit("[]")


def leaf_quotas(supplies: DataFrame, depth: int, weights: dict[Path, float], budget: int, max_epochs: float) -> DataFrame:
    """leaf, supply, quota of supplies (path array<string>, supply). A weight belongs to a prefix of the path; nodes
    without one weigh 1, and what hangs below a weight of 0 gives nothing."""
    spark = supplies.sparkSession
    given = spark.createDataFrame([(list(k), float(v)) for k, v in weights.items()], "path array<string>, weight double")
    given = given.select(F.to_json("path").alias("node"), "weight")
    leaves = supplies.select("path", _node(F.col("path"), depth).alias("leaf"), "supply")
    rooms, levels = leaves.select("path", (F.col("supply") * F.lit(float(max_epochs))).alias("room")), []
    for d in range(depth, 0, -1):
        nodes = rooms.groupBy(_node(F.col("path"), d).alias("node"), _node(F.col("path"), d - 1).alias("parent")).agg(F.sum("room").alias("room"), F.first("path").alias("path"))
        nodes = nodes.join(given, "node", "left").withColumn("weight", F.coalesce("weight", F.lit(1.0)))
        nodes = save_table(nodes, "mix-nodes")
        levels.insert(0, nodes)
        rooms = nodes.where("weight > 0").select("path", "room")  # what the parent can hand on
    top = min(float(budget), rooms.agg(F.coalesce(F.sum("room"), F.lit(0.0))).first()[0])
    amounts = spark.createDataFrame([("[]", top)], "parent string, amount double")
    for nodes in levels:
        amounts = _filled(nodes, amounts).withColumnsRenamed({"node": "parent"})
    quota = F.floor(F.coalesce("amount", F.lit(0.0)) + 1e-6).cast("bigint")
    out = save_table(leaves.join(amounts.withColumnRenamed("parent", "leaf"), "leaf", "left").select("leaf", "supply", quota.alias("quota")), "mix-quotas")
    for nodes in levels:
        drop_table(nodes)
    return out


def _filled(nodes: DataFrame, amounts: DataFrame) -> DataFrame:
    """node, amount: each parent's amount by weight among its children, of which none gets more than its room."""
    open_ = nodes.join(amounts, "parent").where("weight > 0 and room > 0").withColumn("_ratio", F.col("room") / F.col("weight"))
    before = Window.partitionBy("parent").orderBy("_ratio", "node").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy("parent")
    used, gone = F.coalesce(F.sum("room").over(before), F.lit(0.0)), F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    # the share that is left when all with less room for their weight are full; those it fills are the first ones
    share = (F.col("amount") - used) / (F.sum("weight").over(whole) - gone)
    asked = open_.withColumn("_share", share).withColumn("_full", F.col("_share") * (1 + 1e-12) >= F.col("_ratio"))
    level = F.min(F.when(~F.col("_full"), F.struct("_ratio", "node", "_share"))).over(whole)["_share"]
    return asked.withColumn("_level", level).select("node", F.when(F.col("_full"), F.col("room")).otherwise(F.col("_level") * F.col("weight")).alias("amount"))


def _prefix_ends(docs: DataFrame) -> DataFrame:
    """Of docs (leaf, rest, order, tokens): leaf, end, the least order that doesn't fit in the rest any more."""
    found, last, depth = None, None, 0
    while True:
        shift = 64 - BITS * (depth + 1)
        bucket = F.shiftright("order", shift) if depth == 0 else F.shiftright("order", shift).bitwiseAND(F.lit((1 << BITS) - 1).cast("bigint"))
        placed = docs.withColumn("bucket", bucket)
        sums = placed.groupBy("leaf", "rest", "bucket").agg(F.sum("tokens").alias("t"), F.min("order").alias("low"), F.max("order").alias("high"))
        along = Window.partitionBy("leaf").orderBy("bucket").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        run = sums.withColumn("upto", F.sum("t").over(along)).where(F.col("upto") > F.col("rest"))
        first = run.groupBy("leaf").agg(F.min(F.struct("bucket", (F.col("rest") - F.col("upto") + F.col("t")).alias("rest"), "low", "high")).alias("cut"))
        cuts = save_table(first.select("leaf", "cut.*"), "mix-cuts")
        ends = cuts.where("low = high").select("leaf", F.col("low").alias("end"))
        found = ends if found is None else found.unionByName(ends)
        more = cuts.where("low < high").select("leaf", F.col("bucket").alias("cut"), F.col("rest").alias("_rest"))
        if more.isEmpty():
            break
        inside = placed.join(more, "leaf").where(F.col("bucket") == F.col("cut")).select("leaf", F.col("_rest").alias("rest"), "order", "tokens")
        docs, depth = save_table(inside, "mix-inside"), depth + 1
        if last is not None:
            drop_table(last)
        last = docs
    out = save_table(found, "mix-ends")
    if last is not None:
        drop_table(last)
    return out


def mix_sources(
    docs: DataFrame, levels: list[Column], *, weights: dict[Path, float] | None = None, budget: int | None = None, share: float = 0.5, max_epochs: int = 2, seed: int = 7,
    key: str = "doc_id", text: str = "text", tokens: Column | None = None,
) -> DataFrame:
    """docs with ``mix_copies`` (how often the document is taken, at least once), ``mix_tokens`` and ``mix_leaf``.

    levels: from the domain to the source. budget: tokens in all (default: ``share`` of those there are).
    """
    path = F.array(*(c.cast("string") for c in levels)).cast("array<string>")
    base = F.xxhash64(F.lit(seed), F.col(key), F.coalesce(F.col(text), F.lit("")))
    mixed = {"mix_tokens": words(F.col(text)) if tokens is None else tokens, "_mix_path": path, "_mix_leaf": _node(path, len(levels)), "_mix_base": base}
    rows = docs.withColumns(mixed)
    keyed = save_table(rows.select(F.col("_mix_path").alias("path"), F.col("_mix_leaf").alias("leaf"), F.col("mix_tokens").alias("tokens"), F.col("_mix_base").alias("base")), "mix")
    supplies = keyed.groupBy("leaf").agg(F.first("path").alias("path"), F.sum("tokens").alias("supply"))
    if budget is None:
        budget = int((keyed.agg(F.sum("tokens")).first()[0] or 0) * share)
    quotas = leaf_quotas(supplies.select("path", "supply"), len(levels), weights or {}, budget, max_epochs)
    whole = F.when(F.col("supply") > 0, F.least(F.lit(max_epochs), F.floor(F.col("quota") / F.col("supply")))).otherwise(F.lit(0)).cast("int")
    plan = quotas.withColumn("whole", whole).withColumn("rest", F.when(F.col("whole") < max_epochs, F.col("quota") - F.col("whole") * F.col("supply")).otherwise(F.lit(0)))
    plan = save_table(plan.select("leaf", "whole", "rest"), "mix-plan")
    partly = keyed.join(plan.where("rest > 0"), "leaf").select("leaf", "rest", F.xxhash64("base", "whole").alias("order"), "tokens")
    ends = _prefix_ends(partly)
    final = save_table(plan.join(ends, "leaf", "left").select(F.col("leaf").alias("_mix_leaf"), "whole", "rest", "end"), "mix-final")
    for t in (keyed, quotas, plan, ends):
        drop_table(t)
    order = F.xxhash64("_mix_base", "_mix_whole")
    marked = rows.join(final.withColumnsRenamed({"whole": "_mix_whole", "rest": "_mix_rest", "end": "_mix_end"}), "_mix_leaf")
    partial = (F.col("_mix_rest") > 0) & (F.col("_mix_end").isNull() | (order < F.col("_mix_end")))
    out = marked.withColumn("mix_copies", F.col("_mix_whole") + partial.cast("int")).where(F.col("mix_copies") > 0)
    leaf = F.array_join("_mix_path", "/", "(null)")
    return out.withColumn("mix_leaf", leaf).select(*docs.columns, "mix_copies", "mix_tokens", "mix_leaf")
