"""Near duplicates: MinHash with banding, verification on full sets, connected components.

1. Each row's set of word shingles (64-bit hashes) gives ``rows * bands`` universal hash minima and a 128-bit key of
   the whole set. Rows with equal sets collapse into one node, the row of the smallest id; nodes are rows' numbers
   and not ids, so an id may have any number of texts. The number of bands follows from the threshold so that a
   pair at it shares no band with a chance of at most 1e-6.
2. Star round: in each bucket of a band the member with the most copies is the hub, and every member is compared
   with it: first by the share of equal minima (pairs five standard errors under the threshold go), then on the
   full sets. Most groups become one component here, at one comparison for each member and bucket.
3. Block round: a bucket that still holds more than one component is dealt to blocks of bounded rows and bytes;
   each pair of blocks is one task, which compares all pairs of different components whose first common band
   this is, on the full sets, and returns only links that join components anew. So no link between different
   texts is lost, no pair is compared twice, and the rows it returns are bounded by its members.
4. Alternating large-star and small-star turns the links, and those between the sets of one id, into components;
   a component's id is the smallest id of its rows.

Texts are shingled twice, the second time only for members of buckets with more than one member, so that full
sets never cross the network for all documents. Ids of those members are broadcast only below
BROADCAST_IDS; beyond that it is a shuffled semi-join.

Edge cases: null, empty and blank texts have an empty set and are linked with nothing; a text of fewer words
than a shingle is one shingle; rows that share an id are one vertex, whatever their texts; rows with a null id take no part, they come
back with a null component and are kept; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .shared import drop_table, save_table
from .textkit import U, distinct_by_row, frugal, lowered_words, mix, shingles, text_slices

BROADCAST_IDS = 2_000_000
BLOCK_ROWS, BLOCK_BYTES = 1024, 8 << 20
SIGNED = "doc_id bigint, text_hash bigint, n_shingles bigint, set_high bigint, set_low bigint, bands array<bigint>, minima binary"
SETS = "set_high bigint, set_low bigint, shingles array<bigint>"
KEY = ["set_high", "set_low"]


def bands_for(similarity: float, rows: int, miss: float = 1e-6) -> int:
    return math.ceil(math.log(miss) / math.log1p(-(similarity**rows)))


def _universal(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Multipliers (odd) and addends of n multiply-shift hash functions, fixed for good."""
    seeds = mix(np.arange(1, 2 * n + 1, dtype=U) * U(0x9E3779B97F4A7C15))
    return seeds[:n] | U(1), seeds[n:]


def _set_keys(s: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit sums over each set of hashes; ``at`` says where the sets begin."""
    return np.add.reduceat(mix(s ^ U(0xA5A5)), at), np.add.reduceat(mix(s ^ U(0x5A5A) * U(7)), at)


def _sign(shingle: int, rows: int, bands: int):
    a, b = _universal(rows * bands)
    powers = (np.arange(rows, dtype=U) * U(2) + U(1)) * U(0xD6E8FEB86659FD93)

    @frugal
    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, hashes = batch.column(0), batch.column(2)
            for first, offsets, data in text_slices(batch.column(1)):
                n = len(offsets) - 1
                s, row = distinct_by_row(*shingles(*lowered_words(offsets, data), shingle))
                count = np.bincount(row, minlength=n)
                full = np.flatnonzero(count)
                minima = np.zeros((len(full), rows * bands), np.uint32)
                high, low = np.zeros(len(full), U), np.zeros(len(full), U)
                if len(full):
                    at = np.concatenate([[0], np.cumsum(count[full])])[:-1]
                    for k in range(rows * bands):
                        minima[:, k] = np.minimum.reduceat(((s * a[k] + b[k]) >> U(32)).astype(np.uint32), at)
                    high, low = _set_keys(s, at)
                keys = np.zeros((len(full), bands), U)
                grouped = minima.reshape(len(full), bands, rows).astype(U)
                for r in range(rows):
                    keys = mix(keys + grouped[:, :, r] * powers[r])
                small = minima.astype(np.uint16)
                place = np.full(n, -1)
                place[full] = np.arange(len(full))
                has = place >= 0
                lists = pa.ListArray.from_arrays(np.concatenate([[0], np.cumsum(has * bands)]).astype(np.int32), pa.array(keys.view(np.int64).ravel()))
                yield pa.RecordBatch.from_arrays(
                    [
                        ids.slice(first, n).cast(pa.int64()), hashes.slice(first, n), pa.array(count, pa.int64()),
                        pa.array(np.where(has, high[place] if len(full) else 0, 0).astype(U).view(np.int64), mask=~has),
                        pa.array(np.where(has, low[place] if len(full) else 0, 0).astype(U).view(np.int64), mask=~has),
                        lists, pa.array([small[p].tobytes() if p >= 0 else None for p in place], pa.binary()),
                    ],
                    ["doc_id", "text_hash", "n_shingles", "set_high", "set_low", "bands", "minima"],
                )

    return sign


def _full_sets(shingle: int):
    """The distinct sets of a batch with their keys."""

    @frugal
    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, offsets, data in text_slices(batch.column(0)):
                s, row = distinct_by_row(*shingles(*lowered_words(offsets, data), shingle))
                if not len(s):
                    continue
                at = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
                high, low = _set_keys(s, at)
                lists = pa.ListArray.from_arrays(np.append(at, len(s)).astype(np.int32), pa.array(s.view(np.int64)))
                _, once = np.unique(np.stack([high, low]), axis=1, return_index=True)
                whole = pa.RecordBatch.from_arrays([pa.array(high.view(np.int64)), pa.array(low.view(np.int64)), lists], [*KEY, "shingles"])
                yield whole.take(pa.array(once))

    return sets


def _likely(least: float):
    """Keeps pairs whose minima agree often enough."""

    @frugal
    def likely(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint16).reshape(batch.num_rows, -1) for i in (2, 3))
                yield batch.select([0, 1]).filter(pa.array((x == y).mean(1) >= least))

    return likely


def _compare_blocks(num: int, den: int, least: float):
    """Links between components within a pair of blocks, on full sets."""

    def compare(group: pa.Table) -> pa.Table:
        side = group.column("side").to_numpy()
        ids, comp = group.column("id").to_numpy(), group.column("component").to_numpy()
        band = int(group.column("band")[0].as_py())
        order = np.lexsort((ids, side))
        keys = np.stack([np.asarray(x) for x in group.column("bands").to_pylist()])
        minima = np.frombuffer(b"".join(group.column("minima").to_pylist()), np.uint16).reshape(len(ids), -1)
        lists = group.column("shingles").combine_chunks()
        lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
        vocabulary, flat = np.unique(lists.flatten().to_numpy(), return_inverse=True)
        at = lists.offsets.to_numpy() - lists.offsets[0].as_py()
        size = np.diff(at)
        parent = {int(c): int(c) for c in comp}

        def root(x: int) -> int:
            while parent[x] != x:
                parent[x] = x = parent[parent[x]]
            return x

        roots = comp.copy()
        mark = np.zeros(len(vocabulary), np.int32)
        two = bool((side == 1).any())
        links = []
        for n, i in enumerate(order):
            if two and side[i] == 1:
                break
            others = order[side[order] == 1] if two else order[n + 1 :]
            others = others[roots[others] != roots[i]]
            others = others[~(keys[others, :band] == keys[i, :band]).any(1)] if band else others
            others = others[(minima[others] == minima[i]).mean(1) >= least]
            if not len(others):
                continue
            mine = flat[at[i] : at[i + 1]]
            mark[mine] = 1
            spans = np.repeat(at[others] - np.concatenate([[0], np.cumsum(size[others])])[:-1], size[others]) + np.arange(size[others].sum())
            shared = np.add.reduceat(mark[flat[spans]], np.concatenate([[0], np.cumsum(size[others])])[:-1])
            mark[mine] = 0
            for j in others[den * shared >= num * (size[others] + size[i] - shared)]:
                a, b = root(int(comp[i])), root(int(comp[j]))
                if a != b:
                    parent[max(a, b)] = min(a, b)
                    links.append((ids[i], ids[j]))
                    roots[roots == max(a, b)] = min(a, b)
        return pa.table({"a": pa.array([x[0] for x in links], pa.int64()), "b": pa.array([x[1] for x in links], pa.int64())})

    return compare


def _verified(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs (a, b) whose full sets are similar enough."""
    left, right = (sets.select(F.col("id").alias(x), F.col("shingles").alias(f"_{x}")) for x in "ab")
    shared = F.size(F.array_intersect("_a", "_b"))
    both = pairs.join(left, "a").join(right, "b").withColumn("_s", shared)
    return both.where(den * F.col("_s") >= num * (F.size("_a") + F.size("_b") - F.col("_s"))).select("a", "b")


def near_duplicates(docs: DataFrame, *, key: str = "doc_id", text: str = "text", shingle: int = 5, similarity: tuple[int, int] = (80, 100), rows: int = 5, by_text: bool = False) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row. Two documents are linked if
    den * |intersection| >= num * |union| for similarity (num, den); kept is doc_id = component_id.

    With by_text, rows that share an id aren't linked by it: each text is in the component of texts like it, and
    text_hash (xxhash64 of the text) tells the rows of an id apart.
    """
    num, den = similarity
    bands = bands_for(num / den, rows)
    least = num / den - 5 * math.sqrt(num / den * (1 - num / den) / (rows * bands))
    narrow = docs.select(F.col(key).cast("bigint").alias("doc_id"), F.col(text).alias("text"), F.xxhash64(text).alias("text_hash"))
    # rows are numbered as they are written, so that every later reader sees the same numbers
    signed = save_table(narrow.mapInArrow(_sign(shingle, rows, bands), SIGNED).withColumn("row", F.monotonically_increasing_id()), "signatures")

    usable = signed.where(F.col("doc_id").isNotNull() & F.col("minima").isNotNull())
    equal = usable.groupBy(*KEY).agg(F.min(F.struct("doc_id", "row")).alias("first"), F.count("*").alias("copies")).where("copies > 1")
    equal = save_table(equal, "equal")  # a join of two tables is one that Spark can split at a set with very many copies
    linked = F.col("doc_id").isNotNull() & F.col("minima").isNotNull()
    marked = signed.join(equal, KEY, "left").select(
        "doc_id", "text_hash", "n_shingles", F.when(linked, F.coalesce("first.row", "row")).alias("node"), F.when(linked, F.coalesce("first.doc_id", "doc_id")).alias("least")
    )
    marked = save_table(marked, "copies")
    heads = usable.join(equal, KEY, "left").where(F.col("first").isNull() | (F.col("first.row") == F.col("row")))
    nodes = heads.select(F.col("row").alias("id"), "doc_id", *KEY, F.coalesce("copies", F.lit(1)).alias("copies"), "bands", "minima")

    dealt = nodes.select("id", "copies", F.posexplode("bands").alias("band", "key"))
    buckets = dealt.groupBy("band", "key").agg(F.count("*").alias("n"), F.max(F.struct("copies", (-F.col("id")).alias("m"))).alias("top")).where("n > 1")
    members = save_table(dealt.join(buckets.select("band", "key", "n", (-F.col("top.m")).alias("hub")), ["band", "key"]).select("band", "key", "id", "hub", "n"), "members")

    seen = save_table(nodes.join(members.select("id").distinct(), "id", "left_semi"), "seen")
    wanted = seen.select("doc_id").distinct()
    if wanted.count() <= BROADCAST_IDS:
        wanted = F.broadcast(wanted)
    again = narrow.join(wanted, "doc_id", "left_semi").select("text").mapInArrow(_full_sets(shingle), SETS)
    sets = save_table(again.join(seen.select("id", *KEY), KEY).dropDuplicates(KEY).select("id", "shingles"), "sets")

    stars = members.where("id <> hub").select(F.least("id", "hub").alias("a"), F.greatest("id", "hub").alias("b")).distinct()
    signs = [seen.select(F.col("id").alias(x), F.col("minima").alias(f"_{x}")) for x in "ab"]
    likely = stars.join(signs[0], "a").join(signs[1], "b").select("a", "b", "_a", "_b").mapInArrow(_likely(least), "a bigint, b bigint")
    links = save_table(_verified(likely, sets, num, den), "links")

    first = connected_components(links)
    placed = members.join(first, members.id == first.node, "left").select("band", "key", "id", "n", F.coalesce("component", "id").alias("component"))
    mixed = placed.groupBy("band", "key").agg(F.min("component").alias("x"), F.max("component").alias("y")).where("x <> y").select("band", "key")
    open_ = placed.where("n > 2").join(mixed, ["band", "key"])
    # sizes first, as a table: the joins with it and with the sets are then ones that Spark can split at a hot bucket
    sizes = sets.select("id", (F.size("shingles") * 8 + 600).alias("bytes"))
    blocks = F.greatest(F.ceil(F.first("n") / BLOCK_ROWS), F.ceil(F.sum("bytes") / BLOCK_BYTES)).cast("bigint")
    heavy = save_table(open_.join(sizes, "id").groupBy("band", "key").agg(blocks.alias("blocks")), "blocks")
    own = F.pmod(F.xxhash64("id"), F.col("blocks"))
    placed_in = (
        open_.join(heavy, ["band", "key"]).withColumn("own", own)
        .withColumn("other", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)))
        .select("band", "key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), (F.col("own") > F.col("other")).cast("int").alias("side"), "id", "component")
    )
    held = seen.select("id", "bands", "minima").join(sets, "id")
    # dealt by pairs of blocks, not by buckets
    spread = placed_in.join(held, "id").select(*placed_in.columns, "bands", "minima", "shingles").repartition("band", "key", "i", "j")
    more = save_table(spread.groupBy("band", "key", "i", "j").applyInArrow(_compare_blocks(num, den, least), "a bigint, b bigint"), "links")
    # an id with several sets joins them
    graph = links.union(more)
    several = marked.where("node is not null").groupBy("doc_id").agg(F.min("node").alias("a"), F.max("node").alias("z")).where("a < z")
    same = marked.join(several.select("doc_id", "a"), "doc_id").where("node <> a").select("a", F.col("node").alias("b")).distinct()
    components = connected_components(graph if by_text else graph.union(same))
    owners = marked.where("node is not null").groupBy("node").agg(F.min("least").alias("least"))
    named = components.join(owners, "node").groupBy("component").agg(F.min("least").alias("component_id"))
    final = save_table(components.join(named, "component").select("node", "component_id"), "components")
    out = marked.join(final, "node", "left").withColumn("component_id", F.coalesce("component_id", "least", "doc_id"))
    out = out.select("doc_id", "n_shingles", "component_id", *(["text_hash"] if by_text else []), F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))
    out = save_table(out, "near-duplicates")
    for t in (signed, equal, members, sets, seen, links, more, first, components, heavy, marked, final):
        drop_table(t)
    return out
