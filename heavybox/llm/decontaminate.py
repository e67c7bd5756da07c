"""Benchmark decontamination: SimHash of item-sized windows, multi-index Hamming search, exact verification.
DataFrame functions only.

Texts become arrays of hashes of word shingles (words are runs outside [\\x20\\x09-\\x0D], A-Z lower-cased). The
similarity of a window and an item is that of their multisets of shingles, weighted by frequency: the sum of
smaller counts over the sum of larger ones.

1. Where to look. An item of n shingles can miss at most floor((1 - similarity) * n) of them in a similar window,
   so some one of its ``floor((1 - similarity) * n) + 1`` anchors (its rarest shingles among items) lies in the
   window. Documents' shingles meet anchors in one broadcast join within the scan's own tasks. All windows of the
   item's size that hold the match are looked at, wherever the anchor stands in the item. Their starts are cut into
   blocks of n, so that the matches of one passage meet in the same few rows of at most 2n - 1 shingles; there, a
   start is left out if its window has fewer places with shingles of the item than the similarity takes.
2. Every window left gets a 64-bit SimHash. Fingerprints of items are entered under 8 blocks of 8 bits with all
   variants within 2 bits; two fingerprints within radius 23 agree within 2 bits in some block, so the equi-join
   on (size, block, value) finds all of them, and bit_count of the exclusive or removes the rest.
3. The exact similarity of the window and the item decides.

The benchmark is split by the caller's bound: anchors are broadcast in parts of at most ``anchor_rows`` rows, each
with its own pass over the documents. Nothing else is broadcast by hand; texts never shuffle.

Edge cases: items with fewer words than a shingle, and null or empty ones, can't be told from chance and match
nothing; a document shorter than an item is one window; null and short texts match nothing; null ids are reported
as such; rows that share an id or a text are reported once for each id; empty tables give an empty result;
further columns are ignored.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import drop_table, save_table
from .url_templates import ascii_lower

BLOCKS, BLOCK_BITS, WITHIN = 8, 8, 2
RADIUS = BLOCKS * (WITHIN + 1) - 1


def word_array(text: Column) -> Column:
    return F.filter(F.split(ascii_lower(text), "[\\x20\\x09-\\x0D]+"), lambda w: w != "")


def _with_shingles(df: DataFrame, text: str, k: int) -> DataFrame:
    """df with ``hashes``. Word hashes first, so that each word is hashed once, then k shifted slices of them."""
    df = df.withColumn("_w", F.transform(word_array(F.col(text)), lambda w: F.xxhash64(w)))
    n = F.greatest(F.size("_w") - (k - 1), F.lit(0))
    runs = F.transform(F.slice("_w", F.lit(1), n), lambda w, i: F.xxhash64(w, *(F.get(F.col("_w"), i + j) for j in range(1, k))))
    return df.withColumn("hashes", F.coalesce(runs, F.array().cast("array<bigint>"))).drop("_w")


def simhash(hashes: Column) -> Column:
    """Bit b is set if more than half of the hashes, by count, have it."""
    one = lambda b: F.aggregate(hashes, F.lit(0), lambda a, x: a + F.shiftright(x, b).bitwiseAND(F.lit(1).cast("bigint")).cast("int"))
    bits = [F.when(2 * one(b) > F.size(hashes), F.lit(1 << b if b < 63 else -(1 << 63)).cast("bigint")).otherwise(F.lit(0).cast("bigint")) for b in range(64)]
    while len(bits) > 1:
        bits = [x.bitwiseOR(y) for x, y in zip(bits[::2], bits[1::2], strict=True)]
    return bits[0]


def _blocks(fingerprint: Column) -> Column:
    return F.array(*(F.struct(F.lit(b).alias("block"), F.shiftrightunsigned(fingerprint, b * BLOCK_BITS).bitwiseAND(F.lit(2**BLOCK_BITS - 1).cast("bigint")).alias("value")) for b in range(BLOCKS)))


def _variants(value: Column) -> Column:
    """value and all others that differ in at most WITHIN of a block's bits."""
    flips = [sum(1 << b for b in c) for n in range(WITHIN + 1) for c in combinations(range(BLOCK_BITS), n)]
    return F.transform(F.lit(flips).cast("array<bigint>"), lambda f: value.bitwiseXOR(f))


def _common_sizes(pairs: DataFrame) -> DataFrame:
    """pairs (doc_id, item_id, start, fingerprint, hashes, item_hashes) with ``common``, the sum of the smaller counts
    of both arrays' values. Where one of them repeats no value that is the size of their intersection; values of the
    other pairs are counted by a grouping, in time linear in their sizes."""
    once = lambda xs: F.size(F.array_distinct(xs)) == F.size(xs)
    sized = pairs.withColumns({"size": F.size("hashes"), "item_size": F.size("item_hashes"), "_once": once("hashes") | once("item_hashes")})
    keys = ["doc_id", "item_id", "start", "fingerprint", "size", "item_size"]
    simple = sized.where("_once").select(*keys, F.size(F.array_intersect("hashes", "item_hashes")).alias("common"))
    values = [sized.where("not _once").select(*keys, F.explode(x).alias("h"), F.lit(int(x == "hashes")).alias("_w")) for x in ("hashes", "item_hashes")]
    counts = values[0].union(values[1]).groupBy(*keys, "h").agg(F.least(F.sum("_w"), F.sum(1 - F.col("_w"))).alias("_c"))
    return simple.union(counts.groupBy(*keys).agg(F.sum("_c").cast("int").alias("common")))


def contaminated(
    docs: DataFrame, benchmark: DataFrame, *, key: str = "doc_id", text: str = "text", item_key: str = "item_id", item_text: str = "text", shingle: int = 5,
    similarity: tuple[int, int] = (80, 100), anchor_rows: int = 1_000_000,
) -> DataFrame:
    """doc_id, item_id, start (word of the best window), similarity of every document and item in it."""
    num, den = similarity
    # the benchmark's tables don't grow with the documents: a file for each core at most
    few = docs.sparkSession.sparkContext.defaultParallelism
    items = _with_shingles(benchmark.select(F.col(item_key).alias("item_id"), F.col(item_text).alias("_t")), "_t", shingle).drop("_t")
    shingled = save_table(items.where(F.col("item_id").isNotNull()).distinct().coalesce(few), "item_shingles")
    items = save_table(shingled.where(F.size("hashes") > 0).withColumn("n", F.size("hashes")).withColumn("fingerprint", simhash(F.col("hashes"))), "items")
    places = items.select("item_id", "n", F.explode("hashes").alias("h"))
    common = places.groupBy("h").agg(F.countDistinct("item_id").alias("df"))
    ranked = places.join(common, "h").groupBy("item_id", "n").agg(F.array_sort(F.collect_list(F.struct("df", F.xxhash64("h").alias("mixed"), "h"))).alias("places"))
    needed = F.floor((den - num) * F.col("n") / den).cast("int") + 1
    anchors = save_table(ranked.select("item_id", "n", F.explode(F.slice("places", F.lit(1), needed)).alias("p")).select("item_id", "n", F.col("p.h").alias("h")).distinct().coalesce(few), "anchors")

    found = None
    parts = max(1, -(-anchors.count() // anchor_rows))
    for part in range(parts):
        some = anchors if parts == 1 else anchors.where(F.pmod(F.xxhash64("item_id", "h"), F.lit(parts)) == part)
        hits = _stretches(docs.select(F.col(key).alias("doc_id"), F.col(text).alias("_t")), some, shingle)
        found = hits if found is None else found.unionByName(hits)
    windows = save_table(_windows(found, items, num, den).withColumn("fingerprint", simhash(F.col("hashes"))), "windows")

    entries = items.select("item_id", "n", "fingerprint", F.explode(_blocks(F.col("fingerprint"))).alias("b"))
    entries = entries.select("item_id", "n", F.col("fingerprint").alias("item_print"), F.col("b.block").alias("block"), F.explode(_variants(F.col("b.value"))).alias("value"))
    looked = windows.select("doc_id", "n", "start", "hashes", "fingerprint", F.explode(_blocks(F.col("fingerprint"))).alias("b")).select("*", "b.block", "b.value").drop("b")
    close = looked.join(entries, ["n", "block", "value"]).where(F.bit_count(F.col("fingerprint").bitwiseXOR(F.col("item_print"))) <= RADIUS)
    pairs = close.groupBy("doc_id", "item_id", "start", "fingerprint").agg(F.first("hashes").alias("hashes"))
    both = _common_sizes(pairs.join(items.select("item_id", F.col("hashes").alias("item_hashes")), "item_id"))
    union = F.col("size") + F.col("item_size") - F.col("common")
    exact = both.where(F.col("common") * den >= num * union).withColumn("similarity", F.col("common") / union)
    best = F.max(F.struct("similarity", (-F.col("start")).alias("s"))).alias("best")
    out = exact.groupBy("doc_id", "item_id").agg(best).select("doc_id", "item_id", (-F.col("best.s")).alias("start"), F.col("best.similarity").alias("similarity"))
    out = save_table(out, "contaminated")
    for t in (shingled, items, anchors, windows):
        drop_table(t)
    return out


def _stretches(docs: DataFrame, anchors: DataFrame, shingle: int) -> DataFrame:
    """doc_id, item_id, n, first, run: stretches of documents, the windows of n shingles that start at ``first`` or
    within n places of it, of all blocks of starts with a window that holds a match."""
    hashed = _with_shingles(docs, "_t", shingle).drop("_t")
    # the outer form: a filter on the size of the array would compute it once more, inside every lambda
    met = hashed.select("doc_id", "hashes", F.posexplode_outer("hashes").alias("pos", "h")).join(F.broadcast(anchors), "h")
    last = F.greatest(F.size("hashes") - F.col("n"), F.lit(0))
    block = lambda start: F.floor(start / F.col("n")).cast("int")
    lowest, highest = block(F.least(F.greatest(F.col("pos") - F.col("n") + 1, F.lit(0)), last)), block(F.least(F.col("pos"), last))
    blocks = met.select("doc_id", "item_id", "n", "hashes", F.explode(F.sequence(lowest, highest)).alias("_b"))
    return blocks.select("doc_id", "item_id", "n", (F.col("_b") * F.col("n")).alias("first"), F.slice("hashes", F.col("_b") * F.col("n") + 1, 2 * F.col("n") - 1).alias("run")).distinct()


def _windows(stretches: DataFrame, items: DataFrame, num: int, den: int) -> DataFrame:
    """doc_id, n, start, hashes: the distinct windows of stretches with enough places whose shingles an item has."""
    both = stretches.join(items.select("item_id", "n", F.col("hashes").alias("item_hashes")), ["item_id", "n"])
    size, n = F.size("run"), F.col("n")
    need = F.greatest(F.ceil(num * (F.least(size, n) + n) / F.lit(num + den)).cast("int"), F.lit(1))
    most = F.greatest(size - n, F.lit(0))
    places = F.filter(F.transform("run", lambda h, i: F.when(F.array_contains("item_hashes", h), i)), lambda i: i.isNotNull())

    def starts(at: Column) -> Column:
        """From each place on, the starts behind the place before it whose windows reach the need-th place."""

        def until(i: Column, k: Column) -> Column:
            low = F.greatest(F.coalesce(F.get(at, k - 1) + 1, F.lit(0)), F.get(at, k + need - 1) - n + 1)
            high = F.least(i, most)
            return F.when((k + need <= F.size(at)) & (low <= high), F.sequence(low, high)).otherwise(F.array().cast("array<int>"))

        return F.flatten(F.transform(at, until))

    # an array of one: a lambda's variable is computed once
    spread = both.select("doc_id", "n", "first", "run", F.explode(F.flatten(F.transform(F.array(places), starts))).alias("off"))
    return spread.select("doc_id", "n", (F.col("first") + F.col("off")).alias("start"), F.slice("run", F.col("off") + 1, F.col("n")).alias("hashes")).distinct()
