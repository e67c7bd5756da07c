from collections import defaultdict
from fractions import Fraction

import pytest

from heavybox.llm.mixing import leaf_quotas, mix_sources
from pyspark.sql import functions as F

from .helpers import corpus, docs_frame, words


def brute_quotas(supply, weights, budget, epochs):
    """path -> tokens, by exact fractions: in each node, whoever's share exceeds its room is filled, again and again."""
    weight = lambda p: Fraction(weights.get(p, 1))

    def below(at):
        return sorted({p[: len(at) + 1] for p in supply if p[: len(at)] == at}, key=str)

    def room(at):
        return Fraction(supply[at] * epochs) if at in supply else sum((room(c) for c in below(at) if weight(c) > 0), Fraction(0))

    out = {}

    def down(at, amount):
        if at in supply:
            out[at] = int(amount)
            return
        children = below(at)
        given = dict.fromkeys(children, Fraction(0))
        open_ = [c for c in children if weight(c) > 0 and room(c) > 0]
        while open_:
            total = sum(weight(c) for c in open_)
            full = [c for c in open_ if amount * weight(c) / total >= room(c)]
            for c in full or open_:
                given[c] = room(c) if full else amount * weight(c) / total
            if not full:
                break
            amount -= sum(room(c) for c in full)
            open_ = [c for c in open_ if c not in full]
        for c in children:
            down(c, given[c])

    if supply:
        down((), min(Fraction(budget), room(())))
    return out


def quotas(spark, supply, weights, budget, epochs):
    depth = len(next(iter(supply))) if supply else 2
    frame = spark.createDataFrame([(list(p), n) for p, n in supply.items()], "path array<string>, supply long")
    named = frame.select("path", F.to_json("path").alias("leaf"))
    rows = leaf_quotas(frame, depth, weights, budget, epochs).join(named, "leaf").collect()
    return {tuple(r.path): r.quota for r in rows}


def test_shortage_goes_to_siblings_before_ancestors(spark):
    supply = {("a", "x", "1"): 10, ("a", "x", "2"): 1000, ("b", "y", "3"): 1000}
    assert quotas(spark, supply, {}, 400, 1) == {("a", "x", "1"): 10, ("a", "x", "2"): 190, ("b", "y", "3"): 200}
    supply[("a", "x", "2")] = 50
    assert quotas(spark, supply, {}, 400, 1) == {("a", "x", "1"): 10, ("a", "x", "2"): 50, ("b", "y", "3"): 340}
    assert quotas(spark, {}, {}, 10, 1) == {}


@pytest.mark.parametrize("budget,epochs", [(0, 1), (700, 1), (2500, 1), (6000, 2), (10**9, 3)])
def test_quotas_equal_exact_fractions(spark, budget, epochs):
    supply = {(d, l, s): (7 * len(d) + 31 * i + 13 * j * j) % 400 for i, d in enumerate(("a", "bb", "ccc")) for j, l in enumerate(("en", None, "de")) for s in (f"{d}{l}1", f'{d}"{l}2\n')}
    weights = {("a",): 5.0, ("bb", None): 0.0, ("ccc", "de"): 0.25, ("a", "en", "aen1"): 9.0}
    got, want = quotas(spark, supply, weights, budget, epochs), brute_quotas(supply, weights, budget, epochs)
    assert got.keys() == want.keys()
    assert all(abs(got[p] - want[p]) <= 1e-6 for p in want)


@pytest.mark.parametrize("share,epochs", [(0.3, 1), (0.9, 2), (1.6, 2), (5.0, 2)])
def test_documents_taken_equal_a_replay(spark, share, epochs):
    """Weighted mixing from end to end: quotas by fractions, prefixes by sorting each leaf."""
    rows = [(i, t, lang, src) for i, (_, t) in enumerate(corpus()) for lang, src in [(("en", "de", None)[i % 3], ("src1", "src2", None)[i % 2])]]
    rows += [(5000 + i, "one two three", "en", "src1") for i in range(40)] + [(6000, "again and again", "de", "src2")] * 5 + [(None, None, "en", None), (None, "x y", "en", None)]
    docs = docs_frame(spark, rows, extra=True)
    levels, weights = [F.lit("d"), F.col("lang"), F.col("source")], {("d", "en"): 3.0, ("d", None, "src1"): 0.5}
    out = mix_sources(docs, levels, weights=weights, share=share, max_epochs=epochs)
    assert out.columns == [*docs.columns, "mix_copies", "mix_tokens", "mix_leaf"]
    got = sorted(((r.doc_id, r.text, r.mix_copies, r.mix_tokens, r.mix_leaf) for r in out.collect()), key=str)

    supply = defaultdict(int)
    for _, t, lang, src in rows:
        supply["d", lang, src] += len(words(t))
    quota = brute_quotas(dict(supply), weights, int(sum(supply.values()) * share), epochs)
    base = F.xxhash64(F.lit(7), "doc_id", F.coalesce("text", F.lit("")))
    hashed = docs.select("doc_id", "text", "lang", "source", *(F.xxhash64(base, F.lit(k)).alias(f"h{k}") for k in range(epochs + 1))).collect()
    want = []
    for p in supply:
        whole = min(epochs, quota[p] // supply[p]) if supply[p] else 0
        rest, taken = (quota[p] - whole * supply[p] if whole < epochs else 0), set()
        mine = [r for r in hashed if ("d", r.lang, r.source) == p]
        by_order = defaultdict(int)
        for r in mine:
            by_order[r[f"h{whole}"]] += len(words(r.text))
        upto = 0
        for h in sorted(by_order):
            upto += by_order[h]
            if upto > rest or not rest:
                break
            taken.add(h)
        for r in mine:
            if copies := whole + (r[f"h{whole}"] in taken):
                want.append((r.doc_id, r.text, copies, len(words(r.text)), "/".join(x or "(null)" for x in p)))
    assert got == sorted(want, key=str)
    again = mix_sources(docs.repartition(7), levels, weights=weights, share=share, max_epochs=epochs)
    assert sorted(((r.doc_id, r.text, r.mix_copies, r.mix_tokens, r.mix_leaf) for r in again.collect()), key=str) == got


def test_empty_and_repeated(spark):
    levels = [F.col("lang"), F.col("source")]
    assert mix_sources(docs_frame(spark, []), levels).count() == 0
    same = docs_frame(spark, [(1, "a b c")] * 4 + [(None, None), (None, "x")])
    assert mix_sources(same, levels, share=1.0, max_epochs=1).count() == 6
    assert mix_sources(same, levels, budget=7, max_epochs=1).where("mix_tokens = 3").count() == 0
