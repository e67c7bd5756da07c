import random
import zlib

import numpy as np

import corpus_pipeline
from heavybox.llm.encoder import vocabulary

from .helpers import docs_frame, sentence, words
from .test_filters import brute_components, brute_scores, toxic_corpus, window_similarity
from .test_mixing import brute_quotas


def test_run_equals_brute_force(spark, tmp_path):
    """Every stage against plain Python; of stage 4 the quotas, its prefixes are replayed in test_mixing."""
    from tokenizers import Tokenizer

    rng = random.Random(21)
    rows, labels = toxic_corpus(300)
    items = [sentence(rng, 30, 5000) for _ in range(5)]
    rows += [(1000 + i, rows[i][1]) for i in range(1, 6)]
    rows += [(1100 + i, f"{sentence(rng, 20)} {items[i % 5]} {sentence(rng, 20)}") for i in range(10)]
    rows += [(1200, None), (1201, ""), (1202, " \n"), (1203, sentence(rng, 4000))]
    full = [(i, t, ("en", "de")[n % 2], f"src{n % 5}") for n, (i, t) in enumerate(rows)]
    d = str(tmp_path)
    docs_frame(spark, full).write.parquet(f"{d}/documents.parquet")
    label_frame = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    label_frame.write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame(list(enumerate(items)), "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")

    truth = {i: t for i, _, t in labels}
    scores = brute_scores(rows, truth, [t for _, t in rows])
    left = sorted(((i, t) for (i, t), x in zip(rows, scores) if x < 0.5), key=lambda r: r[0])
    assert sum(truth.get(i, 0) for i, _ in left) < 5 and sum(1 - truth[i] for i, _ in left if i in truth) > 240

    parts, _ = brute_components(left, 5, 80, 100)
    kept = {i for i, _, _, k in parts if k}
    left = [(i, t) for i, t in left if i in kept]
    assert not {1000 + i for i in range(1, 6)} & kept
    left = [(i, t) for i, t in left if max(window_similarity(t or "", x) for x in items) < 0.8]
    assert not any(1100 <= i < 1110 for i, _ in left)

    source = {i: (f"domain{int(s[3:]) % 4}", lang, s) for i, _, lang, s in full}
    supply: dict = {}
    for i, t in left:
        supply[source[i]] = supply.get(source[i], 0) + len(words(t))
    quotas = brute_quotas(supply, {}, int(sum(supply.values()) * 0.8), 1)

    got = sorted(tuple(r) for r in corpus_pipeline.run(spark, d).select("doc_id", "start", "n_tokens", "ids_crc32").collect())
    text = dict(left)
    assert {g[0] for g in got} <= set(text)
    taken: dict = {}
    for g in got:
        taken[source[g[0]]] = taken.get(source[g[0]], 0) + len(words(text[g[0]]))
    longest = {p: max(len(words(t)) for i, t in left if source[i] == p) for p in supply}
    assert all(quotas[p] - longest[p] < taken.get(p, 0) <= quotas[p] or quotas[p] < longest[p] for p in supply)

    t = Tokenizer.from_file(vocabulary())
    start = 0
    for doc_id, begin, n, crc in got:
        ids = [*t.encode(text[doc_id] or "", add_special_tokens=False).ids, 0]
        assert (begin, n, crc) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += n


def test_stages_return_the_columns_of_documents(spark, tmp_path):
    d = str(tmp_path)
    docs_frame(spark, []).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    docs = spark.read.parquet(f"{d}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, d)
        assert out.columns == docs.columns, name
        assert out.count() == 0
    assert corpus_pipeline.run(spark, d).count() == 0


def test_null_and_repeated_ids_and_clashing_columns(spark, tmp_path):
    d = str(tmp_path)
    rng = random.Random(8)
    a, b, item = sentence(rng, 60, 3000), sentence(rng, 60, 3000), sentence(rng, 30, 5000)
    rows = [(3, a), (5, a), (5, b), (9, b), (None, a), (None, f"{item} x"), (12, f"y {item}"), (12, "alone"), (13, ""), (14, None), (15, sentence(rng, 30000, 9000)), (15, "two words"), (16, "q"), (16, "q")]
    docs_frame(spark, rows, extra=True).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(16, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(1, item), (None, item), (2, None), (3, "")], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    docs = spark.read.parquet(f"{d}/documents.parquet")
    left = corpus_pipeline.toxicity(spark, docs, d)
    assert left.count() == len(rows) and left.columns == docs.columns
    left = corpus_pipeline.near_duplicate_removal(spark, left, d)
    kept = sorted(((r.doc_id, r.text) for r in left.collect()), key=str)
    assert kept == sorted((r for r in rows if r not in [(5, a), (9, b)]), key=str)  # no text is lost
    left = corpus_pipeline.decontamination(spark, left, d)
    kept = [r for r in kept if r[0] != 12]
    assert sorted(((r.doc_id, r.text) for r in left.collect()), key=str) == kept
    assert left.columns == docs.columns
    mixed = corpus_pipeline.mixing(spark, left, d)
    assert mixed.columns == docs.columns and 0 < mixed.count() <= len(kept)
    assert corpus_pipeline.token_files(spark, mixed, d).count() == mixed.count()
