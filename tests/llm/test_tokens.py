import random
import zlib

import numpy as np
import pytest
import regex

from heavybox.llm.encoder import vocabulary
from heavybox.llm.token_counts import COUNTS, TokenTree, _split, count_edits, token_trees
from heavybox.llm.token_files import TokenFile, encode_file, read_token_files, token_documents, write_token_files
from pyspark.sql import functions as F

from .helpers import corpus, docs_frame


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(vocabulary())


def test_random_access_equals_the_ids():
    rng = np.random.default_rng(1)
    for top in (1, 200, 50_000, 1 << 20):
        ids = rng.integers(0, top, 3000).astype(np.uint32)
        data = encode_file([5, None], np.array([1000, 2000]), ids)

        import io

        f = TokenFile(io.BytesIO(data))
        assert [f.token(i) for i in range(0, 3000, 7)] == ids[::7].tolist()
        for a, b in ((0, 3000), (511, 513), (512, 1024), (77, 78), (5, 5), (1234, 2999)):
            assert f.range(a, b).tolist() == ids[a:b].tolist()
        assert f.document_table()[0] == [5, None]
        with pytest.raises(IndexError):
            f.token(3000)
    with pytest.raises(ValueError):
        TokenFile(io.BytesIO(b"x" * 100))


@pytest.mark.parametrize("size", [100, 1 << 20])
def test_token_documents_equal_brute_force(spark, library, size):
    rows = [*corpus(), (500, "a <|endoftext|> b"), (501, "<|endoftext|>"), (502, "<|endof"), (503, "text|>  <|endoftext|>\n")]
    got = token_documents(docs_frame(spark, rows, extra=True), file_tokens=size).toPandas()
    order = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    start, want = 0, []
    for doc_id, text in order:
        ids = [*library.encode(text or "", add_special_tokens=False).ids, 0]
        want.append((doc_id, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    cells = [(None if np.isnan(r.doc_id) else int(r.doc_id), r.start, r.n_tokens, r.ids_crc32) for r in got.itertuples()]
    assert sorted(cells, key=str) == sorted(want, key=str)


def test_token_documents_of_an_empty_table(spark):
    assert token_documents(docs_frame(spark, [])).count() == 0


def test_manifest_has_every_token(spark):
    m = write_token_files(docs_frame(spark, corpus()))
    back = read_token_files(spark, m)
    assert m.agg(F.sum("tokens")).first()[0] == back.agg(F.sum("n_tokens")).first()[0]


def brute(text, edits):
    for p, r, s in edits:
        p = max(0, min(p, len(text)))
        text = text[:p] + s + text[p + max(0, r) :]
    return text


def test_pattern_is_the_vocabularys():
    from heavybox import _tokenizer_assets

    x = "it's  a\n\n test,1999 'll \t"
    assert _split(x) == regex.findall(_tokenizer_assets.PATTERN, x)


def test_trees_equal_a_full_count(library):
    rng = random.Random(4)
    signs = list("ab 'srevlt\n\t .,19é") + ["  ", "'re", " the", "<|endoftext|>", "<|endof", "text|>", "|>"]
    added = ("<|endoftext|>",)
    count = lambda ws: [len(e.ids) for e in library.encode_batch(ws, add_special_tokens=False)]
    for trial in range(150):
        text = "".join(rng.choices(signs, k=rng.choice([0, 3, 40, 3000])))
        w = _split(text, added)
        tree = TokenTree(text, [len(x) for x in w], count(w), count, added)
        for _ in range(8):
            p, r, s = rng.randrange(-2, len(tree.text) + 3), rng.choice([0, 1, 5, 200]), "".join(rng.choices(signs, k=rng.choice([0, 1, 6, 90])))
            want = brute(tree.text, [(p, r, s)])
            tree.edit(p, r, s)
            assert tree.text == want
            assert [x for leaf in tree.leaves for x in leaf[0]] == [len(x) for x in _split(want, added)], trial
            assert tree.tokens == len(library.encode(want, add_special_tokens=False).ids)


def test_an_edit_encodes_little(library):
    text = "a word and another " * 5000
    w = _split(text)
    count = lambda ws: [len(e.ids) for e in library.encode_batch(ws, add_special_tokens=False)]
    tree = TokenTree(text, [len(x) for x in w], count(w), count)
    tree.edit(40_000, 5, "changed")
    assert tree.reencoded < 30


def test_count_edits(spark, library):
    rows = [*corpus(), (500, "a <|endoftext|> b"), (501, "<|endoftext|>"), (502, "<|<|endoftext|> x")]
    script = "array(named_struct('position', 3, 'remove', 4, 'insert', 'xyz '), named_struct('position', 9999999, 'remove', 1, 'insert', null), named_struct('position', 0, 'remove', 0, 'insert', '\\n'))"
    edits = F.expr(f"if(pmod(doc_id, 3) = 0, null, {script})")
    docs = docs_frame(spark, rows, extra=True)
    n = lambda t: len(library.encode(t or "", add_special_tokens=False).ids)
    want = []
    for i, t in rows:
        after = brute(t or "", [] if i is not None and i % 3 == 0 else [(3, 4, "xyz "), (9999999, 1, ""), (0, 0, "\n")])
        want.append((i, n(t), n(after)))
    got = [tuple(r)[:3] for r in count_edits(docs, edits).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)
    kept = docs.where("doc_id is not null").dropDuplicates(["doc_id"])
    with_trees = kept.join(token_trees(kept), "doc_id")
    got = [tuple(r)[:3] for r in count_edits(with_trees, edits, trees=True).collect()]
    assert sorted(got) == sorted({w for w in want if w[0] is not None})
    assert count_edits(docs_frame(spark, []), edits).columns == [x.split()[0] for x in COUNTS.split(", ")]
