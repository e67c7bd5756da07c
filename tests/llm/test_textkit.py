import random
import re

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from heavybox.llm import textkit as T
from heavybox.llm.encoder import encoder, vocabulary

ALPHABET = list("ab'stremdlvAé9  \n\t\r.!,-١中 　\x1c😀_<|>") + ["'s", "'re", "'ll", "  ", " '", "<|endoftext|>", "endoftext"]


def pieces(rng, n):
    return ["".join(rng.choices(ALPHABET, k=rng.randrange(0, 40))) for _ in range(n)]


def test_ids_equal_the_library():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabulary())
    added = ["a <|endoftext|> b", "<|endoftext|>", "<|endoftext|><|endoftext|>'s", "<|endoftext|", "><|endof", "text|>", "a  <|endoftext|>  <|endoftext|>\n", "<|<|endoftext|>|>"]
    texts = [*pieces(random.Random(1), 3000), "", None, " ", "'", "''s", "it's'll", "<|endoftext|> a", "x" * 5000, *added]
    want = [t.encode(x or "", add_special_tokens=False).ids for x in texts]
    got = []
    for _, counts, ids in encoder().encode(pa.array(texts)):
        at = np.concatenate([[0], np.cumsum(counts)])
        got += [ids[a:b].tolist() for a, b in zip(at[:-1], at[1:], strict=True)]
    assert got == want


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text(max_size=30), max_size=8))
def test_ids_equal_the_library_on_any_text(texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabulary())
    got = [int(c) for _, counts, _ in encoder().encode(pa.array(texts, pa.string())) for c in counts]
    assert got == [len(t.encode(x, add_special_tokens=False).ids) for x in texts]


@pytest.mark.parametrize("k", [1, 2, 3, 5])
def test_shingles_equal_sets_of_word_runs(k):
    rng = random.Random(k)
    texts = [*pieces(rng, 300), None, "", "A a", "a A", "one", "ONE"]
    sets = []
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append(frozenset(tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))) if w else frozenset())
    got = {}
    for first, offsets, data in T.text_slices(pa.array(texts), 500):
        s, row = T.distinct_by_row(*T.shingles(*T.lowered_words(offsets, data), k))
        for r in range(len(offsets) - 1):
            got[first + r] = frozenset(s[row == r].tolist())
    assert [len(got[i]) for i in range(len(texts))] == [len(s) for s in sets]
    known = {}
    for i, s in enumerate(sets):
        assert known.setdefault(s, got[i]) == got[i]
    assert len(set(got.values())) == len(set(sets))
