"""Edit-aware token counts: a segment tree of pre-tokens for each document.

Leaves hold blocks of pre-tokens (code points and ids of each), inner nodes the sums below them, so the count of
a document is its root and a position is found in logarithmic time. An edit (position, code points to delete,
text to insert) re-encodes only pre-tokens that it can change: from the start of the last one that begins
``context`` code points or more before the edit, to the first old boundary behind it at which the new text splits too.
Behind such a boundary the splits are the old ones, because the pattern never looks back; before the start they are,
because it looks ahead CONTEXT code points at most beyond a pre-token's end. An edit can also make or break the
string of an added token (``<|endoftext|>``), so the context is at least as long as the longest of them. The sums
on the paths from the changed leaves to the root are updated.

Trees can be kept: ``token_trees`` returns the leaves as arrays, which ``count_edits`` takes back.

Edge cases: null texts count as empty, null edits as none, null insertions as empty; positions beyond the end mean
the end, negative ones the start; deletions are cut at the end; documents are handled row by row, so repeated ids,
null ids and further columns don't matter; an empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .encoder import encoder
from .textkit import frugal

CONTEXT = 3
BLOCK = 64
EDITS = "array<struct<position int, remove int, insert string>>"
TREES = "doc_id bigint, n_tokens bigint, lengths array<int>, sizes array<int>"
COUNTS = "doc_id bigint, n_tokens bigint, n_tokens_edited bigint, n_pretokens bigint, n_reencoded bigint"

_pattern = None


def _split(text: str, added: tuple[str, ...] = ()) -> list[str]:
    """The pre-tokens of a text; strings of added tokens (longest first) are cut out before."""
    global _pattern
    if _pattern is None:
        import regex

        # the pre-token pattern of the byte-level vocabulary: fixed values
        _pattern = regex.compile(r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+""")
    if not any(a in text for a in added):
        return _pattern.findall(text)
    pieces = re.split("(" + "|".join(map(re.escape, added)) + ")", text)
    return [w for i, x in enumerate(pieces) for w in ([x] if i % 2 else _pattern.findall(x))]


class TokenTree:
    def __init__(self, text: str, lengths: list[int], sizes: list[int], count, added: tuple[str, ...] = ()):
        self.text, self.count, self.reencoded = text, count, 0
        self.added, self.context = added, max([CONTEXT, *map(len, added)])
        self._build(lengths, sizes)

    def _build(self, lengths: list[int], sizes: list[int]) -> None:
        self.leaves = [[lengths[i : i + BLOCK], sizes[i : i + BLOCK]] for i in range(0, len(lengths), BLOCK)] or [[[], []]]
        self.width = 1 << (len(self.leaves) - 1).bit_length()
        self.sums = [(0, 0)] * (2 * self.width)
        for i, (a, b) in enumerate(self.leaves):
            self.sums[self.width + i] = (sum(a), sum(b))
        for i in range(self.width - 1, 0, -1):
            x, y = self.sums[2 * i], self.sums[2 * i + 1]
            self.sums[i] = (x[0] + y[0], x[1] + y[1])

    @property
    def tokens(self) -> int:
        return self.sums[1][1]

    def _find(self, position: int) -> tuple[int, int, int]:
        """(leaf, place in it, start) of the pre-token that covers position; at the end, of one after the last."""
        if position >= self.sums[1][0]:
            last = len(self.leaves) - 1
            return last, len(self.leaves[last][0]), self.sums[1][0]
        node, start = 1, 0
        while node < self.width:
            node *= 2
            if position - start >= self.sums[node][0]:
                start += self.sums[node][0]
                node += 1
        leaf = node - self.width
        for i, n in enumerate(self.leaves[leaf][0]):
            if position < start + n:
                return leaf, i, start
            start += n
        raise AssertionError("sums and leaves differ")

    def edit(self, position: int, remove: int, insert: str) -> None:
        position = max(0, min(position, len(self.text)))
        end = min(len(self.text), position + max(0, remove))
        grown = len(insert) - (end - position)
        old, self.text = len(self.text), self.text[:position] + insert + self.text[end:]
        first = self._find(max(0, position - self.context)) if position > self.context else (0, 0, 0)
        reach = 16
        while True:
            # the old boundary at or behind the edit's end, further away at each try
            goal = min(old, end + reach)
            last = self._find(goal)
            whole = goal == old or last[2] + grown + self.context >= len(self.text)
            words = _split(self.text[first[2] :] if whole else self.text[first[2] : last[2] + grown + self.context + 1], self.added)
            if whole:
                last = self._find(old)
                break
            at, kept = first[2], []
            for w in words:
                if at >= last[2] + grown:
                    break
                kept.append(w)
                at += len(w)
            if at == last[2] + grown and last[2] >= end:
                words = kept
                break
            reach *= 4
        self.reencoded += len(words)
        self._splice(first, last, [len(w) for w in words], self.count(words))

    def _splice(self, first: tuple[int, int, int], last: tuple[int, int, int], lengths: list[int], sizes: list[int]) -> None:
        a, i, _ = first
        b, j, _ = last
        tail = [x[j:] for x in self.leaves[b]]
        self.leaves[a] = [self.leaves[a][0][:i] + lengths + tail[0], self.leaves[a][1][:i] + sizes + tail[1]]
        for k in range(a + 1, b + 1):
            self.leaves[k] = [[], []]
        if len(self.leaves[a][0]) > 8 * BLOCK:
            self._build([x for leaf in self.leaves for x in leaf[0]], [x for leaf in self.leaves for x in leaf[1]])
            return
        dirty = set()
        for k in range(a, b + 1):
            self.sums[self.width + k] = (sum(self.leaves[k][0]), sum(self.leaves[k][1]))
            dirty.add((self.width + k) // 2)
        while dirty and 0 not in dirty:
            for n in dirty:
                x, y = self.sums[2 * n], self.sums[2 * n + 1]
                self.sums[n] = (x[0] + y[0], x[1] + y[1])
            dirty = {n // 2 for n in dirty}


def token_trees(docs: DataFrame, *, key: str = "doc_id", text: str = "text", tokenizer: str | None = None) -> DataFrame:
    """doc_id, n_tokens and the leaves of each document's tree."""

    @frugal
    def trees(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = encoder(tokenizer)
        for batch in batches:
            ids = batch.column(0)
            for row, _, lengths, sizes in bpe.pretokens(batch.column(1)):
                lists = [pa.array([x], pa.list_(pa.int32())) for x in (lengths, sizes)]
                yield pa.RecordBatch.from_arrays([ids.slice(row, 1), pa.array([int(sizes.sum())]), *lists], ["doc_id", "n_tokens", "lengths", "sizes"])

    return docs.select(F.col(key).cast("bigint").alias("doc_id"), F.col(text)).mapInArrow(trees, TREES)


def count_edits(docs: DataFrame, edits: Column, *, key: str = "doc_id", text: str = "text", trees: bool = False, tokenizer: str | None = None) -> DataFrame:
    """Counts before and after each row's edits, which apply one after another, each to the text as it is then.

    edits: array of (position, remove, insert). With ``trees``, docs has the columns lengths and sizes of
    ``token_trees``, and nothing but what the edits touch is encoded.
    """

    @frugal
    def counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = encoder(tokenizer)
        for batch in batches:
            ids, changes = batch.column(0), batch.column(2)
            if trees:
                rows = ((i, batch.column(1)[i].as_py() or "", *(np.array(batch.column(c)[i].as_py() or [], np.int32) for c in (3, 4))) for i in range(batch.num_rows))
            else:
                rows = bpe.pretokens(batch.column(1))
            out = []
            for row, body, lengths, sizes in rows:
                before = int(sizes.sum())
                after, redone = before, 0
                todo = changes[row].as_py()
                if todo:
                    tree = TokenTree(body, lengths.tolist(), sizes.tolist(), bpe.count, bpe.added)
                    for e in todo:
                        tree.edit(e["position"] or 0, e["remove"] or 0, e["insert"] or "")
                    after, redone = tree.tokens, tree.reencoded
                out.append((before, after, len(lengths), redone))
            names = ["doc_id", "n_tokens", "n_tokens_edited", "n_pretokens", "n_reencoded"]
            yield pa.RecordBatch.from_arrays([ids, *(pa.array([x[k] for x in out], pa.int64()) for k in range(4))], names)

    columns = [F.col(key).cast("bigint").alias("doc_id"), F.col(text).alias("text"), edits.cast(EDITS).alias("edits")]
    return docs.select(*columns, *(("lengths", "sizes") if trees else ())).mapInArrow(counts, COUNTS)
