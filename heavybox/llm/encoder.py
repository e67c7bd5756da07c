"""Byte-level BPE ids of whole batches of texts by the tokenizers library.

Merges never cross a pre-token, so a batch is cut into pre-tokens with array operations and the library encodes
each distinct pre-token once for each worker; the ids of the texts are then gathered from that store. Strings of
added tokens (``<|endoftext|>``) in a text get those tokens' ids, as the library has it: texts are cut there first,
and such a string is a pre-token of its own.
"""

from __future__ import annotations

import os
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from .textkit import code_points, pretoken_starts, span_hashes, text_slices

STORE = 1 << 20  # distinct pre-tokens that a worker keeps

_encoders: dict[str, PretokenEncoder] = {}


def vocabulary(name: str = "byte_bpe_50k.json") -> str:
    """The file of a public vocabulary, as the machine that runs this has it."""
    try:
        from heavybox import _tokenizer_assets

        return _tokenizer_assets.path(name)
    except ImportError:
        return os.path.join("/opt/tokenizers", name)


def encoder(file: str | None = None) -> PretokenEncoder:
    """The worker's own encoder for a tokenizer file; file None is the 50k byte-level vocabulary."""
    file = file or vocabulary()
    if file not in _encoders:
        _encoders[file] = PretokenEncoder(file)
    return _encoders[file]


class PretokenEncoder:
    def __init__(self, file: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(file)
        added = self.library.get_added_tokens_decoder().values()
        if any(t.lstrip or t.rstrip or t.single_word or t.normalized for t in added):
            raise ValueError(f"{file}: added tokens that depend on what is around them")
        self.added = tuple(sorted((t.content for t in added), key=len, reverse=True))
        self._added = re.compile("|".join(map(re.escape, self.added))) if self.added else None
        self._clear()

    def _clear(self) -> None:
        self.keys = np.zeros(0, np.uint64)  # ascending
        self.slot = np.zeros(0, np.int64)
        self.at = np.zeros(1, np.int64)  # slot -> where its ids begin
        self.ids = np.zeros(0, np.uint32)

    def _learn(self, keys: np.ndarray, words: list[str]) -> None:
        found = [e.ids for e in self.library.encode_batch(words, add_special_tokens=False)]
        sizes = np.array([len(x) for x in found], np.int64)
        slots = len(self.at) - 1 + np.arange(len(found))
        self.at = np.concatenate([self.at, self.at[-1] + np.cumsum(sizes)])
        self.ids = np.concatenate([self.ids, np.array([i for x in found for i in x], np.uint32)])
        keys, slot = np.concatenate([self.keys, keys]), np.concatenate([self.slot, slots])
        order = np.argsort(keys, kind="stable")
        self.keys, self.slot = keys[order], slot[order]

    def slots_of(self, cp: np.ndarray, text: str, start: np.ndarray) -> np.ndarray:
        """The slot of each pre-token of one stretch of text."""
        end = np.append(start[1:], len(cp))
        h = span_hashes(cp, start, end)
        keys, one, which = np.unique(h, return_index=True, return_inverse=True)
        if len(self.keys) + len(keys) > STORE:
            self._clear()
        at = np.searchsorted(self.keys, keys)
        known = at < len(self.keys)
        known[known] = self.keys[at[known]] == keys[known]
        if not known.all():
            new = one[~known]
            self._learn(keys[~known], [text[a:b] for a, b in zip(start[new], end[new], strict=True)])
            at = np.searchsorted(self.keys, keys)
        return self.slot[at][which]

    def _added_spans(self, text: str, first: np.ndarray) -> list[tuple[int, int]]:
        """Where added tokens stand in texts that lie end to end; a string across two texts is none."""
        found, at = [], 0
        while self._added and (m := self._added.search(text, at)):
            a, b = m.span()
            at = a + 1 if first[a + 1 : b].any() else b
            if at == b:
                found.append((a, b))
        return found

    def _slices(self, column: pa.Array) -> Iterator[tuple]:
        for row, offsets, data in text_slices(column):
            text = data.tobytes().decode("utf-8", "surrogatepass")
            cp = code_points(text)
            before = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])[offsets]  # code points before each text
            first = np.zeros(len(cp) + 1, bool)
            first[before] = True
            spans = self._added_spans(text, first)
            for a, b in spans:
                first[a] = first[b] = True
            start = pretoken_starts(cp, first[:-1])
            if spans:
                inside = np.zeros(len(cp) + 1, bool)
                for a, b in spans:
                    inside[a + 1 : b] = True
                start = start[~inside[start]]
            slot = self.slots_of(cp, text, start) if len(start) else np.zeros(0, np.int64)
            yield row, text, before, start, slot, np.searchsorted(start, before)  # last: pre-tokens before each text

    def encode(self, column: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(first row, ids in each text, all ids end to end) for consecutive slices of a text column."""
        for row, _, _, _, slot, edge in self._slices(column):
            size = self.at[slot + 1] - self.at[slot]
            total = np.concatenate([[0], np.cumsum(size)])
            gather = np.arange(total[-1]) + np.repeat(self.at[slot] - total[:-1], size)
            yield row, np.diff(total[edge]), self.ids[gather]

    def pretokens(self, column: pa.Array) -> Iterator[tuple[int, str, np.ndarray, np.ndarray, np.ndarray]]:
        """(row, text, code points of its pre-tokens, ids of its pre-tokens) for each text of a column."""
        for row, text, before, start, slot, edge in self._slices(column):
            size = (self.at[slot + 1] - self.at[slot]).astype(np.int32)
            length = np.diff(np.append(start, len(text))).astype(np.int32)
            for i in range(len(before) - 1):
                a, b = edge[i], edge[i + 1]
                yield row + i, text[before[i] : before[i + 1]], length[a:b], size[a:b]

    def count(self, words: list[str]) -> list[int]:
        """Ids of each pre-token of a short list, as the library has them."""
        return [len(e.ids) for e in self.library.encode_batch(words, add_special_tokens=False)]
