"""Words, shingles and pre-tokens of whole batches of texts as NumPy arrays.

Everything works on the joined UTF-8 bytes (or code points) of a slice of texts, so no Python object is made for
a word. A slice holds about SLICE bytes, and at least one text, however long that is.
"""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE = 1 << 20
U = np.uint64

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[ord("A") : ord("Z") + 1] += 32

_BASE = U(0x9E3779B97F4A7C15)
_INVERSE = U(pow(0x9E3779B97F4A7C15, -1, 2**64))
_powers: dict[str, np.ndarray] = {}


def frugal(run):
    """For functions over batches: when a task has ended, its worker gives what it freed back to the system, so that
    idle workers don't hold an executor's memory."""

    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            with contextlib.suppress(Exception):
                pa.default_memory_pool().release_unused()
                ctypes.CDLL(None).malloc_trim(0)

    return wrapped


def text_slices(column: pa.Array, limit: int = SLICE) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, offsets, bytes) of consecutive rows; a null text counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2] or b"", np.uint8)
    lo = 0
    while lo < len(column):
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1)
        hi = min(hi, len(column))
        yield lo, offsets[lo : hi + 1] - offsets[lo], data[offsets[lo] : offsets[hi]]
        lo = hi


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64 bits."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def _power(name: str, base: np.uint64, n: int) -> np.ndarray:
    if len(_powers.get(name, ())) < n:
        a = np.full(max(n, SLICE + 1), base, U)
        a[0] = 1
        _powers[name] = np.cumprod(a, dtype=U)
    return _powers[name][:n]


class SpanHasher:
    """64-bit hashes of values[start:end] for many spans at once, by prefix sums of a polynomial."""

    def __init__(self, values: np.ndarray):
        self.sums = np.zeros(len(values) + 1, U)
        np.cumsum((values.astype(U) + U(1)) * _power("base", _BASE, len(values)), out=self.sums[1:], dtype=U)
        self.inverse = _power("inverse", _INVERSE, len(values) + 1)

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.inverse[start] + mix((end - start).astype(U)))


def span_hashes(values: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    return SpanHasher(values)(start, end)


def word_spans(offsets: np.ndarray, data: np.ndarray, space: np.ndarray = _SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and row of each run of bytes outside [\\x20\\x09-\\x0D]."""
    inside = ~space[data]
    first = np.zeros(len(data) + 1, bool)
    first[offsets] = True
    before = np.empty(len(data), bool)
    if len(data):
        before[0] = False
        before[1:] = inside[:-1]
    start = np.flatnonzero(inside & (~before | first[:-1]))
    after = np.zeros(len(data), bool)
    after[:-1] = inside[1:]
    end = np.flatnonzero(inside & (~after | first[1:])) + 1
    return start, end, np.searchsorted(offsets, start, "right") - 1


def lowered_words(offsets: np.ndarray, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash and row of each word, A-Z lower-cased."""
    start, end, row = word_spans(offsets, data)
    return span_hashes(_LOWER[data], start, end), row


def shingles(h: np.ndarray, row: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash and row of each run of k words of one row; a row of fewer words has one shingle of all of them."""
    n = len(h)
    s = np.zeros(max(0, n - k + 1), U)
    for i in range(k):
        s = mix(s * U(3) + h[i : n - k + 1 + i] if n >= k else s)
    owner = row[: len(s)]
    whole = owner == row[k - 1 :] if len(s) else np.zeros(0, bool)
    s, owner = s[whole], owner[whole]
    count = np.bincount(row, minlength=int(row[-1]) + 1) if n else np.zeros(0, int)
    short = np.flatnonzero((count > 0) & (count < k))
    if len(short):
        at = np.searchsorted(row, short)
        extra = np.array([int(short_hash(h[a : a + count[r]])) for a, r in zip(at, short, strict=True)], U)
        s, owner = np.concatenate([s, extra]), np.concatenate([owner, short])
        order = np.argsort(owner, kind="stable")
        s, owner = s[order], owner[order]
    return s, owner


def short_hash(h: np.ndarray) -> np.uint64:
    s = np.full(1, len(h), U)
    for x in h:
        s = mix(s * U(5) + x)
    return s[0]


def distinct_by_row(s: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct values of each row, ascending within the row; rows must ascend."""
    if not len(s):
        return s, row
    edges = np.flatnonzero(np.diff(row)) + 1
    bounds = np.concatenate([[0], edges, [len(s)]])
    out = s.copy()
    for a, b in zip(bounds[:-1], bounds[1:], strict=True):
        out[a:b].sort()
    new = np.ones(len(s), bool)
    new[1:] = (out[1:] != out[:-1]) | (row[1:] != row[:-1])
    return out[new], row[new]


# Pre-tokens of byte-level BPE

LETTER, NUMBER, SPACE, OTHER = 1, 2, 3, 0
_kinds: np.ndarray | None = None


def _kind_of_code_points() -> np.ndarray:
    """The class of every code point, from the regex module's \\p{L}, \\p{N} and \\s."""
    global _kinds
    if _kinds is None:
        import regex

        kinds = np.zeros(0x110000, np.uint8)
        every = "".join(map(chr, (*range(0xD800), *range(0xE000, 0x110000))))
        for kind, pattern in ((LETTER, r"\p{L}+"), (NUMBER, r"\p{N}+"), (SPACE, r"\s+")):
            for m in regex.finditer(pattern, every):
                a, b = ord(m[0][0]), ord(m[0][-1])
                if b - a == len(m[0]) - 1:
                    kinds[a : b + 1] = kind
                else:
                    kinds[[ord(c) for c in m[0]]] = kind
        _kinds = kinds
    return _kinds


def code_points(texts: str) -> np.ndarray:
    return np.frombuffer(texts.encode("utf-32-le", "surrogatepass"), np.uint32)


def pretoken_starts(cp: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Where the pre-tokens of the byte-level pattern start.

    cp: code points of texts laid end to end; first: True where a text begins. The pattern's alternatives are
    contractions, an optional blank before a run of letters, numbers or other signs, and white space, of which
    a run leaves its last character to what follows.
    """
    n = len(cp)
    if not n:
        return np.zeros(0, np.int64)
    kind = _kind_of_code_points()[cp]
    new_run = np.ones(n, bool)
    new_run[1:] = (kind[1:] != kind[:-1]) | first[1:]
    start = new_run.copy()
    # the last character of a run of white space that text follows stands apart; a blank joins what follows
    space = kind == SPACE
    last = np.zeros(n, bool)
    last[:-1] = space[:-1] & ~space[1:] & ~first[1:]
    start |= last
    joined = np.zeros(n, bool)
    joined[1:] = last[:-1] & (cp[:-1] == 0x20)
    start &= ~joined
    # contractions: an apostrophe that is a run of its own, not joined to a blank, before s t m d re ve ll
    at = np.flatnonzero((cp == 0x27) & new_run & ~joined)
    at = at[at + 1 < n]
    at = at[new_run[at + 1] & ~first[at + 1]]
    if len(at):
        one, two = cp[at + 1], np.where((at + 2 < n), cp[np.minimum(at + 2, n - 1)], 0)
        two = np.where((at + 2 < n) & ~first[np.minimum(at + 2, n - 1)], two, 0)
        pair = lambda a, b: (one == ord(a)) & (two == ord(b))
        long = pair("r", "e") | pair("v", "e") | pair("l", "l")
        short = np.isin(one, [ord(c) for c in "stmd"])
        for hit, size in ((short, 2), (long & ~short, 3)):
            a = at[hit]
            start[a + 1] = False
            end = a + size
            end = end[end < n]
            start[end] = True  # what is left of the letters starts anew
    return np.flatnonzero(start)
