"""Toxic passages by maximum-scoring segments of token log-odds.

Fitting. Features are words and their proper prefixes of 3 to 8 bytes (inflected insults share a stem). Each gets
the log-odds of its document frequencies in toxic and clean training documents under an informative Dirichlet
prior (its share in both classes, times ``prior_weight`` of all counts), pulled towards zero by ``caution``
standard deviations; features that this leaves at zero aren't kept, all others are: their number is bounded by the
training sample's. A word scores as that of its features which is farthest from zero. A drift of ``drift`` a word makes the expected score of clean text
negative. The scale of the extreme-value law solves sum p(s) exp(lambda s) = 1 over the clean scores.

Scoring. A linear scan (of the words with positive scores and the sums between them) finds all maximal segments
of a document. A segment of score S in a text of N words has E = N exp(-lambda S) expected equals by chance;
those with E < ``expected`` are significant. The evidence of a document is the sum of -ln E over its significant
segments, or the largest -ln E if there is none. A logistic curve, fitted on counts of the training documents'
evidence in bins (BINS_A_UNIT a unit between LOW and HIGH, beyond which the curve is flat), turns it into the score.

Training labels may be a bounded sample: at most ``max_train`` labelled documents, those with the smallest seeded
hashes of their ids. It is broadcast; nothing else that grows with the data is.

Edge cases: a null, empty or blank text has no segment and N counts as 1; unlabelled rows and null ids are
scored alike; a document with several labels counts as toxic if one says so; without labels of both classes all
scores are the share of toxic labels, or 0 without labels; rows repeat as they come; an empty table gives an
empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import drop_table, save_table
from .textkit import _LOWER, SpanHasher, U, distinct_by_row, frugal, text_slices, word_spans

_APART = np.array([b < 0x80 and not chr(b).isalnum() for b in range(256)])  # ASCII signs and blanks part words
PASSAGES = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType()), T.StructField("score", T.DoubleType()), T.StructField("expected", T.DoubleType())]))
PREFIXES = range(3, 9)
BINS_A_UNIT, LOW, HIGH = 8, -64.0, 256.0


@dataclass
class ToxicityModel:
    """What scoring needs; small enough to go with each task."""

    words: np.ndarray = field(default_factory=lambda: np.zeros(0, np.uint64))  # ascending hashes
    scores: np.ndarray = field(default_factory=lambda: np.zeros(0))
    drift: float = 0.02
    scale: float = 1.0
    expected: float = 0.05
    intercept: float = 0.0
    slope: float = 0.0


class Words:
    """The words of a slice of texts: row, start and end of each, and the features of the distinct ones."""

    def __init__(self, offsets: np.ndarray, data: np.ndarray):
        self.start, self.end, self.row = word_spans(offsets, data, _APART)
        self.hasher = SpanHasher(_LOWER[data])
        h = self.hasher(self.start, self.end)
        self.words, self.one, self.which = np.unique(h, return_index=True, return_inverse=True)

    def features(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(feature, has it) of the distinct words: first themselves, then one prefix length after another."""
        yield self.words, np.ones(len(self.words), bool)
        start, size = self.start[self.one], (self.end - self.start)[self.one]
        for n in PREFIXES:
            longer = size > n
            yield self.hasher(start, start + np.minimum(n, size)) ^ U(0x5851F42D4C957F2D), longer

    def scores(self, m: ToxicityModel) -> np.ndarray:
        """The log-odds of each word."""
        best = np.zeros(len(self.words))
        if len(m.words):
            for h, has in self.features():
                k = np.minimum(np.searchsorted(m.words, h), len(m.words) - 1)
                x = np.where(has & (m.words[k] == h), m.scores[k], 0.0)
                best = np.where(np.abs(x) > np.abs(best), x, best)
        return best[self.which]


def maximal_segments(score: list[float]) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (first, last + 1, score) of a sequence, in one pass: each new positive
    stretch merges with earlier ones as long as that raises the score of both."""
    found: list[list] = []  # [first, end, sum before, sum at end]
    total = 0.0
    for i, x in enumerate(score):
        before, total = total, total + x
        if x <= 0:
            continue
        new = [i, i + 1, before, total]
        while True:
            j = len(found) - 1
            while j >= 0 and found[j][2] >= new[2]:
                j = found[j][4] if len(found[j]) > 4 else j - 1
            if j < 0 or found[j][3] >= new[3]:
                found.append([*new, j])  # the nearest earlier one that starts lower, for later searches
                break
            new = [found[j][0], i + 1, found[j][2], total]
            del found[j:]
    return [(a, b, hi - lo) for a, b, lo, hi, _ in found]


def _segments_of(scores: np.ndarray, drift: float) -> list[tuple[int, int, float]]:
    """Maximal segments of one text's words, over a sequence in which runs without gains are one entry each."""
    s = scores - drift
    gains = np.flatnonzero(s > 0)
    if not len(gains):
        return []
    sums = np.concatenate([[0.0], np.cumsum(s)])
    seq, place = [], []
    for k, g in enumerate(gains):
        if k and g > gains[k - 1] + 1:
            seq.append(float(sums[g] - sums[gains[k - 1] + 1]))
            place.append(-1)
        seq.append(float(s[g]))
        place.append(int(g))
    return [(place[a], place[b - 1] + 1, x) for a, b, x in maximal_segments(seq)]


def evidence(segments: list[tuple[int, int, float]], n: int, m: ToxicityModel) -> tuple[float, list[tuple[int, int, float, float]]]:
    """-ln E summed over significant segments, and those."""
    size = math.log(max(n, 1))
    best, total, kept = -size, 0.0, []
    for a, b, s in segments:
        x = m.scale * s - size
        best = max(best, x)
        if -x < math.log(m.expected):
            total += x
            kept.append((a, b, s, math.exp(-x)))
    return (total if kept else best), kept


def _evidence(m: ToxicityModel, text_at: int, passages: bool):
    """Adds evidence (and passages, as byte ranges of the text) to batches."""

    @frugal
    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, spans = np.zeros(batch.num_rows), []
            for first, offsets, data in text_slices(batch.column(text_at)):
                w = Words(offsets, data)
                score = w.scores(m)
                at = np.searchsorted(w.row, np.arange(len(offsets)))
                some = np.zeros(len(offsets) - 1, bool)
                some[w.row[score > m.drift]] = True
                n = np.diff(at)
                x[first : first + len(n)] = -np.log(np.maximum(n, 1))
                here: list = [[]] * len(n)
                for r in np.flatnonzero(some):
                    value, kept = evidence(_segments_of(score[at[r] : at[r + 1]], m.drift), int(n[r]), m)
                    x[first + r] = value
                    here[r] = [{"start": int(w.start[at[r] + a] - offsets[r]), "end": int(w.end[at[r] + b - 1] - offsets[r]), "score": s, "expected": e} for a, b, s, e in kept]
                spans += here
            arrays = [*batch.columns, pa.array(x)]
            names = [*batch.schema.names, "_evidence"]
            if passages:
                kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("score", pa.float64()), ("expected", pa.float64())]))
                arrays.append(pa.array(spans, kind))
                names.append("_passages")
            yield pa.RecordBatch.from_arrays(arrays, names)

    return add


def _with_evidence(docs: DataFrame, text: str, m: ToxicityModel, passages: bool) -> DataFrame:
    schema = T.StructType([*docs.schema.fields, T.StructField("_evidence", T.DoubleType()), *([T.StructField("_passages", PASSAGES)] if passages else [])])
    return docs.mapInArrow(_evidence(m, docs.columns.index(text), passages), schema)


@frugal
def _frequencies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(feature, toxic, clean) document counts of slices of (text, label)."""
    for batch in batches:
        label = np.array(batch.column(1).to_pylist(), np.int64)
        for first, offsets, data in text_slices(batch.column(0)):
            w = Words(offsets, data)
            which, row = distinct_by_row(w.which.astype(U), w.row)
            which = which.astype(np.int64)
            for h, has in w.features():
                f, r = h[which], row
                f, r = distinct_by_row(f[has[which]], r[has[which]])
                found, at = np.unique(f, return_inverse=True)
                toxic = label[first + r] == 1
                yield pa.RecordBatch.from_arrays(
                    [pa.array(found.view(np.int64)), *(pa.array(np.bincount(at, x, len(found)).astype(np.int64)) for x in (toxic, ~toxic))], ["word", "toxic", "clean"]
                )


def _solve_scale(scores: np.ndarray, shares: np.ndarray) -> float:
    """The positive root of sum p exp(lambda s) = 1, for a negative mean and some positive score."""
    f = lambda x: float(np.log(np.sum(shares * np.exp(np.minimum(x * scores, 700)))))
    lo, hi = 1e-6, 1e-3
    while f(hi) < 0 and hi < 1e4:
        lo, hi = hi, hi * 2
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if f(mid) < 0 else (lo, mid)
    return hi


def _fit_logistic(x: np.ndarray, toxic: np.ndarray, clean: np.ndarray) -> tuple[float, float]:
    """(intercept, slope) by Newton's method on counts in bins, with a light ridge."""
    a, b = math.log((toxic.sum() + 0.5) / (clean.sum() + 0.5)), 0.0
    n = toxic + clean
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(a + b * x, -500, 500)))
        w = n * p * (1 - p) + 1e-9
        g0, g1 = (toxic - n * p).sum() - 1e-3 * a, ((toxic - n * p) * x).sum() - 1e-3 * b
        h00, h01, h11 = w.sum() + 1e-3, (w * x).sum(), (w * x * x).sum() + 1e-3
        det = h00 * h11 - h01 * h01
        da, db = (h11 * g0 - h01 * g1) / det, (h00 * g1 - h01 * g0) / det
        step = min(1.0, 5 / max(abs(da), abs(db), 1e-12))
        a, b = a + step * da, b + step * db
        if abs(da) + abs(db) < 1e-9:
            break
    return a, b


def fit_toxicity(
    docs: DataFrame, labels: DataFrame, *, key: str = "doc_id", text: str = "text", label: str = "toxic", usable: Column | None = None, max_train: int = 50_000,
    prior_weight: float = 0.1, caution: float = 3.0, drift: float = 0.02, expected: float = 0.05,
) -> ToxicityModel:
    """Fits on the labels that ``usable`` (a condition on their key) admits."""
    known = labels.where(F.col(key).isNotNull() & F.col(label).isNotNull())
    known = known if usable is None else known.where(usable)
    known = known.groupBy(key).agg(F.max(label).cast("long").alias("_label"))
    known = known.orderBy(F.xxhash64(key, F.lit(17)), key).limit(max_train)
    train = docs.select(key, text).join(F.broadcast(known), key).select(text, "_label")

    counts = train.mapInArrow(_frequencies, "word bigint, toxic bigint, clean bigint").groupBy("word").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))
    sums = F.struct(F.sum("toxic").alias("t"), F.sum("clean").alias("c"))
    share = known.agg(F.avg("_label")).first()[0]
    counts = save_table(counts, "word_counts")
    all_ = counts.agg(sums.alias("s")).first().s
    m = ToxicityModel(drift=drift, expected=expected)
    if not all_.t or not all_.c:
        p = min(max(share or 0.0, 1e-9), 1 - 1e-9)
        m.intercept = math.log(p / (1 - p))
        return m
    weight = prior_weight * (all_.t + all_.c)
    prior = (F.col("toxic") + F.col("clean")) * F.lit(weight / (all_.t + all_.c))
    odds = lambda y, n: F.log((y + prior) / (F.lit(float(n + weight)) - y - prior))
    delta = odds(F.col("toxic"), all_.t) - odds(F.col("clean"), all_.c)
    spread = F.sqrt(1 / (F.col("toxic") + prior) + 1 / (F.col("clean") + prior))
    score = F.signum(delta) * F.greatest(F.abs(delta) - caution * spread, F.lit(0.0))
    terms = counts.withColumn("score", score).where("score <> 0").select("word", "score", "clean").toPandas()
    drop_table(counts)
    terms = terms.assign(word=terms.word.to_numpy().view(np.uint64)).sort_values("word")
    m.words, m.scores = terms.word.to_numpy(), terms.score.to_numpy()
    if not (m.scores > drift).any():
        p = min(max(share, 1e-9), 1 - 1e-9)
        m.intercept = math.log(p / (1 - p))
        return m
    # clean scores: the kept words (one more sighting each spread over those never seen clean), all others at -drift
    seen = terms.clean.to_numpy() + 1.0 / len(terms)
    rest = max(1.0, all_.c - terms.clean.sum())
    mass = np.append(seen, rest)
    m.scale = _solve_scale(np.append(m.scores, 0.0) - drift, mass / mass.sum())
    binned = _with_evidence(train, text, m, False).groupBy(F.floor(F.greatest(F.least("_evidence", F.lit(HIGH)), F.lit(LOW)) * BINS_A_UNIT).alias("bin"), "_label").count().collect()
    bins = sorted({r.bin for r in binned})  # at most (HIGH - LOW) * BINS_A_UNIT + 1
    toxic, clean = np.zeros(len(bins)), np.zeros(len(bins))
    for r in binned:
        (toxic if r["_label"] == 1 else clean)[bins.index(r.bin)] += r["count"]
    m.intercept, m.slope = _fit_logistic((np.array(bins) + 0.5) / BINS_A_UNIT, toxic, clean)
    return m


def score_toxicity(docs: DataFrame, m: ToxicityModel, *, text: str = "text", passages: bool = True, name: str = "score") -> DataFrame:
    """docs with ``name`` (0 to 1) and ``passages``: start, end (bytes of the text), score, expected."""
    kept = _with_evidence(docs, text, m, passages)
    z = F.lit(m.intercept) + F.lit(m.slope) * F.least(F.greatest("_evidence", F.lit(LOW)), F.lit(HIGH))
    out = kept.withColumn(name, 1 / (1 + F.exp(-z))).drop("_evidence")
    return out.withColumnRenamed("_passages", "passages") if passages else out


def held_out(key: str = "doc_id") -> Column:
    """Whether a document's labels are kept from training; false for a null id, which has no labels."""
    return F.coalesce(F.crc32(F.col(key).cast("string").cast("binary")) % 5 == 0, F.lit(False))
