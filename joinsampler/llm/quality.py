"""Quality classifier: document scores from preference pairs (Bradley-Terry), cut at a quantile of the scores."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytetext import find_words, text_slices
from .common import tidy

#: Labelled rows that the fit may use; of more, those with the smallest hash of the doc_id.
MAX_LABELLED = 20_000
PAIRS = 100_000
STEPS = 400
THRESHOLD = 0.3

#: Byte classes: 0 space, 1 line end, 2 lower, 3 upper, 4 digit, 5 sentence marks, 6 other ASCII, 7 beyond ASCII.
_CLASS = np.full(256, 6, np.uint8)
_CLASS[128:] = 7
_CLASS[[9, 11, 12, 32]] = 0
_CLASS[[10, 13]] = 1
_CLASS[97:123] = 2
_CLASS[65:91] = 3
_CLASS[48:58] = 4
_CLASS[list(b".,;:?!'\"-()")] = 5
N_FEATURES = 256 + 64 + 6


def features(column: pa.Array) -> np.ndarray:
    """One row for each text: byte shares, shares of neighbouring byte classes, sizes. Null and empty: zeros."""
    out = np.zeros((len(column), N_FEATURES), np.float32)
    for at, n, buf, off in text_slices(column):
        size = np.diff(off)
        doc = np.repeat(np.arange(n), size)
        total = np.maximum(size, 1)[:, None]
        x = out[at : at + n]
        x[:, :256] = np.sqrt(np.bincount(doc * 256 + buf, minlength=n * 256).reshape(n, 256) / total)
        if len(buf):
            c = _CLASS[buf].astype(np.int64)
            same = doc[1:] == doc[:-1]
            x[:, 256:320] = np.sqrt(np.bincount((doc[:-1] * 64 + c[:-1] * 8 + c[1:])[same], minlength=n * 64).reshape(n, 64) / total)
        starts, ends, of = find_words(buf, off)
        count = np.bincount(of, minlength=n)
        length = ends - starts
        some = np.maximum(count, 1)
        x[:, 320] = np.log1p(size) / 10
        x[:, 321] = np.log1p(count) / 10
        x[:, 322] = np.bincount(of, length, minlength=n) / some / 10
        x[:, 323] = np.sqrt(np.bincount(of, length * length, minlength=n) / some) / 10
        x[:, 324] = np.bincount(of, length == 1, minlength=n) / some
        if len(starts):
            x[:, 325] = np.bincount(of, (_CLASS[buf[starts]] == 3) & (_CLASS[buf[ends - 1]] != 2), minlength=n) / some
    return out


@dataclass(frozen=True)
class Scorer:
    """score = logistic(slope * (w . f - cut) + logit(threshold)): the cut is a quantile of the training scores."""

    mean: np.ndarray
    scale: np.ndarray
    w: np.ndarray
    cut: float
    slope: float
    threshold: float = THRESHOLD

    def score(self, x: np.ndarray) -> np.ndarray:
        raw = ((x - self.mean) / self.scale) @ self.w
        z = self.slope * (raw.astype(np.float64) - self.cut) + np.log(self.threshold / (1 - self.threshold))
        return 1 / (1 + np.exp(-np.clip(z, -700, 700)))


def fit(x: np.ndarray, y: np.ndarray, pairs: int = PAIRS, steps: int = STEPS, seed: int = 1, l2: float = 1e-4, threshold: float = THRESHOLD) -> Scorer:
    """Bradley-Terry: P(a over b) = logistic(w . (f_a - f_b)) over sampled pairs of a good and a poor document.

    The cut is the quantile of the scores at the share of poor documents, midway to the next score. With one
    class only, or no rows, all documents get one score: 0.5 if nothing is known or all are good, else 0.27.
    """
    d = N_FEATURES
    good, poor = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    if not len(good) or not len(poor):
        return Scorer(np.zeros(d, np.float32), np.ones(d, np.float32), np.zeros(d, np.float32), 0.0 if len(good) or not len(y) else 1.0, 1.0, 0.5)
    mean, scale = x.mean(axis=0), x.std(axis=0) + np.float32(1e-3)
    z = ((x - mean) / scale).astype(np.float32)
    rng = np.random.default_rng(seed)
    a, b = rng.choice(good, pairs), rng.choice(poor, pairs)
    w = np.zeros(d, np.float32)
    m, v = np.zeros(d), np.zeros(d)
    for step in range(1, steps + 1):
        s = z @ w
        pull = 1 / (1 + np.exp(np.clip(s[a] - s[b], -50, 50)))  # loss log(1 + exp(s_b - s_a))
        coef = np.bincount(b, pull, len(y)) - np.bincount(a, pull, len(y))
        g = (coef.astype(np.float32) @ z) / pairs + l2 * w
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        w = (w - 0.05 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
    s = np.sort(z @ w)
    k = len(poor)
    cut = float(s[k - 1] + s[k]) / 2
    spread = float(np.median(s[k:]) - np.median(s[:k]))
    return Scorer(mean, scale, w, cut, 8.0 / max(spread, 1e-6), threshold)


def labelled(docs: DataFrame, labels: DataFrame, limit: int = MAX_LABELLED) -> DataFrame:
    """Training rows (text, quality): crc32 of the doc_id as text modulo 5 is not 0; at most ``limit``, by hash."""
    rows = labels.filter("doc_id is not null and quality in (0, 1)").select(F.col("doc_id").cast("long"), F.col("quality").cast("int")).filter("crc32(cast(cast(doc_id as string) as binary)) % 5 <> 0")
    few = rows.distinct().orderBy(F.xxhash64("doc_id", "quality"), "doc_id").limit(limit)
    return docs.select(F.col("doc_id").cast("long"), "text").filter("doc_id is not null").join(F.broadcast(few), "doc_id")


def train(docs: DataFrame, labels: DataFrame, limit: int = MAX_LABELLED) -> Scorer:
    """Fit on a bounded sample of labelled documents: features are made on the executors, ``limit`` rows reach the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = features(b.column(1))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array([r.tobytes() for r in x], pa.binary())], ["doc_id", "quality", "x"])

    rows = labelled(docs, labels, limit).mapInArrow(run, "doc_id long, quality int, x binary").dropDuplicates().orderBy(F.xxhash64("doc_id"), "doc_id", "quality", "x").limit(limit)
    t = rows.toArrow()
    y = t.column("quality").to_numpy().astype(np.int64)
    x = np.empty((len(y), N_FEATURES), np.float32)
    at = 0
    for chunk in t.column("x").chunks:
        for v in chunk:
            x[at] = np.frombuffer(v.as_buffer(), np.float32)
            at += 1
    del t
    tidy(docs)
    return fit(x, y)


def score_documents(docs: DataFrame, scorer: Scorer) -> DataFrame:
    """All columns of ``docs``, then ``quality_score`` (0 to 1) and ``quality_kept`` (score at or over the threshold).

    Null and empty texts are scored like any other, from zero features. Columns of those two names are replaced.
    Narrow: no shuffle, whole texts, one Arrow batch at a time.
    """
    rows = docs.drop("quality_score", "quality_kept")
    where = rows.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            s = scorer.score(features(b.column(where)))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(s, pa.float64()), pa.array(s >= scorer.threshold)], [*b.schema.names, "quality_score", "quality_kept"])

    from pyspark.sql import types as T

    schema = T.StructType([*rows.schema.fields, T.StructField("quality_score", T.DoubleType()), T.StructField("quality_kept", T.BooleanType())])
    return rows.mapInArrow(run, schema)
