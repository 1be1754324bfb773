"""Quality classifier: naive Bayes support vectors.

Features are indicators of hashed n-grams: words, word pairs, word shapes, pairs of shapes, and the pair of a word with
itself. Each is scaled by its class log-count ratio; on the scaled features a linear hinge-loss model is fitted by
dual coordinate descent, and its margin is turned into a probability by a logistic curve fitted to the margins.
The fit uses at most ``sample`` labelled rows, chosen by the hash of doc_id among those outside the held-out third
(crc32(doc_id) mod 3 is 1 there), and of them as many, in that order, as have ``most_features`` features together, so that
what reaches the driver is bounded in bytes as well. Only the text enters a score.

Defined cases: null and empty texts get the score of no features; rows that repeat a doc_id are scored on their own;
a doc_id with several label rows counts as its least quality; null labels and ids are not learned from; without
labels of both classes every score is the share of label 1 (0.5 with none); an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .pieces import slices_of
from .common import Stages, WordHashes, pair_hash, tidy
from .ngrams import ShapeHashes, joined, neighbours


@dataclass(frozen=True)
class NbSvmSpec:
    bits: int = 18
    sample: int = 12_000  # labelled rows fitted on, at most
    most_features: int = 40_000_000  # features of all rows fitted on, at most; four bytes each on their way to the driver
    prior: float = 1.0
    cost: float = 0.1
    epochs: int = 15
    seed: int = 5


def features(split: list[list[bytes]], words: WordHashes, shapes: WordHashes, spec: NbSvmSpec) -> list[np.ndarray]:
    """The distinct feature numbers of each text."""
    h, _, of = joined(split, words)
    s, _, _ = joined(split, shapes)
    pairs, pair_of = neighbours(h, of)
    shape_pairs, _ = neighbours(s, of)
    twins = np.flatnonzero((h[1:] == h[:-1]) & (of[1:] == of[:-1]))
    every = np.concatenate((h, pairs, s, shape_pairs, np.full(len(twins), 11, np.uint64)))
    kind = np.repeat(np.arange(1, 6, dtype=np.uint64), [len(h), len(pairs), len(s), len(shape_pairs), len(twins)])
    number = (pair_hash(every, kind) >> np.uint64(64 - spec.bits)).astype(np.int64)
    both = np.unique(np.concatenate((of, pair_of, of, pair_of, of[1:][twins])) << spec.bits | number)
    cut = np.searchsorted(both >> spec.bits, np.arange(1, len(split)))
    return np.split(both & ((1 << spec.bits) - 1), cut)


def emit_features(spec: NbSvmSpec):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, shapes = WordHashes(), ShapeHashes()
        for batch in batches:
            for part in slices_of(batch, 2):
                found = features([x.encode().split() for x in part.column(2).to_pylist()], words, shapes, spec)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array([x.astype("<i4").tobytes() for x in found], pa.binary())], names=["doc_id", "quality", "features"])

    return tidy(run)


@dataclass(frozen=True)
class NbSvm:
    weights: np.ndarray
    bias: float
    slope: float
    offset: float

    def score(self, found: list[np.ndarray]) -> np.ndarray:
        margin = np.array([self.weights[x].sum() for x in found]) + self.bias if found else np.zeros(0)
        return 1 / (1 + np.exp(-np.clip(self.slope * margin + self.offset, -30, 30)))


def dual_descent(rows: list[np.ndarray], y: np.ndarray, scale: np.ndarray, spec: NbSvmSpec) -> tuple[np.ndarray, float]:
    """Minimises |w|^2 / 2 + cost * sum hinge over w and a bias that is one more feature, one dual variable at a time."""
    w, bias, alpha = np.zeros(len(scale)), 0.0, np.zeros(len(rows))
    parts = [(x, scale[x]) for x in rows]
    norm = np.array([v @ v + 1 for _, v in parts])
    rng = np.random.Generator(np.random.PCG64(spec.seed))
    for _ in range(spec.epochs):
        moved = 0.0
        for i in rng.permutation(len(rows)):
            x, v = parts[i]
            gradient = y[i] * (w[x] @ v + bias) - 1
            new = min(max(alpha[i] - gradient / norm[i], 0.0), spec.cost)
            step = (new - alpha[i]) * y[i]
            if step:
                w[x] += step * v
                bias += step
                alpha[i] = new
                moved = max(moved, abs(step))
        if moved < 1e-4 * spec.cost:
            break
    return w, bias


def logistic(margin: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset of P(y = 1 | margin), by Newton steps on smoothed targets."""
    n1, n0 = int((y > 0).sum()), int((y <= 0).sum())
    target = np.where(y > 0, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    a, b = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * margin + b, -30, 30)))
        g = np.array([((p - target) * margin).sum() + 1e-3 * (a - 1), (p - target).sum()])
        s = np.maximum(p * (1 - p), 1e-9)
        m = np.array([[(s * margin * margin).sum() + 1e-3, (s * margin).sum()], [(s * margin).sum(), s.sum() + 1e-9]])
        step = np.linalg.solve(m, g)
        size = np.abs(step).max()
        a, b = (a, b) - step * min(1.0, 2.0 / max(size, 1e-12))
        if size < 1e-8:
            break
    return max(float(a), 1e-3), float(b)


def fit(rows: list[np.ndarray], quality: np.ndarray, spec: NbSvmSpec) -> NbSvm:
    y = np.where(quality == 1, 1.0, -1.0)
    size = 1 << spec.bits
    if not len(y) or abs(y.sum()) == len(y):
        share = float((quality == 1).mean()) if len(y) else 0.5
        share = min(max(share, 1e-6), 1 - 1e-6)
        return NbSvm(np.zeros(size), 0.0, 1.0, float(np.log(share / (1 - share))))
    pos, neg = (np.bincount(np.concatenate([x for x, s in zip(rows, y, strict=True) if s == side]), minlength=size) + spec.prior for side in (1.0, -1.0))
    ratio = np.log(pos / pos.sum()) - np.log(neg / neg.sum())
    w, bias = dual_descent(rows, y, ratio, spec)
    weights = w * ratio
    margin = np.array([weights[x].sum() for x in rows]) + bias
    return NbSvm(weights, bias, *logistic(margin, y))


def train(docs: DataFrame, labels: DataFrame, spec: NbSvmSpec = NbSvmSpec()) -> NbSvm:
    """Fits on the bounded sample; the sample's ids are broadcast, at most ``sample`` of them."""
    usable = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality")).filter("doc_id is not null and quality is not null").filter(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 != 1)
    chosen = usable.groupBy("doc_id").agg(F.min("quality").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(spec.sample)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(chosen), "doc_id").select("doc_id", "quality", "text")
    found = Stages(docs.sparkSession, "nbsvm").write(texts.mapInArrow(emit_features(spec), "doc_id long, quality int, features binary"), "features")
    order = [F.xxhash64("doc_id"), "doc_id", "features"]
    sizes = np.cumsum([r.n for r in found.orderBy(*order).limit(spec.sample).select(F.octet_length("features").alias("n")).collect()])
    kept = int(np.searchsorted(sizes, 4 * spec.most_features, "right"))
    rows = found.orderBy(*order).limit(max(1, kept)).collect()
    return fit([np.frombuffer(r.features, "<i4").astype(np.int64) for r in rows], np.array([r.quality for r in rows]), spec)


def emit_scores(spec: NbSvmSpec, model: NbSvm):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, shapes = WordHashes(), ShapeHashes()
        for batch in batches:
            for part in slices_of(batch, 2):
                score = model.score(features([x.encode().split() for x in part.column(2).to_pylist()], words, shapes, spec))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(score), pa.array((score >= 0.5).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    return tidy(run)


def classify(docs: DataFrame, labels: DataFrame, spec: NbSvmSpec = NbSvmSpec()) -> DataFrame:
    """``doc_id, held_out, score, predicted`` for every row."""
    model = train(docs, labels, spec)
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False)).alias("held_out")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out, F.coalesce("text", F.lit("")).alias("text"))
    return rows.mapInArrow(emit_scores(spec, model), "doc_id long, held_out boolean, score double, predicted int")
