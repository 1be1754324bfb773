"""Quality rules: hashed n-gram log-likelihood ratio between a trusted target and the raw corpus.

Word unigrams and bigrams of all documents (raw) and of the trusted ones (target) are counted in ``buckets`` hash
buckets. A document's score is the mean over its n-grams of log p_target - log p_raw, both multinomials smoothed by
``prior`` pseudo-counts drawn from the raw one, so a bucket the target never uses counts against a document and
an unseen one counts little. Every document whose score is at least ``threshold`` is kept: no noise and no quota.
Before that stand the base rules on words, symbols, repeated lines and repeated three-word windows.

Defined cases: a null text has no words and fails the base rules; rows that repeat a doc_id are judged on their own;
a document is trusted if any of its label rows says quality 1; with no labels at all every ratio is 0, so the base rules
decide alone; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .pieces import slices_of
from .common import NULL_ID, PublicHashes, WordHashes, pair_hash, tidy
from .ngrams import joined, neighbours

SYMBOLS, BREAKS = "#*$%&|<>", " \t\n\v\f\r"  # fixed values


@dataclass(frozen=True)
class RuleSpec:
    bits: int = 16  # 2**bits hash buckets
    prior: float = 1.0
    threshold: float = -0.08
    min_words: int = 50
    repeat_percent: int = 50
    broadcast_labels: int = 8_000_000  # label rows whose trusted ids, of eight bytes each, may be broadcast; beyond that a shuffled join

    @property
    def buckets(self) -> int:
        return 1 << self.bits


def grams(split: list[list[bytes]], hashes: WordHashes, spec: RuleSpec) -> tuple[np.ndarray, np.ndarray]:
    h, _, of = joined(split, hashes)
    pairs, pair_of = neighbours(h, of)
    shift = np.uint64(64 - spec.bits)
    return np.concatenate((pair_hash(h, h) >> shift, pairs >> shift)).astype(np.int64), np.concatenate((of, pair_of))


def emit_counts(spec: RuleSpec, trusted_ids: Broadcast | None):
    """Counts of each bucket over a task's rows of (text, flag), or of (text, doc_id) where the trusted ids are given, in order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, raw, target = PublicHashes(), np.zeros(spec.buckets, np.int64), np.zeros(spec.buckets, np.int64)
        for batch in batches:
            for part in slices_of(batch, 0):
                if trusted_ids is None:
                    trusted = part.column(1).to_numpy(zero_copy_only=False).astype(bool)
                else:
                    ids, known = part.column(1).to_numpy(zero_copy_only=False), trusted_ids.value
                    trusted = known[np.minimum(np.searchsorted(known, ids), len(known) - 1)] == ids if len(known) else np.zeros(len(ids), bool)
                bucket, of = grams([x.encode().split() for x in part.column(0).to_pylist()], hashes, spec)
                raw += np.bincount(bucket, minlength=spec.buckets)
                target += np.bincount(bucket[trusted[of]], minlength=spec.buckets)
        seen = np.flatnonzero(raw)
        yield pa.RecordBatch.from_arrays([pa.array(seen), pa.array(raw[seen]), pa.array(target[seen])], names=["bucket", "raw", "target"])

    return tidy(run)


def measures(texts: list[str], hashes: WordHashes, spec: RuleSpec, ratio: np.ndarray) -> tuple[np.ndarray, ...]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept and score of each text."""
    n, split = len(texts), [x.encode().split() for x in texts]
    h, n_words, of = joined(split, hashes)
    bucket, gram_of = grams(split, hashes, spec)
    score = np.bincount(gram_of, ratio[bucket], minlength=n) / np.maximum(np.bincount(gram_of, minlength=n), 1)
    n_repeat = repeats(h, of, n)
    chars = np.array([len(x) - sum(map(x.count, BREAKS)) for x in texts], np.int64)
    symbols = np.array([sum(map(x.count, SYMBOLS)) for x in texts], np.int64)
    lines = [[y for y in x.split("\n") if y.strip(BREAKS)] for x in texts]
    dup = np.array([len(x) - len(set(x)) for x in lines], np.int64)
    failed = (n_words < spec.min_words) | (100 * n_repeat > spec.repeat_percent * n_words)
    return n_words, chars, symbols, dup, n_repeat, failed, ~failed & (score >= spec.threshold), score


def emit_verdicts(spec: RuleSpec, ratio: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = PublicHashes()
        for batch in batches:
            for part in slices_of(batch, 1):
                told = measures(part.column(1).to_pylist(), hashes, spec, ratio)
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), *map(pa.array, told)], names=["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "score"])

    return tidy(run)


def repeats(h: np.ndarray, of: np.ndarray, n: int) -> np.ndarray:
    """For each text the words that stand in a three-word window found twice or more in it."""
    if len(h) < 3:
        return np.zeros(n, np.int64)
    inside = np.flatnonzero(of[2:] == of[:-2])
    window = pair_hash(pair_hash(pair_hash(h[:-2], h[1:-1]), h[2:])[inside], of[inside].astype(np.uint64))
    order = np.argsort(window, kind="stable")
    same = window[order][1:] == window[order][:-1]
    twice = np.zeros(len(window), bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    word = np.zeros(len(h), bool)
    for k in range(3):
        word[inside[twice] + k] = True
    return np.bincount(of[word], minlength=n)


SCHEMA = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, score double"


def log_ratios(docs: DataFrame, labels: DataFrame, spec: RuleSpec) -> np.ndarray:
    """log p_target / p_raw for every bucket; the result is as large as ``buckets``, whatever the corpus."""
    spark = docs.sparkSession
    trusted = labels.filter("quality = 1 and doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id")).distinct()
    rows, ids = docs.select(F.coalesce("text", F.lit("")).alias("text"), F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc_id")), None
    if labels.count() <= spec.broadcast_labels:
        ids = spark.sparkContext.broadcast(np.sort(trusted.toPandas()["doc_id"].to_numpy(np.int64)))  # eight bytes an id
    else:
        rows = rows.join(trusted.withColumn("trusted", F.lit(True)), "doc_id", "left").select("text", F.coalesce("trusted", F.lit(False)).alias("trusted"))
    counts = rows.mapInArrow(emit_counts(spec, ids), "bucket long, raw long, target long").groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target")).collect()
    raw, target = np.zeros(spec.buckets), np.zeros(spec.buckets)
    for row in counts:
        raw[row.bucket], target[row.bucket] = row.raw, row.target
    if not target.sum():
        return np.zeros(spec.buckets)
    base = (raw + 1) / (raw.sum() + spec.buckets)
    return np.log((target + spec.prior * base * spec.buckets) / (target.sum() + spec.prior * spec.buckets)) - np.log(base)


def judge(docs: DataFrame, labels: DataFrame, spec: RuleSpec = RuleSpec()) -> DataFrame:
    """One row per document with the base measures, the score and the verdict."""
    ratio = log_ratios(docs, labels, spec)
    return docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).mapInArrow(emit_verdicts(spec, ratio), SCHEMA)


def emit_kept(spec: RuleSpec, ratio: np.ndarray, at: int):
    """The rows of the record batches whose text (column ``at``) is kept."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = PublicHashes()
        for batch in batches:
            for part in slices_of(batch, at):
                kept = measures([x or "" for x in part.column(at).to_pylist()], hashes, spec, ratio)[6]
                yield part.filter(pa.array(kept))

    return tidy(run)


def keep(docs: DataFrame, labels: DataFrame, spec: RuleSpec = RuleSpec()) -> DataFrame:
    """The documents that are kept, all columns."""
    return docs.mapInArrow(emit_kept(spec, log_ratios(docs, labels, spec), docs.columns.index("text")), docs.schema)
