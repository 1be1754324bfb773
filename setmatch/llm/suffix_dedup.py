"""Suffix-array dedup: bytes covered by a 200-byte string that also starts elsewhere, by bucket-pointer refinement.

The suffixes that the array would sort are sampled at content-chosen anchors; :mod:`anchors` says how their q-gram
buckets are refined on the bucket identifiers of later offsets. Documents are separate strings: no match crosses them.

Bucket identifiers are keyed hashes in place of ranks, so that a bucket is split by an aggregation that combines equal
rows before the shuffle, and never by a sort of all suffixes.

Defined cases: a null text is empty; texts shorter than the window keep all bytes; every row is a document of its own,
whether or not it repeats a doc_id (or has none), so rows with equal text lose all that a window covers; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .anchors import NAMES, Ladder, covered, repeated
from .common import named, rows_of, tidy
from .pieces import lists_of, slices_of


def cut(data: bytes, packs: np.ndarray, window: int) -> tuple[bytes, list[tuple[int, int]]]:
    """What is left, and the maximal removed runs as [start, end)."""
    gone = covered(packs, len(data), window)
    edge = np.flatnonzero(np.diff(np.concatenate(([0], gone.view(np.int8), [0]))))
    return np.frombuffer(data, np.uint8)[~gone].tobytes(), list(zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True))


def report(window: int, texts: bool):
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary(), pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))]
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept", "spans"][: 7 if texts else 5]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices_of(batch, 1):
                rows = []
                for doc, data, packs in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), lists_of(part, "packs"), strict=True):
                    kept, spans = cut(data, packs, window)
                    rows.append((doc, len(data), len(data) - len(kept), len(spans), hashlib.sha256(kept).hexdigest(), *([kept, [{"start": a, "end": b} for a, b in spans]] if texts else [])))
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=False)], names=names)

    return tidy(run)


SCHEMA = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def remove_repeats(spark: SparkSession, docs: DataFrame, window: int = 200, anchor: int = 32, texts: bool = False) -> DataFrame:
    """One row per document; with ``texts`` also the kept bytes and the removed spans. ``window`` >= ``anchor`` >= 8."""
    data = rows_of(docs)
    found, stages = repeated(spark, data, Ladder("bytes", 8, anchor, window, 16), earlier=False, name="suffix")
    lists = found.groupBy(*NAMES).agg(F.collect_list("packed").alias("packs"))
    told = data.join(lists, [*NAMES], "left").select(named(F.col("doc_id")), "data", "packs")
    return stages.last(told.mapInArrow(report(window, texts), SCHEMA + (", kept binary, spans array<struct<start: long, end: long>>" if texts else "")))
