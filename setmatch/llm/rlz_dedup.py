"""Substring dedup by relative Lempel-Ziv parsing: a document is factored against all text before it in the corpus.

The reference is the corpus itself in (doc_id, position) order, cut into content-chosen blocks (runs of windows that
share an anchor), all of which are indexed: by anchor and content, then by smaller blocks, then by single windows, each
with the doc_id and place where it stands first. A document's blocks are looked up in that index, and every match comes
with its place in the reference. Matches that go on at the same distance in the same reference document are extended
over the blocks' borders; then the parse walks left to right and takes, at each word, the factor that reaches farthest,
or a literal where none starts. At a factor's boundaries its windows were looked up one by one, so those that lie across
two factors are found by matches of their own: a factor never misses a word nor takes one too many. What factors of
at least ``window`` words cover is removed. Identifiers are keyed hashes; see :mod:`anchors`.

Defined cases: a null text has no words; fewer words than the window: nothing is removed; every row is a document of its
own; rows that repeat a doc_id do not count as earlier than one another; a null doc_id is the least; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .anchors import NAMES, Ladder, repeated, unpack
from .common import NULL_ID, named, rows_of, tidy
from .pieces import lists_of, slices_of


class Factor(NamedTuple):
    """Words ``start`` to ``end`` (not included); a copy has the reference's doc_id and the place of its first word there."""

    start: int
    end: int
    ref: int | None = None
    ref_start: int | None = None


Found = tuple[np.ndarray, np.ndarray, np.ndarray]  # packed runs, the doc_ids of their first copies and the packed runs there


def matches(found: Found, n: int, window: int) -> list[Factor]:
    """Maximal matches by start: looked-up blocks that overlap at one distance in one reference document become one."""
    start, _, count, _ = unpack(found[0])
    away, end = unpack(found[2])[0] - start, start + count - 1 + window
    order = np.lexsort((start, away, found[1]))
    order = order[end[order] <= n]
    if not len(order):
        return []
    start, end, away, ref = start[order], end[order], away[order], found[1][order]
    new = np.flatnonzero(np.concatenate(([True], (ref[1:] != ref[:-1]) | (away[1:] != away[:-1]) | (start[1:] > end[:-1] - window + 1))))
    first = start[new]
    return sorted(map(Factor, first.tolist(), np.maximum.reduceat(end, new).tolist(), ref[new].tolist(), (first + away[new]).tolist()))


def parse(found: Found, n: int, window: int) -> list[Factor]:
    """The factors of ``n`` words, one after another."""
    out: list[Factor] = []
    at, best = 0, None
    for m in [*matches(found, n, window), Factor(n, n)]:
        while best is not None and m.start > at and best.end > at:  # nothing that starts up to here reaches farther
            out.append(Factor(at, best.end, best.ref, best.ref_start + at - best.start))
            at = best.end
        if m.start > at:
            out.append(Factor(at, m.start))
            at = m.start
        if best is None or m.end > best.end:
            best = m
    return out


def report(window: int, texts: bool):
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.list_(pa.struct([(x, pa.int64()) for x in Factor._fields]))]
    names = ["doc_id", "n_words", "n_removed", "kept_sha256", "kept", "factors"][: 6 if texts else 4]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices_of(batch, 1):
                rows = []
                for doc, data, *found in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), *(lists_of(part, c) for c in ("packed", "ref", "ref_packed")), strict=True):
                    words = data.split()
                    factors = parse(found, len(words), window)
                    kept = b" ".join(b" ".join(words[f.start : f.end]) for f in factors if f.ref is None)
                    gone = sum(f.end - f.start for f in factors if f.ref is not None)
                    told = [f._replace(ref=None if f.ref == NULL_ID else f.ref)._asdict() for f in factors if f.ref is not None] if texts else []
                    rows.append((doc, len(words), gone, hashlib.sha256(kept).hexdigest(), *([kept.decode(), told] if texts else [])))
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=False)], names=names)

    return tidy(run)


SCHEMA = "doc_id long, n_words long, n_removed long, kept_sha256 string"


def remove_copied(spark: SparkSession, docs: DataFrame, window: int = 20, anchor: int = 4, texts: bool = False) -> DataFrame:
    """One row per document; with ``texts`` also the kept words and the factors copied from earlier text."""
    data = rows_of(docs)
    found, stages = repeated(spark, data, Ladder("words", 1, anchor, window, 4), earlier=True, name="rlz")
    lists = found.groupBy(*NAMES).agg(F.collect_list(F.struct("packed", "ref", "ref_packed")).alias("found"))
    told = data.join(lists, [*NAMES], "left").select(named(F.col("doc_id")), "data", "found.packed", "found.ref", "found.ref_packed")
    return stages.last(told.mapInArrow(report(window, texts), SCHEMA + (", kept string, factors array<struct<start: long, end: long, ref: long, ref_start: long>>" if texts else "")))
