"""Repeated fixed-length windows of symbol sequences (bytes or words), exactly, over a whole corpus.

Bucket-pointer refinement on sampled suffixes. Every position gets the identifier of its q-gram bucket; the identifier
of a bucket twice as deep is made from the identifiers at the position and at the later offset q, and the deeper ones
are reused in turn (8, 16, 32, ... symbols) until a bucket identifies a whole window. Suffixes are sampled by content:
each window is anchored at the smallest anchor-gram inside it, so equal windows have equal anchors. Neighbouring
windows with one anchor form a *run*; rounds then refine:

1. anchor buckets that hold one run only are finished (nothing in them repeats);
2. buckets whose runs all have the same content are finished (everything in them repeats);
3. of what is left one run of each content goes on, cut into *blocks* of neighbouring windows (by their distance from
   the anchor, so equal windows fall into equal blocks); a block's bucket is what all its windows share, its content all
   they span, and rules 1 and 2 hold for it again;
4. one block of each content that is still undecided is refined to single windows.

Identifiers are made under a key drawn for each job, so no text can be written whose different windows share one; a bucket
and a content are 64 bits each. Every round is a partial aggregation and an equi-join on 64-bit keys, so hot buckets are combined before the shuffle
and large join groups can be split. No pairs within a bucket are made.
"""

from __future__ import annotations

import secrets
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SecretHashes, Stages, WordHashes, pair_hash, tidy
from .pieces import lists_of, slices_of

CHUNK = 1 << 20  # symbols handled at once
SHIFT = np.uint64(22)


@dataclass(frozen=True)
class Ladder:
    """unit: bytes or words; base: symbols in the first identifiers; anchor: symbols in an anchor-gram; window: symbols in a window; block: windows in a block; key: 16 secret bytes."""

    unit: str
    base: int
    anchor: int
    window: int
    block: int
    key: bytes = bytes(16)

    def pair(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        return pair_hash(left, right, np.uint64(int.from_bytes(self.key[:8], "little") | 1))

    def hashes(self) -> SecretHashes:
        return SecretHashes(self.key)

    @property
    def core(self) -> int:
        """Symbols that all windows of a block share."""
        return self.window - self.block + 1


def pack(start: np.ndarray, offset: np.ndarray, count: np.ndarray, flag: np.ndarray) -> np.ndarray:
    """Start of a run, offset of its anchor, windows in it (both below 4096) and a flag, in one long."""
    return start << 26 | offset << 14 | (count - 1) << 2 | flag


def unpack(packs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    x = np.asarray(packs, np.int64)
    return x >> 26, x >> 14 & 0xFFF, (x >> 2 & 0xFFF) + 1, x & 3


def symbols(data: bytes, ladder: Ladder, hashes: WordHashes | None) -> np.ndarray:
    return np.frombuffer(data, np.uint8) if ladder.unit == "bytes" else hashes.array(data.split())


def deepen(ids: np.ndarray, depth: int, to: int, ladder: Ladder) -> tuple[np.ndarray, int]:
    """Identifiers of depth ``to`` from those of ``depth``, by doubling; the last step overlaps."""
    while depth < to:
        step = min(depth, to - depth)
        ids = ladder.pair(ids[:-step], ids[step:]) if len(ids) > step else ids[:0]
        depth += step
    return ids, depth


def base_ids(sym: np.ndarray, ladder: Ladder) -> np.ndarray:
    """Identifiers of the first q-grams: of eight bytes, or of one word."""
    if ladder.unit == "words":
        return sym
    x = sym.astype(np.uint64)
    for step in (1, 2, 4):
        x = x[:-step] | x[step:] << np.uint64(8 * step) if len(x) > step else x[:0]
    return ladder.pair(x, np.full(len(x), int.from_bytes(ladder.key[8:], "little"), np.uint64))


def runs_of(sym: np.ndarray, ends: np.ndarray, ladder: Ladder) -> tuple[np.ndarray, ...]:
    """Start, windows, anchor offset, anchor bucket and content of every run; ``ends``: where each piece in ``sym`` ends."""
    anchors, depth = deepen(base_ids(sym, ladder), ladder.base, ladder.anchor, ladder)
    wide, _ = deepen(anchors, depth, ladder.window, ladder)
    n = len(sym) - ladder.window + 1
    span = ladder.window - ladder.anchor + 1
    low = (ladder.pair(anchors, anchors) >> SHIFT << SHIFT) | np.arange(len(anchors), dtype=np.uint64)
    width = 1
    while 2 * width <= span:
        low = np.minimum(low[:-width], low[width:])
        width *= 2
    if width < span:
        low = np.minimum(low[: n], low[span - width : span - width + n])
    at = (low[:n] & np.uint64((1 << 22) - 1)).astype(np.int64)
    starts = np.concatenate(([0], ends[:-1]))
    room = np.repeat(ends, ends - starts)[:n]
    idx = np.flatnonzero(np.arange(n) + ladder.window <= room)
    if not len(idx):
        return (np.zeros(0, np.int64),) * 3 + (np.zeros(0, np.uint64),) * 2
    own = at[idx]
    new = np.flatnonzero(np.concatenate(([True], (own[1:] != own[:-1]) | (idx[1:] != idx[:-1] + 1))))
    first, count = idx[new], np.diff(np.concatenate((new, [len(idx)])))
    content = ladder.pair(ladder.pair(wide[first], wide[first + count - 1]), count.astype(np.uint64))
    anchor = own[new]
    return first, count, anchor - first, anchors[anchor], content


def emit_runs(ladder: Ladder):
    """Rows of the runs of each document; the last column of a batch is the text, the others name the document and are carried along."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = ladder.hashes()
        for batch in batches:
            for part in slices_of(batch, batch.num_columns - 1, CHUNK):
                held = [(k, x) for k, x in enumerate(symbols(data, ladder, hashes) for data in part.column(part.num_columns - 1).to_pylist()) if len(x) >= ladder.window]
                if held:
                    yield table(held, part, ladder)

    return tidy(run)


def rows_like(part: pa.RecordBatch, own: np.ndarray, bucket: np.ndarray, content: np.ndarray, packed: np.ndarray) -> pa.RecordBatch:
    who, of = [f for f in part.schema.names if f in NAMES], pa.array(own)
    return pa.RecordBatch.from_arrays([*(part.column(f).take(of) for f in who), *(pa.array(x.view(np.int64)) for x in (bucket, content)), pa.array(packed)], names=[*who, "bucket", "content", "packed"])


def table(held: list[tuple[int, np.ndarray]], part: pa.RecordBatch, ladder: Ladder) -> pa.RecordBatch:
    pieces = [(k, base, sym[base : base + CHUNK + ladder.window - 1]) for k, sym in held for base in range(0, len(sym) - ladder.window + 1, CHUNK)]
    found, group, size = [], [], 0
    for piece in [*pieces, None]:
        if group and (piece is None or size + len(piece[2]) > 2 * CHUNK):
            ends = np.cumsum([len(x) for _, _, x in group])
            first, *rest = runs_of(np.concatenate([x for _, _, x in group]), ends, ladder)
            of = np.searchsorted(ends, first, "right")
            move = np.array([b for _, b, _ in group]) - np.concatenate(([0], ends[:-1]))
            found.append((np.array([k for k, _, _ in group])[of], first + move[of], *rest))
            group, size = [], 0
        if piece is not None:
            group.append(piece)
            size += len(piece[2])
    doc, start, count, offset, bucket, content = (np.concatenate(x) for x in zip(*found, strict=True))
    order = np.lexsort((start, content, bucket, doc))
    same = np.concatenate(([False], (doc[order][1:] == doc[order][:-1]) & (bucket[order][1:] == bucket[order][:-1]) & (content[order][1:] == content[order][:-1])))
    again = np.empty(len(order), bool)
    again[order] = same
    return rows_like(part, doc, bucket, content, pack(start, offset, count, again.astype(np.int64)))


def blocks_of(sym: np.ndarray, bucket: np.ndarray, packs: np.ndarray, ladder: Ladder) -> tuple[np.ndarray, ...]:
    """Bucket, content, start, anchor offset and windows of the blocks of some runs of one document."""
    core, depth = deepen(base_ids(sym, ladder), ladder.base, ladder.core, ladder)
    wide, _ = deepen(core, depth, ladder.window, ladder)
    start, offset, count, _ = unpack(packs)
    low = np.maximum(offset - count + 1, 0) // ladder.block
    n = offset // ladder.block - low + 1
    run = np.repeat(np.arange(len(n)), n)
    j = low[run] + np.arange(len(run)) - np.repeat(np.cumsum(n) - n, n)
    top = np.minimum(offset[run], (j + 1) * ladder.block - 1)
    end = np.maximum(offset[run] - count[run] + 1, j * ladder.block)
    at, windows = start[run] + offset[run] - top, top - end + 1
    shared = start[run] + offset[run] - j * ladder.block
    ok = (at + windows <= len(wide)) & (shared < len(core))
    run, j, at, windows, shared, top = (x[ok] for x in (run, j, at, windows, shared, top))
    inner = ladder.pair(ladder.pair(bucket[run], core[shared]), j.astype(np.uint64))
    return inner, ladder.pair(ladder.pair(wide[at], wide[at + windows - 1]), (windows << 12 | top).astype(np.uint64)), at, top, windows


def windows_of(sym: np.ndarray, bucket: np.ndarray, packs: np.ndarray, ladder: Ladder) -> tuple[np.ndarray, ...]:
    """Bucket, content, start, offset and count (0 and 1) of the single windows of some blocks of one document."""
    wide, _ = deepen(base_ids(sym, ladder), ladder.base, ladder.core, ladder)
    wide, _ = deepen(wide, ladder.core, ladder.window, ladder)
    start, _, count, _ = unpack(packs)
    ok = start + count <= len(wide)
    start, count, bucket = start[ok], count[ok], bucket[ok]
    at = np.arange(count.sum()) + np.repeat(start - (np.cumsum(count) - count), count)
    return np.repeat(bucket, count), wide[at], at, np.zeros_like(at), np.ones_like(at)


def emit_finer(ladder: Ladder, refine):
    """Rows of the parts that ``refine`` makes of the rows asked for, with the flag that the document has them before."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = ladder.hashes()
        for batch in batches:
            for part in slices_of(batch, batch.schema.get_field_index("data"), 2 * CHUNK):
                out: list[tuple] = []
                for k, (data, buckets, packs) in enumerate(zip(part.column("data").to_pylist(), lists_of(part, "buckets"), lists_of(part, "packs"), strict=True)):
                    if not len(packs):
                        continue
                    bucket, content, at, offset, count = refine(symbols(data, ladder, hashes), buckets.view(np.uint64), packs, ladder)
                    order = np.lexsort((at, content, bucket))
                    again = np.empty(len(at), np.int64)
                    again[order] = np.concatenate(([False], (content[order][1:] == content[order][:-1]) & (bucket[order][1:] == bucket[order][:-1])))[: len(at)]
                    out.append((np.full(len(at), k), bucket, content, pack(at, offset, count, again)))
                if out:
                    yield rows_like(part, *(np.concatenate(x) for x in zip(*out, strict=True)))

    return tidy(run)


NAMES = ("doc_id", "tid")


def repeated(spark: SparkSession, data: DataFrame, ladder: Ladder, earlier: bool, name: str) -> tuple[DataFrame, Stages]:
    """Runs of repeated windows as ``doc_id, tid, packed`` (see :func:`pack`).

    ``data``: doc_id, tid and bytes as :func:`common.rows_of` gives them; rows that agree in both are one text each but
    have one list. With ``earlier`` only windows are returned whose content also starts in a smaller doc_id or earlier in
    the same text, with ``ref`` and ``ref_packed``, the doc_id and place of its first copy; otherwise all whose content also
    starts anywhere else, another row of the same doc_id and text included.
    """
    ladder = replace(ladder, key=secrets.token_bytes(16))
    stages = Stages(spark, name)
    row = "doc_id long, tid long, bucket long, content long, packed long"
    again = F.col("packed").bitwiseAND(1) == 1
    hit = (F.col("d0") < F.col("doc_id")) | again if earlier else F.col("n") > 1
    where = [F.col("d0").alias("ref"), F.col("p0").alias("ref_packed")] if earlier else []
    first = [F.min("doc_id").alias("d0"), F.min_by("packed", F.when(~again, F.col("doc_id"))).alias("p0")] if earlier else [F.min(F.xxhash64("doc_id", "tid")).alias("d0")]
    leads = F.col("d0") == (F.col("doc_id") if earlier else F.xxhash64("doc_id", "tid"))

    def settle(rows: DataFrame, name: str) -> tuple[DataFrame, DataFrame]:
        """What is found at this level, and one row of each content in the buckets that hold several."""
        contents = rows.groupBy("bucket", "content").agg(F.count(F.lit(1)).alias("n"), *first)
        several = contents.groupBy("bucket").agg(F.count(F.lit(1)).alias("contents"))
        judged = stages.write(contents.join(several, "bucket").filter("n > 1 or contents > 1"), f"{name}-judged")
        told = stages.write(rows.join(judged, ["bucket", "content"]), name)
        return told.filter(hit).select(*NAMES, "packed", *where), told.filter((F.col("contents") > 1) & leads & ~again).select(*NAMES, "bucket", "packed")

    def finer(rows: DataFrame, refine, name: str) -> DataFrame:
        ask = rows.groupBy(*NAMES).agg(F.collect_set(F.struct("bucket", "packed")).alias("ask"))  # equal rows of one doc_id ask for the same
        asked = data.join(ask, [*NAMES]).select(*NAMES, "data", F.col("ask.bucket").alias("buckets"), F.col("ask.packed").alias("packs"))
        return stages.write(asked.mapInArrow(emit_finer(ladder, refine), row), name)

    runs = stages.write(data.mapInArrow(emit_runs(ladder), row), "runs")
    # Written, so that the join deals its rows anew and large buckets can be split, which an aggregation above would forbid.
    shared = stages.write(runs.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("bucket"), "shared")
    multi = stages.write(runs.join(shared, "bucket"), "multi")
    stages.drop("runs")
    in_runs, undecided = settle(multi, "told-runs")
    stages.drop("multi")
    in_blocks, undecided = settle(finer(undecided, blocks_of, "blocks"), "told-blocks")
    stages.drop("blocks")
    windows = finer(undecided, windows_of, "windows")
    by_window = windows.groupBy("bucket", "content").agg(F.count(F.lit(1)).alias("n"), *first).filter("n > 1")
    single = windows.join(by_window, ["bucket", "content"]).filter(hit).select(*NAMES, "packed", *where)
    return in_runs.unionByName(in_blocks).unionByName(single), stages


def covered(packs: np.ndarray, n: int, window: int) -> np.ndarray:
    """Which of ``n`` symbols a repeated window covers; what lies outside the sequence is ignored."""
    if not len(packs):
        return np.zeros(n, bool)
    start, _, count, _ = unpack(packs)
    end = start + count - 1 + window
    ok = end <= n
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, start[ok], 1)
    np.add.at(edge, end[ok], -1)
    return np.cumsum(edge[:-1]) > 0
