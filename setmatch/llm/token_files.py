"""Token-ID output: documents in ascending doc_id order as rANS-coded files, and back.

A row of the container table is one block: up to ``block`` tokens (and the rest of the last document), coded with the
frequency table of its group. A group is consecutive blocks of one writer; its table is made from all ids of the group
and stands beside each of them, which the file's dictionary stores once. ``part``, ``grp`` and ``no`` order the blocks and
``at`` counts the tokens before a block in its part, so every block is decoded on its own, by any task, and its checkpoints
are decoded side by side. Writing goes through Spark's own commit protocol: a lost executor's files are written again.

Defined cases: a null text is empty and holds only the end id; a document never crosses blocks; rows that repeat a
doc_id are written one after another in the order of their texts' hashes, over as many groups as they need; a null
doc_id comes first and is read back as null; an empty table gives no block; other columns are ignored.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import tidy
from .pieces import Pieces, Ragged, ragged, slices_of
from .rans import Table, decode_block, encode_block, frequency_table

# The pattern of byte-level pre-tokenisers, the bytes that stand for themselves in their vocabularies (the
# others are written as U+0100 onwards, in order), and characters outside of which libraries may differ in class.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
PLAIN_BYTES = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
ODD = r"[^\x{00}-\x{24F}\x{400}-\x{481}\x{2010}-\x{2027}\x{20AC}\x{3041}-\x{3096}\x{4E00}-\x{9FA5}\x{AC00}-\x{D7A3}]"
LETTERS = {b: 0x100 + k for k, b in enumerate(sorted({*range(256)} - {*PLAIN_BYTES}))}
NULL_ID = -(1 << 63)
BLOCK, GROUP = 1 << 20, 1 << 22  # tokens in a block and in a group, before whole documents
AT_ONCE = 16_000_000  # bytes of text encoded together
PIECES = 140_000_000  # bytes of remembered pieces, about


@lru_cache(1)
def piece_encoder(path: str) -> Pieces:
    """The library's encoder, kept with its remembered pieces, which are bounded in bytes, for the later tasks of a worker."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(path)
    tokenizer.encode_special_tokens = True
    tokenize = tokenizer.model.tokenize

    def encode(texts: list[str]) -> Ragged:
        return ragged([x.ids for x in tokenizer.encode_batch_fast(texts, add_special_tokens=False)])

    def encode_pieces(pieces: list[str]) -> Ragged:
        """The library's merges alone: the pieces are cut already and written in the vocabulary's characters."""
        return ragged([[t.id for t in tokenize(x.encode().decode("latin-1").translate(LETTERS))] for x in pieces])

    return Pieces(PATTERN, encode_pieces, encode, ODD, PIECES)


def pack(docs: list[tuple[int, np.ndarray]], block: int) -> tuple[bytes, list[tuple[int, bytes]]]:
    """The group's table, and its blocks with their numbers of tokens."""
    raw = frequency_table(np.concatenate([x for _, x in docs]))
    table, blocks, held, size = Table(raw), [], [], 0
    for doc in docs:
        held.append(doc)
        size += len(doc[1])
        if size >= block:
            blocks.append((size, encode_block(held, table)))
            held, size = [], 0
    if held:
        blocks.append((size, encode_block(held, table)))
    return raw, blocks


def emit_blocks(path: str, end_id: int, block: int, group: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, grp, at, encoder = TaskContext.get().partitionId(), 0, 0, piece_encoder(path)
        held: list[tuple[int, np.ndarray]] = []
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal held, size, grp, at
            raw, blocks = pack(held, block)
            for no, (tokens, data) in enumerate(blocks):
                yield pa.RecordBatch.from_arrays([*(pa.array([x], pa.int64()) for x in (part, grp, no, at, tokens)), pa.array([raw], pa.binary()), pa.array([data], pa.binary())], names=["part", "grp", "no", "at", "tokens", "freq", "block"])
                at += tokens
            held, size, grp = [], 0, grp + 1

        for batch in batches:
            for rows in slices_of(batch, 1, AT_ONCE):
                lengths, flat = encoder.run(rows.column(1).to_pylist())
                for doc, ids in zip(rows.column(0).to_pylist(), np.split(flat, np.cumsum(lengths)[:-1]), strict=True):
                    own = np.append(ids, np.uint32(end_id))
                    held.append((doc, own))
                    size += len(own)
                    if size >= group:
                        yield from flush()
        if held:
            yield from flush()

    return tidy(run)


def write_ids(docs: DataFrame, path: str, tokenizer: str, end_id: int = 2, block: int = BLOCK, group: int = GROUP) -> None:
    """Writes the container table; the range partitions follow doc_id (and the text's hash, so that a repeated id can be split)."""
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    order = ["doc_id", F.xxhash64("text")]
    out = rows.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(emit_blocks(tokenizer, end_id, block, group), "part long, grp long, no long, at long, tokens long, freq binary, block binary")
    # Small row groups, so that one file can be read by several tasks.
    out.write.mode("overwrite").option("compression", "none").option("parquet.block.size", 8 << 20).parquet(path)


def emit_documents(ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, table = None, None
        for batch in batches:
            for k in range(batch.num_rows):
                start, freq, block = (batch.column(i)[k].as_py() for i in range(3))
                if freq != last:
                    last, table = freq, Table(freq)
                docs = decode_block(block, table)
                lengths = np.array([len(x) for _, x in docs], np.int64)
                raws = [x.astype("<u4").tobytes() for _, x in docs]
                cols = [pa.array([d for d, _ in docs], pa.int64()), pa.array(start + np.cumsum(lengths) - lengths), pa.array(lengths), pa.array([zlib.crc32(x) for x in raws], pa.int64())]
                yield pa.RecordBatch.from_arrays([*cols, *([pa.array(raws, pa.binary())] if ids else [])], names=["doc_id", "start", "n_tokens", "ids_crc32", "ids"][: 5 if ids else 4])

    return tidy(run)


def read_ids(spark: SparkSession, path: str, ids: bool = False) -> DataFrame:
    """``doc_id, start, n_tokens, ids_crc32`` for each document, with ``ids`` also its ids as little-endian uint32 bytes."""
    files = spark.read.parquet(path)
    before, at = [], 0
    for row in files.groupBy("part").agg(F.max(F.col("at") + F.col("tokens")).alias("n")).orderBy("part").collect():  # one for each partition written
        before.append((row.part, at))
        at += row.n
    parts = spark.createDataFrame(before, "part long, before long")
    blocks = files.join(F.broadcast(parts), "part").select((F.col("before") + F.col("at")).alias("start"), "freq", "block")
    docs = blocks.mapInArrow(emit_documents(ids), "doc_id long, start long, n_tokens long, ids_crc32 long" + (", ids binary" if ids else ""))
    return docs.withColumn("doc_id", F.when(F.col("doc_id") != NULL_ID, F.col("doc_id")))
