"""How many sites' filters hold a value: counted on packed slices of the filters, without a row for a value and bit.

Filters are made whole, a few sites to a task, and laid as ``bit -> one bit a site`` for blocks of sites that stay within
``TABLE_BYTES``; every block is met by the distinct values, each of which is hashed once for it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import index_array

TABLE_BYTES = 16 << 20  # of a block's filters, all sizes together; a block has 8 sites at least
LEAST, MOST, WORK = 100_000, 8 << 20, 64 << 20  # values that meet a block in one task, and the bytes of slices they ask for
CHUNK = 1 << 17  # values that are hashed at once


def sites_of_block(bits: int, table_bytes: int = TABLE_BYTES) -> int:
    """Sites of a block, a multiple of 8, for ``bits`` of filters a site."""
    return max(8, table_bytes // max(1, bits) * 8)


def tables(values: DataFrame, sites: int, sizes: list[int], k: int, table_bytes: int = TABLE_BYTES) -> tuple[DataFrame, int]:
    """``block, seq, data``: filters of ``sizes`` bits with ``k`` hashes, packed one after the other; and the sites of a block.

    ``values``: seq, wire, distinct.
    """
    per = sites_of_block(sum(sizes), table_bytes)

    def build(key, table):
        seq, made = key[0].as_py(), [np.zeros(m, bool) for m in sizes]
        wire = table.column("wire").to_numpy()
        for a in range(0, len(wire), CHUNK):
            raw = index_array(wire[a : a + CHUNK], k).ravel()
            for x, m in zip(made, sizes, strict=True):
                x[raw % np.uint64(m)] = True
        data = b"".join(np.packbits(x).tobytes() for x in made)
        return pa.table({"block": pa.array([seq // per], pa.int32()), "seq": pa.array([seq], pa.int32()), "data": pa.array([data], pa.binary())})

    return values.groupBy("seq").applyInArrow(build, "block int, seq int, data binary"), per


def laid_out(own: list[np.ndarray], m: int) -> np.ndarray:
    """``m`` rows with a bit for each of the packed filters, in as few whole words as hold them."""
    kind, span = next((np.dtype(f"u{n}") for n in (1, 2, 4) if len(own) <= 8 * n), np.dtype("u8")), 1 << 20
    table = np.zeros((m, -(-len(own) // (8 * kind.itemsize)) * kind.itemsize), np.uint8)
    for c in range(0, len(own), 8):
        for a in range(0, m, span):
            eight = np.stack([np.unpackbits(x[a // 8 : (a + span) // 8])[: m - a] for x in own[c : c + 8]])
            table[a : a + span, c // 8] = np.packbits(eight, axis=0, bitorder="little")[0]
    return table.view(kind)


def holders(values: DataFrame, wires: DataFrame, sites: int, sizes: list[int], k: int, rows: int | None = None, table_bytes: int = TABLE_BYTES, each: bool = False) -> DataFrame:
    """``wire, n``: the sites whose filter (of the one size) holds a value; or without ``each`` ``size, n`` summed over all values.

    ``values``: seq, wire, distinct; ``wires``: the values that are asked for, distinct; both are read more than once.
    """
    made, per = tables(values.select("seq", "wire"), sites, sizes, k, table_bytes)
    blocks = -(-sites // per)
    rows = rows or min(MOST, max(LEAST, WORK // (len(sizes) * -(-min(per, sites) // 8))))
    slices = max(1, -(-wires.count() // rows))
    asked = wires.select("wire", F.pmod("wire", F.lit(slices)).cast("int").alias("slice"))
    starts = np.cumsum([0, *(-(-m // 8) for m in sizes)])

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            wire, part = batch.column("wire").to_numpy(), batch.column("slice").to_numpy()
            out = [(int(s), wire[part == s].astype(np.int64).tobytes()) for s in np.unique(part)]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int32()), pa.array([x[1] for x in out], pa.binary())], ["slice", "wires"])

    def meet(key, left, right):
        wire = np.frombuffer(b"".join(left.column("wires").to_pylist()), np.int64)
        own = sorted(zip(right.column("seq").to_pylist(), right.column("data"), strict=True), key=lambda x: x[0])
        counts, total = np.zeros(len(wire), np.int64), [0] * len(sizes)
        packed = [np.frombuffer(d.as_buffer(), np.uint8) for _, d in own]
        laid = [laid_out([x[starts[t] : starts[t + 1]] for x in packed], m) for t, m in enumerate(sizes)]
        step = max(1024, min(CHUNK, (16 << 20) // max(x.shape[1] * x.itemsize for x in laid)) if own else CHUNK)
        for a in range(0, len(wire) if own else 0, step):
            raw = index_array(wire[a : a + step], k)
            for t, (m, table) in enumerate(zip(sizes, laid, strict=True)):
                met = table[raw[0] % np.uint64(m)]
                for i in range(1, k):
                    met &= table[raw[i] % np.uint64(m)]
                n = np.bitwise_count(met)
                if each:
                    counts[a : a + step] += n.sum(axis=1, dtype=np.int64)
                else:
                    total[t] += int(n.sum(dtype=np.int64))
        if each:
            return pa.table({"wire": pa.array(wire, pa.int64()), "n": pa.array(counts, pa.int64())})
        return pa.table({"size": pa.array(range(len(sizes)), pa.int32()), "n": pa.array(total, pa.int64())})

    packed = asked.mapInArrow(pack, "slice int, wires binary").withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    sent = made.withColumn("slice", F.explode(F.sequence(F.lit(0), F.lit(slices - 1))))
    met = packed.groupBy("block", "slice").cogroup(sent.groupBy("block", "slice")).applyInArrow(meet, "wire bigint, n bigint" if each else "size int, n bigint")
    return met.groupBy("wire" if each else "size").agg(F.sum("n").alias("n"))
