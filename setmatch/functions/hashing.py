"""Wire hash and rehash as Column expressions; they stay inside whole-stage code and have the same value in any SQL with SHA-256."""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

PER_DIGEST, HEX = 6, 10  # indices in one digest and hex digits of each
WIDE = 15  # hex digits of an index into filters of more than 2**37 bits


def hex_long(digest: Column, start: int, digits: int) -> Column:
    return F.conv(F.substring(digest, start, digits), 16, 10).cast("bigint")


def wire_hash(item: Column, key: str = "k", bits: int = 32) -> Column:
    """First hash, made at the site under the sites' secret key: a long in [0, 2**bits), ``bits`` up to 60."""
    if not 1 <= bits <= 60:
        raise ValueError("wire bits must be between 1 and 60")
    digits = -(-bits // 4)
    value = hex_long(F.sha2(F.concat(F.lit(key), item), 256), 1, digits)
    return value.bitwiseAND(F.lit((1 << bits) - 1)) if bits % 4 else value


def raw_indices(wire: Column, k: int, digits: int = HEX) -> Column:
    """Second hash, made at the broker from the wire value alone: ``k`` numbers of 40 bits, six to a digest (60 bits: four)."""
    parts, each = [], 64 // digits
    for block in range(-(-k // each)):
        text = wire.cast("string") if block == 0 else F.concat(wire.cast("string"), F.lit(f":{block}"))
        digest = F.sha2(text, 256)
        parts += [hex_long(digest, 1 + digits * i, digits) for i in range(min(each, k - block * each))]
    return F.array(*parts)


def index_array(wire: np.ndarray, k: int) -> np.ndarray:
    """The numbers of :func:`raw_indices` for an array of wires: ``k`` rows of them."""
    out = np.zeros((k, len(wire)), np.uint64)
    for block in range(-(-k // PER_DIGEST)):
        text = b"%d" + (b":%d" % block if block else b"")
        made = np.frombuffer(b"".join([hashlib.sha256(text % w).digest() for w in wire.tolist()]), np.uint8).reshape(-1, 32)
        for i in range(min(PER_DIGEST, k - block * PER_DIGEST)):
            wide = np.zeros((len(wire), 8), np.uint8)
            wide[:, 3:] = made[:, HEX // 2 * i : HEX // 2 * (i + 1)]
            out[block * PER_DIGEST + i] = wide.view(">u8")[:, 0]
    return out


def single_stage_indices(item: Column, k: int, key: str = "k") -> Column:
    """The variant in which sites send long hashes of the items themselves."""
    return raw_indices(F.concat(F.lit(key), item), k)


def reduce_index(index: Column, m: int) -> Column:
    """Index modulo m: a mask where m is a power of two."""
    return index.bitwiseAND(F.lit(m - 1)) if m & (m - 1) == 0 else F.pmod(index, F.lit(m))


def bit_of(index: Column) -> Column:
    """The bit of its 64-bit word; bit 63 makes a negative long."""
    return F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod(index, F.lit(64)).cast("int"))
