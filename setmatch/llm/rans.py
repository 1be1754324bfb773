"""Static range asymmetric numeral system for token ids: interleaved blocks under a shared frequency table.

A block is coded by ``LANES`` states at once; token i belongs to lane i mod LANES. States are 64 bits wide and shed
32-bit words. Every ``EVERY`` steps a block keeps a checkpoint (all states and the place in the words), so decoding
can begin there; a whole block is decoded from all its checkpoints at once. A checksum covers the words and another the ids.
"""

from __future__ import annotations

import struct
import zlib
from functools import cached_property

import numpy as np

LANES, EVERY = 1024, 256
MAGIC = b"rAN1"
HEAD = struct.Struct("<4sBIIIIIII")  # magic, precision, tokens, documents, steps, checkpoints, words, crc of the words, crc of the ids
LOW, WORD = np.uint64(1 << 31), np.uint64(32)


class CorruptBlock(ValueError):
    """A block whose checksum or header does not hold."""


def frequency_table(ids: np.ndarray) -> bytes:
    """The symbols present and their shares of 2**precision, each at least one."""
    counts = np.bincount(ids) if len(ids) else np.zeros(0, np.int64)
    present = np.flatnonzero(counts)
    precision = max(16, int(len(present)).bit_length() + 4)
    total, room = int(counts.sum()), (1 << precision) - len(present)
    share = np.array([1 + int(c) * room // total for c in counts[present].tolist()], np.int64)
    if len(share):
        share[np.argmax(share)] += (1 << precision) - share.sum()
    return struct.pack("<BI", precision, len(present)) + present.astype("<u4").tobytes() + share.astype("<u4").tobytes()


class Table:
    def __init__(self, raw: bytes):
        self.precision, n = struct.unpack_from("<BI", raw)
        self.symbols = np.frombuffer(raw, "<u4", n, 5)
        self.share = np.frombuffer(raw, "<u4", n, 5 + 4 * n).astype(np.uint64)
        self.below = np.cumsum(self.share) - self.share

    @cached_property
    def slots(self) -> np.ndarray:
        """The symbol's place in the table for each of the 2**precision slots."""
        return np.repeat(np.arange(len(self.share), dtype=np.uint32), self.share.astype(np.int64))

    @cached_property
    def places(self) -> np.ndarray:
        """The place in the table of each symbol."""
        out = np.zeros(int(self.symbols[-1]) + 1 if len(self.symbols) else 1, np.uint32)
        out[self.symbols] = np.arange(len(self.symbols), dtype=np.uint32)
        return out


def encode_block(docs: list[tuple[int, np.ndarray]], table: Table) -> bytes:
    """One block with the ids of whole documents; ``docs`` are (doc_id, ids)."""
    ids = np.concatenate([x for _, x in docs]) if docs else np.zeros(0, np.uint32)
    at = table.places[ids]
    share, below = table.share[at], table.below[at]
    full = share << np.uint64(63 - table.precision)
    shift = np.uint64(table.precision)
    steps = -(-len(ids) // LANES)
    x = np.full(LANES, LOW)
    words, marks = [], []
    for t in range(steps - 1, -1, -1):
        a, b = t * LANES, min((t + 1) * LANES, len(ids))
        own = x[: b - a]
        shed = own >= full[a:b]
        words.append(own[shed].astype("<u4"))
        own[shed] >>= WORD
        q, r = np.divmod(own, share[a:b])
        x[: b - a] = (q << shift) + r + below[a:b]
        if t % EVERY == 0:
            marks.append(x.copy())
    words.reverse()
    marks.reverse()
    sizes = np.cumsum([0, *map(len, words)])
    body = np.concatenate(words).tobytes() if words else b""
    places = np.array([sizes[k * EVERY] for k in range(len(marks))], "<u4")
    states = np.concatenate(marks).astype("<u8").tobytes() if marks else b""
    head = HEAD.pack(MAGIC, table.precision, len(ids), len(docs), steps, len(marks), len(body) // 4, zlib.crc32(body), zlib.crc32(ids.astype("<u4").tobytes()))
    return b"".join((head, np.array([d for d, _ in docs], "<i8").tobytes(), np.array([len(x) for _, x in docs], "<u4").tobytes(), places.tobytes(), states, body))


def open_block(raw: bytes) -> tuple:
    magic, precision, tokens, n_docs, steps, marks, n_words, crc, crc_ids = HEAD.unpack_from(raw)
    if magic != MAGIC:
        raise CorruptBlock("no block starts here")
    at = HEAD.size
    docs = np.frombuffer(raw, "<i8", n_docs, at)
    lengths = np.frombuffer(raw, "<u4", n_docs, at + 8 * n_docs)
    at += 12 * n_docs
    places = np.frombuffer(raw, "<u4", marks, at)
    states = np.frombuffer(raw, "<u8", marks * LANES, at + 4 * marks).reshape(marks, LANES)
    at += 4 * marks + 8 * marks * LANES
    body = raw[at : at + 4 * n_words]
    if len(body) != 4 * n_words or zlib.crc32(body) != crc:
        raise CorruptBlock("the words of a block do not match their checksum")
    return tokens, docs, lengths, steps, places, states, np.frombuffer(body, "<u4").astype(np.uint64), crc_ids


def decode_steps(block: tuple, table: Table, mark: int, stop: int | None = None) -> np.ndarray:
    """The ids from checkpoint ``mark`` up to checkpoint ``stop`` (or the end)."""
    tokens, _, _, steps, places, states, words, _ = block
    last = steps if stop is None else min(steps, stop * EVERY)
    x, pos = states[mark].astype(np.uint64), int(places[mark])
    mask, shift, slots, share, below = np.uint64((1 << table.precision) - 1), np.uint64(table.precision), table.slots, table.share, table.below
    out = np.empty(min(tokens, last * LANES) - mark * EVERY * LANES, np.uint32)
    for t in range(mark * EVERY, last):
        own = x[: min(LANES, tokens - t * LANES)]
        slot = own & mask
        s = slots[slot]
        own = share[s] * (own >> shift) + slot - below[s]
        short = np.flatnonzero(own < LOW)
        if len(short):
            own[short] = own[short] << WORD | words[pos : pos + len(short)]
            pos += len(short)
        x[: len(own)] = own
        base = (t - mark * EVERY) * LANES
        out[base : base + len(own)] = s
    return table.symbols[out]


def decode_all(block: tuple, table: Table) -> np.ndarray:
    """All ids of a block: its checkpoints are decoded side by side, one row of lanes each."""
    tokens, _, _, steps, places, states, words, _ = block
    x, pos, marks = states.astype(np.uint64), places.astype(np.int64), len(places)
    mask, shift, slots, share, below = np.uint64((1 << table.precision) - 1), np.uint64(table.precision), table.slots, table.share, table.below
    out = np.empty((marks, EVERY, LANES), np.uint32)
    words = np.append(words, np.uint64(0))
    for t in range(min(EVERY, steps)):
        rows = marks if (marks - 1) * EVERY + t < steps else marks - 1
        own = x[:rows]
        slot = own & mask
        s = slots[slot]
        out[:rows, t] = s
        own = share[s] * (own >> shift) + slot - below[s]
        short = own < LOW
        last = tokens - ((rows - 1) * EVERY + t) * LANES
        if last < LANES:  # lanes beyond the last id hold nothing
            short[-1, last:] = False
        taken = np.cumsum(short, 1)
        at = (pos[:rows, None] + taken - 1)[short]
        own[short] = own[short] << WORD | words[at]
        pos[:rows] += taken[:, -1]
        x[:rows] = own
    return table.symbols[out.reshape(-1)[:tokens]]


def decode_block(raw: bytes, table: Table) -> list[tuple[int, np.ndarray]]:
    block = open_block(raw)
    ids = decode_all(block, table) if block[0] else np.zeros(0, np.uint32)
    if zlib.crc32(ids.astype("<u4").tobytes()) != block[-1]:
        raise CorruptBlock("the ids of a block do not match their checksum")
    ends = np.cumsum(block[2].astype(np.int64))
    return [(int(d), ids[e - n : e]) for d, n, e in zip(block[1], block[2].astype(np.int64), ends, strict=True)]
