"""Byte-level BPE by a segment tree over byte positions, and its inverse.

The leaf of position p holds the rank of the pair that starts there (infinity if none may merge), every inner node the
leftmost minimum of its two children. The root names the next merge; the merge takes the right part out of the chain
of live positions and sets at most three leaves (the pair itself, the dead right part, the live neighbour on the
left), each a logarithmic walk to the root. Many short pieces are merged side by side in arrays; a long piece has
a tree of its own.

Defined cases: a null text is empty and has no ids; bytes that no rank covers are refused when the ranks are loaded;
texts are encoded whole, piece by piece of the pre-tokeniser's pattern; other columns are ignored; rows that repeat a
doc_id are encoded on their own; an empty table gives an empty result. What is a letter or a digit the tiktoken library
decides: its pattern engine and the ``regex`` library used here know different versions of the code point tables, so texts
with a code point on which they differ are cut by a pattern whose classes are spelt out from the former.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from functools import cached_property, lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import tidy
from .pieces import Pieces, Ragged, ragged, slices_of, take

NONE = np.int64(1 << 60)
AT_ONCE = 3_000_000  # bytes of text encoded together
WIDEST = 64  # bytes of the longest piece merged side by side with others


CLASSES = (r"\p{L}", r"\p{N}")


def every_character() -> str:
    return "".join(map(chr, chain(range(0xD800), range(0xE000, 0x110000))))


def library_class(name: str) -> set[str]:
    """The characters that the tiktoken library's pattern engine takes for a class: it drops all that no piece matches."""
    import tiktoken

    engine = tiktoken.Encoding("bytes", pat_str=name, mergeable_ranks={bytes([b]): b for b in range(256)}, special_tokens={})
    return set(engine.decode_bytes(engine.encode_ordinary(every_character())).decode())


def disputed() -> set[str]:
    """Characters on whose class the two engines differ."""
    return set(chain.from_iterable(library_class(name) ^ set(regex.findall(name, every_character())) for name in CLASSES))


def ranges(chars: set[str], form: str) -> str:
    """The inside of a bracket for some characters, each written by ``form``."""
    codes = np.array(sorted(map(ord, chars)))
    cuts = np.flatnonzero(np.diff(codes) > 1)
    return "".join(f"{form % a}-{form % b}" for a, b in zip(codes[np.append(0, cuts + 1)], codes[np.append(cuts, len(codes) - 1)], strict=True))


@lru_cache
def spelt_out(pattern: str) -> tuple[str, str | None, str | None]:
    """The pattern with its classes of letters and digits written as ranges of code points, and a bracket of the disputed characters in two notations."""
    for name in CLASSES:
        inside = ranges(library_class(name), r"\U%08x")
        bracketed = regex.sub(r"\[(?:\\.|[^\]\\])*\]", lambda m: m[0].replace(name, inside), pattern)  # noqa: B023
        pattern = bracketed.replace(name, f"[{inside}]")
    odd = disputed()
    return pattern, *(f"[{ranges(odd, form)}]" if odd else None for form in (r"\U%08x", r"\x{%x}"))


class Bpe:
    def __init__(self, path: str, pattern: str):
        with open(path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        self.pattern = regex.compile(pattern)
        strict, strange, self.odd = spelt_out(pattern)
        self.strict, self.strange = regex.compile(strict), regex.compile(strange) if strange else None
        self.tokens = {v: k for k, v in self.ranks.items()}
        self.first = np.array([self.ranks[bytes([b])] for b in range(256)], np.int64)
        self.wide = max(self.tokens) + 1

    @cached_property
    def pairs(self) -> dict[int, int]:
        """Rank of each pair of ids (left * wide + right) whose bytes together have one."""
        out = {}
        for token, rank in self.ranks.items():
            for k in range(1, len(token)):
                left, right = self.ranks.get(token[:k]), self.ranks.get(token[k:])
                if left is not None and right is not None:
                    out[left * self.wide + right] = rank
        return out

    @cached_property
    def hashed(self) -> tuple[np.ndarray, np.ndarray]:
        keys = np.array(sorted(self.pairs), np.int64)
        return keys, np.array([self.pairs[k] for k in keys.tolist()], np.int64)

    def rank_of(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        keys, ranks = self.hashed
        ask = left * self.wide + right
        at = np.minimum(np.searchsorted(keys, ask), len(keys) - 1)
        return np.where(keys[at] == ask, ranks[at], NONE)

    def merge_many(self, pieces: list[bytes]) -> list[tuple[int, ...]]:
        """Pieces of 2 to WIDEST bytes, in one array of trees; all have room for the longest."""
        n, longest = len(pieces), max(map(len, pieces))
        size = 1 << max(1, (longest - 1).bit_length())
        bits = size.bit_length() - 1
        lengths = np.fromiter(map(len, pieces), np.int64, n)
        raw = np.zeros((n, size), np.uint8)
        raw[np.arange(size) < lengths[:, None]] = np.frombuffer(b"".join(pieces), np.uint8)
        ids = self.first[raw]
        places = np.arange(size, dtype=np.int64)
        after = np.broadcast_to(places + 1, ids.shape).copy()
        after[after >= lengths[:, None]] = size  # no position
        before = np.broadcast_to(places - 1, ids.shape).copy()
        tree = np.full((n, 2 * size), NONE)
        pair = self.rank_of(ids[:, :-1], ids[:, 1:])
        pair[places[1:] >= lengths[:, None]] = NONE
        tree[:, size : 2 * size - 1] = np.where(pair < NONE, pair << bits | places[:-1], NONE)
        for node in range(size - 1, 0, -1):
            np.minimum(tree[:, 2 * node], tree[:, 2 * node + 1], out=tree[:, node])

        def put(row: np.ndarray, place: np.ndarray, value: np.ndarray) -> None:
            node = place + size
            tree[row, node] = value
            for _ in range(bits):
                node = node >> 1
                tree[row, node] = np.minimum(tree[row, 2 * node], tree[row, 2 * node + 1])

        def keyed(row: np.ndarray, place: np.ndarray, other: np.ndarray) -> np.ndarray:
            rank = self.rank_of(ids[row, place], ids[row, other])
            return np.where(rank < NONE, rank << bits | place, NONE)

        live = np.flatnonzero(tree[:, 1] < NONE)
        while len(live):
            root = tree[live, 1]
            at = root & (size - 1)
            gone = after[live, at]
            then = after[live, gone]
            ids[live, at] = root >> bits
            after[live, at] = then
            after[live, gone] = -1
            follows = then < size
            before[live[follows], then[follows]] = at[follows]
            put(live, gone, np.full(len(live), NONE))
            new = np.full(len(live), NONE)
            new[follows] = keyed(live[follows], at[follows], then[follows])
            put(live, at, new)
            left = before[live, at]
            has = left >= 0
            put(live[has], left[has], keyed(live[has], left[has], at[has]))
            live = live[tree[live, 1] < NONE]
        alive = (after >= 0) & (places < lengths[:, None])
        flat, count = ids[alive].tolist(), alive.sum(1).tolist()
        out, a = [], 0
        for c in count:
            out.append(tuple(flat[a : a + c]))
            a += c
        return out

    def merge_one(self, piece: bytes) -> tuple[int, ...]:
        """One piece of any length."""
        n, none, wide, pairs = len(piece), int(NONE), self.wide, self.pairs
        size = 1 << max(1, (n - 1).bit_length())
        bits = size.bit_length() - 1
        ids = self.first[np.frombuffer(piece, np.uint8)].tolist()
        after, before = [*range(1, n + 1)], [*range(-1, n - 1)]
        tree = [none] * (2 * size)

        def key(p: int, q: int) -> int:
            rank = pairs.get(ids[p] * wide + ids[q])
            return none if rank is None else rank << bits | p

        def put(p: int, value: int) -> None:
            node = p + size
            tree[node] = value
            node >>= 1
            while node:
                a, b = tree[2 * node], tree[2 * node + 1]
                tree[node] = a if a < b else b
                node >>= 1

        for p in range(n - 1):
            tree[size + p] = key(p, p + 1)
        for node in range(size - 1, 0, -1):
            tree[node] = min(tree[2 * node], tree[2 * node + 1])
        while tree[1] < none:
            root = tree[1]
            at = root & (size - 1)
            gone = after[at]
            then = after[gone]
            ids[at], after[at] = root >> bits, then
            put(gone, none)
            if then < n:
                before[then] = at
                put(at, key(at, then))
            else:
                put(at, none)
            if before[at] >= 0:
                put(before[at], key(before[at], at))
        out, at = [], 0
        while at < n:
            out.append(ids[at])
            at = after[at]
        return tuple(out)

    def encode_pieces(self, pieces: list[bytes]) -> dict[bytes, tuple[int, ...]]:
        """A piece that is a token is that token, as the tiktoken library has it; the others are merged."""
        out, by_size = {}, {}
        for piece in pieces:
            rank = self.ranks.get(piece)
            if rank is not None:
                out[piece] = (rank,)
            elif len(piece) > WIDEST:
                out[piece] = self.merge_one(piece)
            else:
                by_size.setdefault((len(piece) - 1).bit_length(), []).append(piece)
        for group in by_size.values():
            for at in range(0, len(group), 8192):
                part = group[at : at + 8192]
                out.update(zip(part, self.merge_many(part), strict=True))
        return out

    def cut(self, text: str) -> list[str]:
        return (self.strict if self.strange and self.strange.search(text) else self.pattern).findall(text)

    def encode(self, texts: list[str]) -> list[tuple[int, ...]]:
        split = [[x.encode() for x in self.cut(text)] for text in texts]
        known = self.encode_pieces(list(set(chain.from_iterable(split))))
        return [known[s[0]] if len(s) == 1 else tuple(chain.from_iterable(map(known.__getitem__, s))) for s in split]

    @cached_property
    def said(self) -> Ragged:
        """Each id in decimal and a space."""
        return ragged([b"%d " % k for k in range(self.wide)], np.uint8)

    @cached_property
    def spelt(self) -> Ragged:
        """The bytes of each id."""
        return ragged([self.tokens.get(k, b"") for k in range(self.wide)], np.uint8)

    def decode(self, ids: np.ndarray) -> bytes:
        return take(self.spelt, ids)[1].tobytes()

    def decimal(self, ids: np.ndarray) -> bytes:
        return take(self.said, ids)[1].tobytes()[:-1]


@lru_cache(1)
def encoder(path: str, pattern: str) -> tuple[Bpe, Pieces]:
    """The ranks, kept for the later tasks of a worker, and its pieces, which are forgotten at the end of a task."""
    bpe = Bpe(path, pattern)

    def encode_pieces(pieces: list[str]) -> Ragged:
        raw = [x.encode() for x in pieces]
        return ragged([*map(bpe.encode_pieces(raw).__getitem__, raw)])

    return bpe, Pieces(pattern, encode_pieces, lambda texts: ragged(bpe.encode(texts)), bpe.odd)


def emit(path: str, pattern: str, with_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe, pieces = encoder(path, pattern)
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.list_(pa.int64()), pa.binary()]
        names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "ids", "decoded"][: 6 if with_ids else 4]
        try:
            for batch in batches:
                for part in slices_of(batch, 1, AT_ONCE):
                    rows = []
                    lengths, flat = pieces.run(part.column(1).to_pylist())
                    for doc, ids in zip(part.column(0).to_pylist(), np.split(flat, np.cumsum(lengths)[:-1]), strict=True):
                        data = bpe.decode(ids)
                        rows.append((doc, len(ids), hashlib.sha256(bpe.decimal(ids)).hexdigest(), hashlib.sha256(data).hexdigest(), *([ids.tolist(), data] if with_ids else [])))
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=False)], names=names)
        finally:
            pieces.forget()

    return tidy(run)


SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def round_trip(docs: DataFrame, path: str, pattern: str, with_ids: bool = False) -> DataFrame:
    """Encodes every text and decodes its ids again; with ``with_ids`` also the ids and the decoded bytes."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    return rows.mapInArrow(emit(path, pattern, with_ids), SCHEMA + (", ids array<long>, decoded binary" if with_ids else ""))
