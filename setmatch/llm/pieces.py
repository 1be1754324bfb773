"""Encoding of texts by the pieces of a pre-tokeniser's pattern, each distinct piece once while it is remembered.

The pattern breaks before every single space that stands between non-space characters. So the texts of a batch are cut
at spaces, each distinct chunk of the batch is cut into pieces once, and ids are gathered by places in arrays: from
pieces to chunks, from chunks to texts. Texts with a space before white space or at the end are encoded whole, and so
are first chunks, which no space precedes.
"""

from __future__ import annotations

import re
import sys
from collections.abc import Callable, Iterator, Sequence
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex

JOINED = re.compile(r" \s| \Z")
Ragged = tuple[np.ndarray, np.ndarray]  # lengths and all values, one after another


def ragged(rows: Sequence[Sequence[int]], kind: type = np.uint32) -> Ragged:
    lengths = np.fromiter(map(len, rows), np.int64, len(rows))
    return lengths, np.fromiter(chain.from_iterable(rows), kind, int(lengths.sum()))


def take(values: Ragged, rows: np.ndarray) -> Ragged:
    """The rows named, one after another."""
    lengths, flat = values
    starts = np.cumsum(lengths) - lengths
    own = lengths[rows]
    at = np.repeat(starts[rows] - np.cumsum(own) + own, own)
    at += np.arange(len(at))
    return own, flat[at]


def joined(left: Ragged, right: Ragged) -> Ragged:
    return np.concatenate([left[0], right[0]]), np.concatenate([left[1], right[1]])


def grouped(lengths: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Sums of ``lengths`` over groups of ``counts`` neighbours."""
    ends = np.concatenate([[0], np.cumsum(lengths)])
    stops = np.cumsum(counts)
    return ends[stops] - ends[stops - counts]


class Known(dict):
    """The place of each piece, in the order in which they came; ``fresh`` are those not encoded yet."""

    def __init__(self) -> None:
        self.fresh: list[str] = []

    def __missing__(self, piece: str) -> int:
        k = self[piece] = len(self)
        self.fresh.append(piece)
        return k


class Pieces:
    """``encode_pieces`` gives the ids of single pieces of the pattern, ``encode`` those of texts.

    Chunks that match ``odd`` are left to ``encode``. Once the remembered pieces take about ``most`` bytes all are
    forgotten; a caller whose worker goes on to other stages forgets them at the end of its task.
    """

    def __init__(self, pattern: str, encode_pieces: Callable[[list[str]], Ragged], encode: Callable[[list[str]], Ragged], odd: str | None = None, most: int = 48_000_000):
        self.pattern, self.encode_pieces, self.encode, self.odd, self.most = regex.compile(pattern), encode_pieces, encode, odd, most
        self.forget()

    def forget(self) -> None:
        self.known, self.ids, self.size = Known(), ragged([]), 0

    def chunks(self, chunks: pa.Array) -> Ragged:
        """The ids of " " + chunk for each chunk; none is empty or begins with white space."""
        n = len(chunks)
        if not n:
            return ragged([])
        if self.odd:
            odd = pc.match_substring_regex(chunks, self.odd)
            if pc.any(odd).as_py():
                strange = self.encode([" " + x for x in chunks.filter(odd).to_pylist()])
                odd = odd.to_numpy(zero_copy_only=False)
                place = np.empty(n, np.int64)
                place[~odd], place[odd] = np.arange(n - odd.sum()), np.arange(n - odd.sum(), n)
                return take(joined(self.chunks(chunks.filter(pa.array(~odd))), strange), place)
        text = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, n], pa.int32()), chunks), pa.scalar(" ", pa.large_string()))[0].as_py()
        pieces = self.pattern.findall(" " + text)
        begins = np.flatnonzero(np.fromiter((x[0] == " " for x in pieces), bool, len(pieces)))
        if len(begins) != n:
            raise AssertionError("a chunk begins with white space")
        if self.size > self.most:
            self.forget()
        rows = np.fromiter(map(self.known.__getitem__, pieces), np.int64, len(pieces))
        if self.known.fresh:
            self.size += sum(map(sys.getsizeof, self.known.fresh)) + 140 * len(self.known.fresh)  # a dictionary's entry and its ids
            self.ids = joined(self.ids, self.encode_pieces(self.known.fresh))
            self.known.fresh = []
        lengths, flat = take(self.ids, rows)
        return grouped(lengths, np.diff(np.append(begins, len(pieces)))), flat

    def run(self, texts: list[str]) -> Ragged:
        """The ids of each text."""
        whole = np.fromiter((JOINED.search(x) is not None for x in texts), bool, len(texts))
        split = [x for x, w in zip(texts, whole.tolist(), strict=True) if not w]
        lists = pc.split_pattern(pa.array(split, pa.large_string()), " ")
        counts = pc.list_value_length(lists).to_numpy(zero_copy_only=False).astype(np.int64)
        flat = lists.flatten()
        first = np.zeros(len(flat), bool)
        first[np.cumsum(counts) - counts] = True
        heads, rest = flat.filter(pa.array(first)).dictionary_encode(), flat.filter(pa.array(~first)).dictionary_encode()
        long = [x for x, w in zip(texts, whole.tolist(), strict=True) if w]
        others = self.encode(heads.dictionary.to_pylist() + list(dict.fromkeys(long)))
        values, n = joined(self.chunks(rest.dictionary.cast(pa.large_string())), others), len(rest.dictionary)
        rows = np.empty(len(flat), np.int64)
        rows[~first], rows[first] = rest.indices.to_numpy(), n + heads.indices.to_numpy()
        seen = {x: n + len(heads.dictionary) + k for k, x in enumerate(dict.fromkeys(long))}
        n_rows = np.ones(len(texts), np.int64)
        n_rows[~whole] = counts
        every = np.empty(int(n_rows.sum()), np.int64)
        mask = np.repeat(whole, n_rows)
        every[~mask], every[mask] = rows, np.fromiter(map(seen.__getitem__, long), np.int64, len(long))
        lengths, ids = take(values, every)
        return grouped(lengths, n_rows), ids


def slices_of(batch: pa.RecordBatch, text: int, most: int = 2_000_000) -> Iterator[pa.RecordBatch]:
    """Neighbouring rows of a batch whose texts (column ``text``) hold about ``most`` bytes, cut before any Python value is made."""
    size = np.cumsum(pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False), dtype=np.int64)
    start = 0
    while start < len(size):
        stop = int(np.searchsorted(size, (size[start - 1] if start else 0) + most)) + 1
        yield batch.slice(start, stop - start)
        start = stop


def lists_of(batch: pa.RecordBatch, name: str) -> list[np.ndarray]:
    """The lists of numbers in a column as arrays, without a Python value for each; a null is an empty list."""
    column = batch.column(name)
    ends = np.cumsum(pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False), dtype=np.int64)
    return np.split(column.flatten().to_numpy(zero_copy_only=False), ends[:-1]) if len(ends) else []
