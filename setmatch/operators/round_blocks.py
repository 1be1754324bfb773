"""Measures of all rounds of publication, some rounds at a time, without a row for a round and bit.

A value is one row with a bit for each round that publishes it, however many do. Tasks hold some rounds: first they make
each round's master and site filters, which are joined by words to what each round meets (the masters since the swap
before the last, every site's last filter), and then a round's values meet those. Filters travel in pieces, values as
packed arrays, so what is written grows with values and filters alone. A task hashes a value once for all its rounds, so
it holds as many as their filters have room for.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import index_array
from ..functions.sizing import FilterSpec
from ..sources.shared import Written
from .aging import Policy, primary_window, swap_rounds
from .watchset import arrival

LEAST, MOST = 4, 16  # rounds that a task holds, between these as TABLES allows; up to 64, as a value's rounds there are bits of a word
TABLES = 64 << 20  # bytes of the filters of a task's rounds
ROWS = 8 << 20  # values of a task
CHUNK = 1 << 19  # values that are hashed at once
PIECE = 256 << 10  # bytes of a filter in a row

PACKED = "key int, seq binary, wire binary, sub binary, held binary"
PIECES = "kind int, at int, grp int, piece int, data binary"
COUNTS = ("submitted", "passed", "reported", "false_matches", "missed")


def _ones(first: Column, last: Column, base: int, word: int) -> Column:
    """The bits from ``first`` to ``last`` of one 64-bit word; ``base``: the round of bit 0 of word 0."""
    low, high = F.greatest(first - (base + 64 * word), F.lit(0)), F.least(last - (base + 64 * word), F.lit(63))
    run = F.call_function("shiftrightunsigned", F.lit(-1).cast("bigint"), (63 - (high - low)).cast("int"))
    return F.when(low <= high, F.call_function("shiftleft", run, low.cast("int"))).otherwise(F.lit(0).cast("bigint"))


def round_values(spans: DataFrame, stages: Written) -> tuple[DataFrame, list[str], int, int]:
    """``seq, wire, m0, m1, ...`` with a bit a round, the sites by number, the first round and the words of bits.

    ``spans``: site, wire, first, last; rows may repeat and overlap.
    """
    low, high = spans.agg(F.min("first"), F.max("last")).first()
    if low is None:
        return spans, [], 0, 0
    numbers, words = arrival(spans), (high - low) // 64 + 1
    rows = spans.join(F.broadcast(numbers), "site").select(F.col("seq").cast("int").alias("seq"), "wire", *(_ones(F.col("first"), F.col("last"), low, w).alias(f"m{w}") for w in range(words)))
    values = stages.write(rows.groupBy("seq", "wire").agg(*(F.bit_or(f"m{w}").alias(f"m{w}") for w in range(words))), "values")
    return values, [r["site"] for r in numbers.orderBy("seq").collect()], low, words


def spec_of(values: DataFrame, words: int, **options) -> tuple[FilterSpec, list[tuple[int, int]]]:
    """The sizes for the mean submission, and the (bit, site number) pairs of all submissions: rounds times sites at most."""
    total = values.agg(F.sum(sum((F.bit_count(f"m{w}") for w in range(words)), F.lit(0)))).first()[0]
    masks = values.groupBy("seq").agg(*(F.bit_or(f"m{w}").alias(f"m{w}") for w in range(words))).collect()
    pairs = [(64 * w + i, row["seq"]) for row in masks for w in range(words) for i in range(64) if row[f"m{w}"] >> i & 1]
    return FilterSpec(n_hat=max(1, -(-total // len(pairs))), sites=len(masks), **options), pairs


def _uint(bits: int) -> np.dtype:
    return np.dtype(next(t for t, n in ((np.uint8, 8), (np.uint16, 16), (np.uint32, 32), (np.uint64, 64)) if min(64, bits) <= n))


def _bits_at(on: np.ndarray, at: list[int]) -> np.ndarray:
    """Bit ``j`` of each value: whether it has the round ``at[j]``, a negative one being none. ``on``: 64 rounds a word, a column a value."""
    first, n = at[0], len(at)
    if first >= 0 and at == list(range(first, first + n)):  # a run of rounds is a piece of one word or of two
        word, low = first >> 6, first & 63
        out = on[word] >> np.uint64(low)
        if low + n > 64:
            out |= on[word + 1] << np.uint64(64 - low)
        return out & np.uint64((1 << n) - 1)
    out = np.zeros(on.shape[1], np.uint64)
    for j, q in enumerate(at):
        if q >= 0:
            out |= (on[q >> 6] >> np.uint64(q & 63) & np.uint64(1)) << np.uint64(j)
    return out


def _spread(spark: SparkSession, n: int) -> list[int]:
    """Numbers that Spark's hash deals to ``n`` partitions one by one, so that no two tasks' work meets in one partition."""
    number = F.col("id").cast("int")
    found = {r["part"]: r["id"] for r in spark.range(40 * n + 400).select("id", F.pmod(F.hash(number), F.lit(n)).alias("part")).collect()}
    free = iter(range(40 * n + 400, 41 * n + 400))
    return [found[p] if p in found else next(free) for p in range(n)]


def measures(spans: DataFrame, policy: Policy, rows: int = ROWS, block: int | None = None, piece: int = PIECE) -> DataFrame:
    """``round, submitted, passed, reported, false_matches, missed`` of all rounds. ``spans``: site, wire, first, last.

    ``rows``, ``block`` and ``piece`` bound a task; the result is the same under any.
    """
    spark, stages = spans.sparkSession, Written(spans.sparkSession, "rounds")
    names = ("round", *COUNTS)
    schema = "round int, " + ", ".join(f"{c} bigint" for c in COUNTS)
    values, sites, base, words = round_values(spans, stages)
    if not sites:
        return spark.createDataFrame([], schema)
    spec, pairs = spec_of(values, words)
    k, big, small, groups = spec.k, spec.master_bits, spec.site_bits, -(-spec.sites // 64)
    kind = _uint(spec.sites)
    wide = np.dtype(np.uint32 if spec.wire_bits <= 32 else np.uint64)
    rounds = sorted({r for r, _ in pairs})
    since = dict(primary_window(rounds, swap_rounds([p for p in pairs if p[0] > rounds[0]], {s for _, s in pairs}, policy)))
    published = {r: [] for r in rounds}
    for r, s in pairs:
        published[r].append(s)
    made, last = {}, np.full(len(sites), -1, np.int64)  # the round of each site's last publication before a round
    for r in rounds:
        made[r] = last.copy()
        last[published[r]] = r
    block = block or max(LEAST, min(MOST, TABLES // (big // 8 + groups * small * kind.itemsize), -(-len(rounds) // max(1, spark.sparkContext.defaultParallelism))))
    dealt = [rounds[i : i + block] for i in range(0, len(rounds), block)]
    slices = max(1, -(-values.count() * min(len(dealt), 2) // (rows * len(dealt))))
    labels = _spread(spark, len(dealt) * slices)
    block_at = {x: i // slices for i, x in enumerate(labels)}
    per, mask = piece // kind.itemsize, _uint(block)
    # for each block, the sites whose last publications before its rounds are the same, and those
    lasts = [[(list(at), np.array([s for s in range(len(sites)) if tuple(int(made[r][s]) for r in own) == at])) for at in sorted({tuple(int(made[r][s]) for r in own) for s in range(len(sites))})] for own in dealt]

    def pack(batches: Iterator[pa.RecordBatch], held_too: bool) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            seq, wire = batch.column("seq").to_numpy(), batch.column("wire").to_numpy().view(np.uint64)
            on = np.stack([batch.column(f"m{w}").to_numpy().view(np.uint64) for w in range(words)])
            part, out = (wire % np.uint64(slices)).astype(np.int64), []
            for b, own in enumerate(dealt):
                sub, held = _bits_at(on, own), np.zeros(len(seq), np.uint64)
                for at, who in lasts[b] if held_too else []:
                    if len(who) == len(sites):
                        held = _bits_at(on, at)
                    elif max(at) >= 0:
                        here = np.flatnonzero(np.isin(seq, who))
                        held[here] = _bits_at(on[:, here], at)
                some = np.flatnonzero(sub | held)
                for s in range(slices):
                    take = some[part[some] == s]
                    if len(take):
                        out.append((labels[b * slices + s], seq[take].astype(np.uint32).tobytes() if len(sites) > 256 else seq[take].astype(np.uint8).tobytes(), wire[take].astype(wide).tobytes(), sub[take].astype(mask).tobytes(), held[take].astype(mask).tobytes() if held_too else b""))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int32(), *[pa.binary()] * 4), strict=True)], ["key", "seq", "wire", "sub", "held"])

    def unpack(rows: pa.Table) -> tuple[np.ndarray, ...]:
        kinds = (np.uint32 if len(sites) > 256 else np.uint8, wide, mask, mask)
        seq, wire, sub, held = (np.frombuffer(b"".join(rows.column(c).to_pylist()), t) for c, t in zip(("seq", "wire", "sub", "held"), kinds, strict=True))
        return seq.astype(np.int64), wire, sub, held

    def build(key, table):
        own, out = dealt[block_at[key[0].as_py()]], []
        seq, wire, sub, _ = unpack(table)
        order = np.argsort(seq, kind="stable")
        seq, wire, sub = seq[order], wire[order], sub[order]
        masters = [np.zeros(big, bool) for _ in own]
        held = [np.zeros((groups, small), kind) for _ in own]
        for a in range(0, len(seq), CHUNK):
            raw, part, numbers = index_array(wire[a : a + CHUNK], k), sub[a : a + CHUNK], seq[a : a + CHUNK]
            ends = np.r_[np.flatnonzero(np.diff(numbers)) + 1, len(numbers)]
            low = raw % np.uint64(small)
            raw %= np.uint64(big)
            for j in range(len(own)):
                on = np.flatnonzero(part & mask.type(1 << j))
                for i in range(k):
                    masters[j][raw[i, on]] = True
                begin = 0
                for end, stop in zip(ends, np.searchsorted(on, ends), strict=True):
                    s = int(numbers[min(int(end), len(numbers)) - 1])
                    row = held[j][s >> 6]
                    for i in range(k):
                        row[low[i, on[begin:stop]]] |= kind.type(1 << (s & 63))
                    begin = stop
        for j, r in enumerate(own):
            bits = np.packbits(masters[j], bitorder="little")
            out += [(0, r, 0, p, bits[p * piece : (p + 1) * piece].tobytes()) for p in range(-(-len(bits) // piece))]
            out += [(1, r, g, p, held[j][g, p * per : (p + 1) * per].tobytes()) for g in range(groups) for p in range(-(-small // per))]
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (*[pa.int32()] * 4, pa.binary()), strict=True)], ["kind", "at", "grp", "piece", "data"])

    def meet(key, table):
        which, g, p = (x.as_py() for x in key)
        single, have = np.uint8 if which == 0 else kind, {}
        for r, data in zip(table.column("at").to_pylist(), table.column("data"), strict=True):
            new = np.frombuffer(data.as_buffer(), single)
            have[r] = have[r] | new if r in have else new
        out = []
        for at in rounds:
            parts = [have[q] for q in rounds if since[at] <= q < at and q in have] if which == 0 else []
            if which == 1:
                for q in np.unique(made[at][made[at] >= 0]):
                    own = sum(1 << (s & 63) for s in np.flatnonzero(made[at] == q).tolist() if s >> 6 == g)
                    parts.append(have[int(q)] & kind.type(own))
            if parts:
                out.append((which, at, g, p, np.bitwise_or.reduce(parts).tobytes()))
        return pa.Table.from_arrays([pa.array([x[c] for x in out], t) for c, t in enumerate((*[pa.int32()] * 4, pa.binary()))], ["kind", "at", "grp", "piece", "data"])

    def count(key, left, right):
        own = dealt[block_at[(left if len(left) else right).column("key")[0].as_py()]]
        primary, held_by = {r: np.zeros(-(-big // 8), np.uint8) for r in own}, {r: np.zeros((groups, small), kind) for r in own}
        for which, at, g, p, data in zip(*(right.column(c).to_pylist() for c in ("kind", "at", "grp", "piece", "data")), strict=True):
            if which == 0:
                primary[at][p * piece : p * piece + len(data)] = np.frombuffer(data, np.uint8)
            else:
                new = np.frombuffer(data, kind)
                held_by[at][g, p * per : p * per + len(new)] = new
        seq, wire, sub, held = unpack(left)
        order = np.argsort(wire, kind="stable")
        seq, wire, sub, held = seq[order], wire[order], sub[order], held[order]
        edges = np.r_[0, np.flatnonzero(np.diff(wire)) + 1] if len(wire) else np.zeros(0, np.int64)
        totals, a = {r: np.zeros(5, np.int64) for r in own}, 0
        while a < len(wire):
            n = np.searchsorted(edges, a + CHUNK)  # a value's rows stay together
            end = int(edges[n]) if n < len(edges) else len(wire)
            raw = index_array(wire[a:end], k)
            low = raw % np.uint64(small)
            raw %= np.uint64(big)
            number, subs, helds = seq[a:end], sub[a:end], held[a:end]
            new = np.r_[True, wire[a + 1 : end] != wire[a : end - 1], True]
            shared = np.flatnonzero(~(new[:-1] & new[1:]))  # a value of one site alone is no true match
            starts = np.flatnonzero(new[:-1][shared])
            entry = np.cumsum(new[:-1][shared]) - 1
            bit, grp = np.left_shift(np.uint64(1), (number & 63).astype(np.uint64)).astype(kind), number >> 6
            mine = [np.where(grp == g, bit, kind.type(0)) for g in range(groups)]
            for j, r in enumerate(own):
                one = mask.type(1 << j)
                on = np.flatnonzero(subs & one)
                alive = on
                for i in range(k):
                    x = raw[i, alive]
                    alive = alive[(primary[r][x >> np.uint64(3)] >> (x & np.uint64(7)).astype(np.uint8)) & 1 == 1]
                told = true = both = 0
                published, passed = subs[shared] & one != 0, np.isin(shared, alive, assume_unique=True, kind="sort") if len(shared) else shared
                for g in range(groups):
                    met = ~mine[g][alive]
                    for i in range(k):
                        met &= held_by[r][g, low[i, alive]]
                    told += int(np.bitwise_count(met).sum(dtype=np.int64))
                    if len(shared):
                        own_bits = mine[g][shared]
                        truth = np.bitwise_or.reduceat(np.where(helds[shared] & one, own_bits, kind.type(0)), starts)[entry]
                        true += int(np.bitwise_count(truth[published] & ~own_bits[published]).sum(dtype=np.int64))
                        both += int(np.bitwise_count(truth[passed] & met[np.searchsorted(alive, shared[passed])]).sum(dtype=np.int64))
                totals[r] += (len(on), len(alive), told, told - both, true - both)
            a = end
        return pa.Table.from_arrays([pa.array([r + base for r in own], pa.int32()), *(pa.array([int(totals[r][c]) for r in own], pa.int64()) for c in range(5))], list(names))

    packed = lambda too: values.mapInArrow(lambda batches: pack(batches, too), PACKED).repartition(len(labels), "key")
    pieces = stages.write(packed(False).groupBy("key").applyInArrow(build, PIECES), "pieces")
    tables = stages.write(pieces.groupBy("kind", "grp", "piece").applyInArrow(meet, PIECES), "tables")
    stages.drop("pieces")
    block_of = F.array(*(F.lit(i // block) for i in range(len(rounds))))[(F.array_position(F.array(*(F.lit(r) for r in rounds)), F.col("at")) - 1).cast("int")]
    keys = F.array(*(F.array(*(F.lit(x) for x in labels[i : i + slices])) for i in range(0, len(labels), slices)))
    sent = tables.withColumn("key", F.explode(keys[block_of])).repartition(len(labels), "key")
    counted = packed(True).groupBy("key").cogroup(sent.groupBy("key")).applyInArrow(count, schema)
    return counted.groupBy("round").agg(*(F.sum(c).alias(c) for c in COUNTS))
