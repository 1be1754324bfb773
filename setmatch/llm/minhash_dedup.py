"""MinHash near-dedup with a multi-index Hamming join.

A set of word shingles gets ``chunks * rows`` minhash symbols of ``bits`` bits. The distance of two signatures is the
number of symbols that differ. With each chunk allowed one error, the pigeonhole principle gives every pair at a
distance below ``2 * chunks`` a chunk with at most one differing symbol; the join enumerates those errors by indexing
each chunk once for every symbol left out. Most pairs beyond that distance meet too: a link of similarity 0.8 is
missed with probability (P[at least two of ``rows`` symbols differ]) ** chunks, about 1e-6 for 13 chunks of 6.

Sets that are equal are joined first, by two 64-bit hashes of the whole set, and only one document of each goes on.
Within an index entry nobody is paired with everybody: each round links the members to a pivot and checks those links
on the full sets. The first pivot is the member that shares most entries with most others, later ones change from
entry to entry and only meet members of other components. What the rounds leave apart is then joined across components
by the rarest shingles of the full sets: of two sets that link, the smaller shares one of its rarest ninth (at 0.8) with
the rarest fifth of the larger. In a large group of near copies what all have in common is not rare there, so only
members that share their changes meet. No link between different texts that share an entry is lost, and links that
connect nothing new are not made. A check of four bits from each symbol and from ``extra`` more is compared inside that
join, so that pairs too far apart are never rows; the others are compared by their full sets.

Defined cases: null or empty text, or only white space: no shingles, linked with nothing; fewer words than a shingle
has: the whole sequence is the one shingle; ``doc_id`` names a document, rows that repeat an id count as one node and
an id is linked if any of its rows is (null ids are kept as rows of their own with a null component); an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import secrets
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import K1, SecretHashes, Stages, WordHashes, bytes_of, pair_hash, tidy
from .components import components
from .pieces import slices_of


@dataclass(frozen=True)
class NearSpec:
    shingle: int = 5
    percent: int = 80  # 100 * intersection >= percent * union
    chunks: int = 13
    rows: int = 6
    bits: int = 16
    rounds: int = 2  # rounds of pivots before the rest is paired across components
    extra: int = 50  # symbols beside the chunks, for the check of candidates alone
    planes: int = 4  # low bits of every symbol that the check compares
    reach: int = 48  # candidates whose check differs in more symbols are no links: probability 2e-7 at similarity 0.8
    frequent: int = 50_000  # most frequent shingles that go last in prefixes; it moves the work, never the result
    broadcast_ids: int = 2_000_000  # ids that may be broadcast; beyond that a shuffled join

    @property
    def symbols(self) -> int:
        return self.chunks * self.rows

    @property
    def check(self) -> list[str]:
        """Columns of 64 bits each: the symbols' bits, plane by plane."""
        return [f"q{k}" for k in range(self.planes * -(-(self.symbols + self.extra) // 64))]


def shingle_set(data: bytes, size: int, hashes: WordHashes, by: np.uint64 = K1) -> np.ndarray:
    """Sorted distinct 64-bit shingle hashes of the text with A-Z lower-cased; keyed ones where ``hashes`` and ``by`` are."""
    words = data.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    h = hashes.array(words)
    size = min(size, len(h))
    out = h[: len(h) - size + 1]
    for k in range(1, size):
        out = pair_hash(out, h[k : len(h) - size + 1 + k], by)
    return np.unique(out)


def multipliers(spec: NearSpec) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.Generator(np.random.PCG64(20_240_613))
    n = spec.symbols + spec.extra
    return (rng.integers(0, 2**63, n, np.uint64) << np.uint64(1) | np.uint64(1)), rng.integers(0, 2**63, n, np.uint64)


def check_words(least: np.ndarray, spec: NearSpec) -> np.ndarray:
    """The check of each row of symbols, as 64-bit words: the words of the lowest plane first."""
    room = np.zeros((len(least), -(-least.shape[1] // 64) * 64), np.uint64)
    room[:, : least.shape[1]] = least
    bits = [np.packbits((room >> np.uint64(k) & np.uint64(1)).astype(np.uint8), axis=1) for k in range(spec.planes)]
    return np.ascontiguousarray(np.concatenate(bits, 1)).view("<i8")


def alike(a: str, b: str, spec: NearSpec) -> Column:
    """Whether the checks of two sides, columns that begin with ``a`` and ``b``, differ in no more than ``reach`` symbols and the sizes allow the similarity."""
    wide, differ = len(spec.check) // spec.planes, F.lit(0)
    for w in range(wide):
        any_plane = F.lit(0).cast("long")
        for name in spec.check[w::wide]:
            any_plane = any_plane.bitwiseOR(F.col(a + name).bitwiseXOR(F.col(b + name)))
        differ += F.bit_count(any_plane)
    sizes = 100 * F.least(a + "n", b + "n") >= spec.percent * F.greatest(a + "n", b + "n")
    return sizes & (differ <= spec.reach)


def emit_signatures(spec: NearSpec):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, (mul, add) = WordHashes(), multipliers(spec)
        keep = np.uint64((1 << spec.bits) - 1)
        for batch in batches:
            n, k1, k2, sigs = [], [], [], []
            checks = np.zeros((len(batch), len(spec.check)), np.int64)
            for i, data in enumerate(batch.column(1).to_pylist()):
                own = shingle_set(data, spec.shingle, hashes)
                n.append(len(own))
                raw = own.tobytes()
                k1.append(xxhash.xxh3_64_intdigest(raw, 1) - (1 << 63))
                k2.append(xxhash.xxh3_64_intdigest(raw, 2) - (1 << 63))
                if len(own):
                    least = np.full(len(mul), np.uint64(2**64 - 1))
                    for at in range(0, len(own), 2048):
                        part = mul[:, None] * own[None, at : at + 2048]
                        part += add[:, None]
                        np.minimum(least, part.min(1), out=least)
                    least ^= least >> np.uint64(32)
                    sigs.append((least[: spec.symbols] & keep).astype("<u4").tobytes())
                    checks[i] = check_words(least[None], spec)[0]
                else:
                    sigs.append(b"")
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(n, pa.int64()), pa.array(k1, pa.int64()), pa.array(k2, pa.int64()), pa.array(sigs, pa.binary()), *map(pa.array, checks.T.copy())], names=["doc_id", "n", "k1", "k2", "sig", *spec.check])

    return tidy(run)


def emit_keys(spec: NearSpec):
    """For each chunk and each symbol of it left out: the hash of the others."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, len(batch), 2000):
                part = batch.slice(at, 2000)
                if not len(part):
                    continue
                sig = np.frombuffer(b"".join(part.column(1).to_pylist()), "<u4").reshape(len(part), spec.chunks, spec.rows).astype(np.uint64)
                keys = np.empty((len(part), spec.chunks, spec.rows), np.uint64)
                for out in range(spec.rows):
                    h = np.broadcast_to(np.arange(spec.chunks, dtype=np.uint64) * np.uint64(spec.rows) + np.uint64(out + 1), keys.shape[:2])
                    for k in range(spec.rows):
                        if k != out:
                            h = pair_hash(h, sig[:, :, k])
                    keys[:, :, out] = h
                ids = np.repeat(part.column(0).to_numpy(), spec.symbols)
                yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(keys.reshape(-1).view(np.int64))], names=["id", "key"])

    return tidy(run)


def emit_sets(spec: NearSpec, key: bytes):
    """Whole sets for the check of links, under a key drawn for each job, so that no text can be written whose shingles collide."""
    by = np.uint64(int.from_bytes(key[8:], "little") | 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = SecretHashes(key)
        for batch in batches:
            for part in slices_of(batch, 1):
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([shingle_set(x, spec.shingle, hashes, by).tobytes() for x in part.column(1).to_pylist()], pa.binary())], names=["id", "hashes"])

    return tidy(run)


def emit_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Shingles with the number of sets of a batch that hold them."""
    for batch in batches:
        values, counts = np.unique(np.frombuffer(b"".join(batch.column(0).to_pylist()), np.int64), return_counts=True)
        yield pa.RecordBatch.from_arrays([pa.array(values), pa.array(counts, pa.int64())], names=["shingle", "many"])


def emit_prefixes(spec: NearSpec, frequent: Broadcast):
    """The rarest shingles of each set with their places: so many that of every link the larger set has a shared one among them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, place = frequent.value
        for batch in batches:
            ids, shingles, places = [], [], []
            for i, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                own, n = np.frombuffer(raw, np.int64), len(raw) // 8
                rank = np.zeros(n, np.int64)
                if len(known):
                    at = np.minimum(np.searchsorted(known, own), len(known) - 1)
                    rank = np.where(known[at] == own, place[at], 0)
                first = own[np.lexsort((own, rank))][: n + 1 + -spec.percent * n // 100]  # the larger set of a link shares percent of itself
                shingles.append(first)
                ids.append(np.full(len(first), i))
                places.append(np.arange(len(first)))
            if ids:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(ids)), pa.array(np.concatenate(shingles)), pa.array(np.concatenate(places))], names=["id", "shingle", "at"])

    return tidy(run)


def emit_linked(spec: NearSpec):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = []
            for a, b in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                x, y = np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64)
                if len(x) > len(y):
                    x, y = y, x
                both = int((y[np.minimum(np.searchsorted(y, x), len(y) - 1)] == x).sum()) if len(x) else 0
                ok.append(100 * both >= spec.percent * (len(x) + len(y) - both) and both > 0)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["u", "v"]).filter(pa.array(ok, pa.bool_()))

    return tidy(run)


def grown(side: DataFrame) -> DataFrame:
    """A side that grows with the corpus: joined by sorted shuffle at every size, where a large group can be split, and never broadcast."""
    return side.hint("merge")


def near_groups(spark: SparkSession, docs: DataFrame, spec: NearSpec = NearSpec()) -> DataFrame:
    """``doc_id, n_shingles, component_id, kept`` for every row."""
    stages, secret = Stages(spark, "minhash"), secrets.token_bytes(16)
    data = bytes_of(docs)
    sigs = stages.write(data.mapInArrow(emit_signatures(spec), ", ".join(["doc_id long, n long, k1 long, k2 long, sig binary", *(f"{q} long" for q in spec.check)])), "sigs")
    full = sigs.filter("n > 0 and doc_id is not null")
    rep = stages.write(full.groupBy("k1", "k2", "n").agg(F.min("doc_id").alias("rep")), "rep")  # written, so that the join can split a large group
    reps = stages.write(full.join(grown(rep), ["k1", "k2", "n"]).select(F.col("doc_id").alias("id"), "rep", "n", "sig", *spec.check), "reps")
    one = reps.filter("id = rep").dropDuplicates(["id", "n", "sig"]).select("id", "n", "sig", *spec.check)

    keys = stages.write(one.select("id", "sig").mapInArrow(emit_keys(spec), "id long, key long"), "keys")
    shared = stages.write(keys.groupBy("key").agg(F.count(F.lit(1)).alias("size")).filter("size > 1"), "shared")
    multi = stages.write(keys.join(grown(shared), "key"), "multi")
    stages.drop("keys")

    def side(x: str) -> DataFrame:
        return one.select(F.col("id").alias(x), *(F.col(c).alias(x + c) for c in ("n", *spec.check)))

    def near(pairs: DataFrame, name: str) -> DataFrame:
        return stages.write(pairs.join(grown(side("u")), "u").join(grown(side("v")), "v").filter(alike("u", "v", spec)).select("u", "v"), name)

    def sets_of(ids: DataFrame, name: str) -> DataFrame:
        ids = stages.write(ids, f"{name}-ids")
        small = ids.count() <= spec.broadcast_ids
        wanted = ids.withColumnRenamed("id", "doc_id")
        return stages.write(data.join(F.broadcast(wanted) if small else wanted, "doc_id", "left_semi").mapInArrow(emit_sets(spec, secret), "id long, hashes binary"), f"{name}-sets")

    def linked(pairs: DataFrame, name: str, own: DataFrame | None = None) -> DataFrame:
        if own is None:
            own = sets_of(pairs.select(F.explode(F.array("u", "v")).alias("id")).distinct(), name)
        wide = pairs.join(grown(own.select(F.col("id").alias("u"), F.col("hashes").alias("hu"))), "u").join(grown(own.select(F.col("id").alias("v"), F.col("hashes").alias("hv"))), "v")
        out = stages.write(wide.select("u", "v", "hu", "hv").mapInArrow(emit_linked(spec), "u long, v long"), name)
        stages.drop(f"{name}-sets")
        return out

    def stars(told: DataFrame, order: Column, name: str) -> DataFrame:
        """In every entry a pivot (least by ``order``) and the members of other components, each pair once."""
        pivot = stages.write(told.groupBy("key").agg(F.min(F.struct(order.alias("o"), "id", "c")).alias("p")).select("key", F.col("p.id").alias("pivot"), F.col("p.c").alias("pivot_c")), f"{name}-pivots")
        pairs = told.join(grown(pivot), "key").filter(F.col("c") != F.col("pivot_c"))
        return pairs.select(F.least("pivot", "id").alias("u"), F.greatest("pivot", "id").alias("v")).distinct()

    def apart(edges: DataFrame, of: DataFrame, name: str) -> DataFrame:
        """The entries whose members are in several components yet."""
        groups = components(edges, stages, f"{name}-groups")
        told = of.select("key", "id", "weight").join(grown(groups), "id", "left").select("key", "id", "weight", F.coalesce("component", "id").alias("c"))
        split = told.groupBy("key").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).filter("lo < hi").select("key")
        return stages.write(told.join(grown(split), "key"), name)

    weight = multi.groupBy("id").agg(F.sum("size").alias("weight"))  # who shares most entries with most others stands in the middle of a group
    told = stages.write(multi.select("key", "id").join(grown(weight), "id").withColumn("c", F.col("id")), "told-0")
    tried, edges = None, None
    for k in range(spec.rounds):
        pairs = stars(told, -F.col("weight") if k == 0 else F.xxhash64("key", "id", F.lit(k)), f"stars-{k}")
        pairs = near(pairs if tried is None else pairs.join(tried, ["u", "v"], "left_anti"), f"near-{k}")
        found = linked(pairs, f"links-{k}")
        tried = pairs if tried is None else tried.unionByName(pairs)
        edges = found if edges is None else edges.unionByName(found)
        told = apart(edges, told, f"told-{k + 1}")
    left = stages.write(told.groupBy("id").agg(F.min("c").alias("c")), "left")
    own = sets_of(left.select("id"), "left")
    counts = own.select("hashes").mapInArrow(emit_counts, "shingle long, many long").groupBy("shingle").agg(F.sum("many").alias("many")).filter("many > 1")
    often = counts.orderBy(F.desc("many"), "shingle").limit(spec.frequent).toPandas().sort_values("shingle")
    frequent = spark.sparkContext.broadcast((often["shingle"].to_numpy(np.int64), often["many"].to_numpy(np.int64)))
    prefix = stages.write(own.mapInArrow(emit_prefixes(spec, frequent), "id long, shingle long, at long").join(left, "id"), "prefixes")
    first = F.col("at") <= F.col("un") - F.ceil(2 * spec.percent * F.col("un") / F.lit(100 + spec.percent) - F.lit(1e-6))  # the least that a smaller set shares
    a = prefix.select("shingle", "at", F.col("id").alias("u"), F.col("c").alias("cu")).join(side("u"), "u").filter(first).withColumnRenamed("at", "at_u")
    b = prefix.select("shingle", F.col("at").alias("at_v"), F.col("id").alias("v"), F.col("c").alias("cv")).join(side("v"), "v")
    apart_yet = (F.struct("un", "u") < F.struct("vn", "v")) & (F.col("cu") != F.col("cv"))
    # the first shingle in common leaves room behind it for all that a link shares
    room = (100 + spec.percent) * F.least(F.col("un") - F.col("at_u"), F.col("vn") - F.col("at_v")) >= spec.percent * (F.col("un") + F.col("vn"))
    across = a.join(b, "shingle").filter(apart_yet & room & alike("u", "v", spec)).select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()
    more = linked(stages.write(across.join(tried, ["u", "v"], "left_anti"), "across"), "across-links", own)
    # Copies hang on their representative alone, so no star of copies enters the components; written, so that the join can split them.
    own_rep = stages.write(reps.groupBy(F.col("id").alias("doc_id")).agg(F.min("rep").alias("rep"), F.max("rep").alias("last")), "own-rep")
    repeated = reps.join(own_rep.filter("rep <> last").select(F.col("doc_id").alias("id"), F.col("rep").alias("v")), "id").select(F.col("rep").alias("u"), "v")  # ids with several texts
    group = stages.write(components(edges.unionByName(more).unionByName(repeated), stages, "final").select(F.col("id").alias("rep"), "component"), "groups")
    of = own_rep.join(group, "rep", "left").select("doc_id", F.coalesce("component", "rep").alias("component"))
    told = sigs.select("doc_id", F.col("n").alias("n_shingles")).join(of, "doc_id", "left")
    component = F.coalesce("component", "doc_id")
    return stages.last(told.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(component == F.col("doc_id"), F.lit(True)).alias("kept")))
