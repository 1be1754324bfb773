"""Operators in the forms that hold at size, against the plain ones on small rows."""

import random

import pytest
from pyspark.sql import functions as F

from setmatch.functions import sizing as Z
from setmatch.functions.hashing import index_array, raw_indices
from setmatch.operators import aging, bloom, exact, filters, round_blocks, sliced_counts


def test_index_array(spark):
    import numpy as np

    rows = spark.range(50).select((F.col("id") * 81_234_567).alias("w")).select("w", raw_indices(F.col("w"), 12).alias("i")).collect()
    assert index_array(np.array([r.w for r in rows]), 12).T.tolist() == [r.i for r in rows]


@pytest.mark.parametrize("sites", [5, 70, 300])
@pytest.mark.parametrize("policy", [aging.Policy("timer", 2), aging.Policy("never"), aging.Policy()])
def test_rounds_in_blocks(spark, sites, policy):
    """Rounds that sites skip, rounds without anything, values published again, spans that repeat and overlap."""
    rng = random.Random(sites)
    spans = [(f"s{rng.randrange(sites):03}", rng.randrange(150), r, r + rng.choice((0, 0, 3))) for r in (*range(3, 12), 75, 76, 80) for _ in range(60)]
    spans += spans[:20]
    rows = sorted({(r, s, w) for s, w, a, b in spans for r in range(a, b + 1)})
    subs = spark.createDataFrame(rows, "round int, site string, wire bigint")
    n = -(-len(rows) // len({r[:2] for r in rows}))
    found, met = aging.match_rounds(subs, Z.FilterSpec(n_hat=n, sites=len({r[1] for r in rows})), policy)
    found, met = set(map(tuple, found.collect())), met.collect()
    true = set(map(tuple, aging.true_rounds(subs, policy).collect()))
    want = {r: (sum(x[0] == r for x in rows), sum(x["round"] == r for x in met), *(sum(x[0] == r for x in y) for y in (found, found - true, true - found))) for r in {x[0] for x in rows}}
    assert sum(v[2] for v in want.values()) and sum(v[3] for v in want.values())
    got = round_blocks.measures(spark.createDataFrame(spans, "site string, wire bigint, first int, last int"), policy, rows=200, block=3, piece=64)
    assert {r[0]: tuple(r)[1:] for r in got.select("round", *round_blocks.COUNTS).collect()} == want


def test_rounds_in_wide_blocks(spark):
    """A task holds more rounds than a byte has bits, over the end of a word, and each task's work is a partition of its own."""
    rng = random.Random(5)
    spans = spark.createDataFrame([(f"s{rng.randrange(4)}", rng.randrange(300), r, r + 11) for r in (*range(50, 80), 95) for _ in range(12)], "site string, wire bigint, first int, last int")
    rows = lambda **to: sorted(map(tuple, round_blocks.measures(spans, aging.Policy("timer", 3), piece=64, **to).collect()))
    want = rows(block=4)
    assert len(want) == 53 and sum(r[4] for r in want) and rows(block=24) == want and rows(block=60, rows=100) == want
    labels = round_blocks._spread(spark, 11)
    dealt = spark.createDataFrame([(x,) for x in labels], "key int").repartition(11, "key").select(F.spark_partition_id().alias("p"))
    assert len(set(labels)) == dealt.distinct().count() == 11


def test_dense_is_one_sort(spark):
    """All words of a filter of 2**24 bits with every second word set: words are not looked up one by one in a list of words."""
    n = 1 << 18
    words = spark.range(0, n, 2).select(F.lit("a").alias("site"), F.col("id").cast("int").alias("word"), (F.col("id") + 1).alias("bits"))
    got = filters.dense(words, 64 * n, "site").first()
    assert got.site == "a" and got.words[::2] == [w + 1 for w in range(0, n, 2)] and not any(got.words[1::2]) and len(got.words) == n


@pytest.mark.parametrize("sites", [3, 8, 130])
def test_holders_are_counted_on_slices(spark, sites):
    """Counts by hand; blocks of 8 sites and of all, values in several slices, sizes that are no whole bytes."""
    import hashlib

    rng = random.Random(sites)
    rows = sorted({(s, rng.randrange(400)) for s in range(sites) for _ in range(12)})
    values = spark.createDataFrame(rows, "seq int, wire bigint")
    asked = values.select("wire").distinct()
    bits = lambda w, m, k: {int(hashlib.sha256(f"{w}{':1' if i > 5 else ''}".encode()).hexdigest()[10 * (i % 6) :][:10], 16) % m for i in range(k)}
    for k, sizes in ((6, [101]), (7, [68, 101, 203])):
        held = [[set().union(*(bits(w, m, k) for s, w in rows if s == own)) for own in range(sites)] for m in sizes]
        want = {w: [sum(bits(w, m, k) <= h for h in have) for m, have in zip(sizes, held, strict=True)] for _, w in rows}
        for small in ({"rows": 50, "table_bytes": 1}, {}):
            got = sliced_counts.holders(values, asked, sites, sizes[:1], k, each=True, **small)
            assert {r.wire: r.n for r in got.collect()} == {w: n[0] for w, n in want.items()}
            got = sliced_counts.holders(values, asked, sites, sizes, k, **small)
            assert {r["size"]: r.n for r in got.collect()} == {t: sum(n[t] for n in want.values()) for t in range(len(sizes))}


@pytest.mark.parametrize("m", [1 << 12, 1 << 44])
def test_sparse_pairs_past_forty_bits(spark, m):
    """Common bits by hand, with 70 sites; filters past 2**37 bits take indices of 60 bits."""
    import hashlib

    assert Z.unconfusable_bits(1_500_000, 6) == 1 << 44
    rng, each = random.Random(5), (6, 10) if m <= 1 << 37 else (4, 15)
    rows = sorted({(f"s{s:02}", rng.randrange(500)) for s in range(70) for _ in range(9)})
    bits = lambda w: {int(hashlib.sha256(f"{w}{f':{i // each[0]}' if i >= each[0] else ''}".encode()).hexdigest()[each[1] * (i % each[0]) :][: each[1]], 16) % m for i in range(6)}
    held = {s: set().union(*(bits(w) for t, w in rows if t == s)) for s, _ in rows}
    want = {(a, b): n for a in held for b in held if a < b and (n := len(held[a] & held[b]))}
    got = bloom.pure_compare_sparse(spark.createDataFrame(rows, "site string, wire bigint"), m, Z.FilterSpec(sites=70))
    assert {(r.a, r.b): r.common_bits for r in got.collect()} == want and want


def test_pairs_in_order(spark):
    """The same as all against all; and of 60,000 rows, whose pairs are 1.8e9, in seconds."""
    rows = sorted({(f"s{i % 7}", str(i * i % 97)) for i in range(400)} | {("s1", ""), ("s2", ""), ("s3", "9"), ("s3", "99")})
    members = spark.createDataFrame(rows, "site string, item string")
    assert sorted(map(tuple, exact.ordered_pairs(members).collect())) == sorted(map(tuple, exact.brute_force(members).collect()))
    many = spark.range(60_000).select(F.concat(F.lit("s"), (F.col("id") % 3).cast("string")).alias("site"), F.floor(F.col("id") / 3).cast("string").alias("item"))
    assert exact.ordered_pairs(many).count() == 60_000
