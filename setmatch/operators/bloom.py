"""Bloom methods: filters against filters, hybrid, two-stage compare, one-sided subscriptions and predicates.

The probe asks all filters at once in their sliced form. Where the slices are few enough they are broadcast and an item
meets them by ``k`` joins in one stage that drop it at its first bit nobody has set; beyond that the indices are
shuffled once and the masks meet in an aggregation. Both give the same rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import HEX, WIDE, bit_of, raw_indices, reduce_index, single_stage_indices
from ..functions.sizing import FilterSpec
from .filters import build_filters, contains, dense, exploded_bits, slices
from .watchset import arrival

BROADCAST_BYTES = 64 << 20  # what may be broadcast at once: slices, master bits or a whole filter
ROW_BYTES = 64  # of a broadcast row of two or three longs, its place in the hash relation included
BROADCAST_ROWS = BROADCAST_BYTES // ROW_BYTES


def pure_compare(filters: DataFrame, k: int) -> DataFrame:
    """``a, b, common_bits, suspect`` for all pairs of sites; only pairs are known, never items.

    A word's row holds that word of every site, as many as there are sites; pairs are formed and summed inside it, so one
    shuffle carries words and the next sums.
    """
    lists = filters.groupBy("word").agg(F.sort_array(F.collect_list(F.struct("site", "bits"))).alias("held")).filter(F.size("held") > 1)
    each = lists.select("held", F.posexplode("held").alias("i", "x")).select("x", F.explode(F.slice("held", F.col("i") + 2, F.size("held"))).alias("y"))
    both = each.groupBy(F.col("x.site").alias("a"), F.col("y.site").alias("b")).agg(F.sum(F.bit_count(F.col("x.bits").bitwiseAND(F.col("y.bits")))).cast("bigint").alias("common_bits"))
    return both.withColumn("suspect", F.col("common_bits") >= k)


def pure_compare_sparse(wires: DataFrame, m: int, spec: FilterSpec) -> DataFrame:
    """The pairs of :func:`pure_compare` that have common bits, from set bits: for filters so large that most words hold one.

    One shuffle carries each bit with its sites as bits of a mask; pairs are formed inside a bit's row.
    """
    numbers = arrival(wires)
    groups = range(-(-max(1, spec.sites) // 64))
    items = wires.join(F.broadcast(numbers), "site").select(F.col("seq").cast("int").alias("seq"), "wire")
    bits = items.select("seq", F.explode(raw_indices(F.col("wire"), spec.k, WIDE if m > 1 << 37 else HEX)).alias("x")).select("seq", reduce_index(F.col("x"), m).alias("bit"))
    masks = [F.bit_or(F.when(F.floor(F.col("seq") / 64) == g, bit_of(F.col("seq"))).otherwise(F.lit(0).cast("bigint"))).alias(f"m{g}") for g in groups]
    held = bits.groupBy("bit").agg(*masks).filter(sum((F.bit_count(f"m{g}") for g in groups), F.lit(0)) > 1)
    sites_of = lambda g: F.filter(F.sequence(F.lit(64 * g), F.lit(64 * g + 63)), lambda b: F.call_function("getbit", F.col(f"m{g}"), F.pmod(b, F.lit(64)).cast("int")) == 1)
    lists = held.select(F.flatten(F.array(*map(sites_of, groups))).alias("held"))
    each = lists.select("held", F.posexplode("held").alias("i", "x")).select("x", F.explode(F.slice("held", F.col("i") + 2, F.size("held"))).alias("y"))
    met = each.groupBy("x", "y").agg(F.count(F.lit(1)).alias("common_bits"))
    names = [F.broadcast(numbers.select(F.col("site").alias(c), F.col("seq").cast("int").alias(n))) for c, n in (("a", "x"), ("b", "y"))]
    return met.join(names[0], "x").join(names[1], "y").select("a", "b", "common_bits", (F.col("common_bits") >= spec.k).alias("suspect"))


def probe(items: DataFrame, table: DataFrame, m: int, spec: FilterSpec, sites: int, strategy: str = "auto") -> DataFrame:
    """Input columns with ``grp, mask``: the sites whose filters hold all of an item's bits. ``items`` has ``wire``."""
    groups = -(-sites // 64)
    if strategy == "auto":
        strategy = "broadcast" if m * groups <= BROADCAST_ROWS else "shuffle"  # the same broadcast serves all k joins
    if strategy == "broadcast":
        # The sequence keeps the digest from being computed again for every index it is cut into.
        out = items.withColumn("idx", F.explode(F.array(raw_indices(F.col("wire"), spec.k))))
        for i in range(spec.k):
            own = table.select(F.col("bit").alias(f"bit{i}"), F.col("grp").alias("grp" if i == 0 else f"grp{i}"), F.col("mask").alias("new"))
            on = reduce_index(F.col("idx")[i], m) == F.col(f"bit{i}")
            if i:
                on = on & (F.col("grp") == F.col(f"grp{i}"))
            out = out.join(F.broadcast(own), on).withColumn("mask", F.col("new") if i == 0 else F.col("mask").bitwiseAND(F.col("new"))).drop("new", f"bit{i}", f"grp{i}" if i else f"bit{i}").filter("mask <> 0")
        return out.drop("idx")
    bits = exploded_bits(items, m, spec)
    met = bits.join(table, "bit").groupBy(*items.columns, "grp").agg(F.bit_and("mask").alias("mask"), F.count(F.lit(1)).alias("rows"))
    return met.filter((F.col("rows") == spec.k) & (F.col("mask") != 0)).drop("rows")


def others(hits: DataFrame, numbers: DataFrame, earlier: bool = False) -> DataFrame:
    """``submitter, wire, other`` from masks; ``hits`` has site, seq, wire, grp, mask. With ``earlier`` only sites before the submitter."""
    spread = hits.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(63)))).filter(F.call_function("getbit", F.col("mask"), F.col("b")) == 1).withColumn("no", F.col("grp").cast("bigint") * 64 + F.col("b"))
    spread = spread.filter(F.col("no") < F.col("seq") if earlier else F.col("no") != F.col("seq"))
    names = numbers.select(F.col("site").alias("other"), F.col("seq").alias("no"))
    return spread.join(F.broadcast(names), "no").select(F.col("site").alias("submitter"), "wire", "other")


def hybrid_match(wires: DataFrame, spec: FilterSpec, earlier: bool = False, strategy: str = "auto") -> DataFrame:
    """Submitted wires against the other sites' filters of ``spec.site_bits`` bits."""
    numbers = arrival(wires)
    table = slices(wires, numbers, spec.site_bits, spec)
    hits = probe(wires.join(F.broadcast(numbers), "site"), table, spec.site_bits, spec, spec.sites, strategy)
    return others(hits, numbers, earlier)


def hybrid_dense(wires: DataFrame, spec: FilterSpec) -> DataFrame:
    """The same by whole filters as values: one array a site, every item against every site; for few small filters."""
    if spec.sites * spec.site_bits // 8 > BROADCAST_BYTES:
        return hybrid_match(wires, spec)
    words = dense(build_filters(wires, spec.site_bits, spec), spec.site_bits, "site").withColumnRenamed("site", "other")
    items = wires.withColumn("idx", F.transform(raw_indices(F.col("wire"), spec.k), lambda i: reduce_index(i, spec.site_bits)))
    met = items.join(F.broadcast(words), F.col("site") != F.col("other")).filter(contains(F.col("words"), F.col("idx")))
    return met.select(F.col("site").alias("submitter"), "wire", "other")


def absorb(filters: DataFrame, wires: DataFrame, m: int, spec: FilterSpec) -> DataFrame:
    """The submitters' filters are replaced by those of what they submitted; the wire values can then be dropped."""
    new = build_filters(wires, m, spec)
    return filters.join(new.select("site").distinct(), "site", "left_anti").unionByName(new)


def master_bits(wires: DataFrame, numbers: DataFrame, spec: FilterSpec) -> DataFrame:
    """Set bits of the master with the first site that set them and how many did."""
    return exploded_bits(wires.join(F.broadcast(numbers), "site"), spec.master_bits, spec).groupBy("bit").agg(F.min("seq").alias("first"), F.max("seq").alias("last"))


def survivors(items: DataFrame, master: DataFrame, spec: FilterSpec, mode: str, strategy: str = "auto") -> DataFrame:
    """Items whose k master bits are all set: by anyone (``included``), by an earlier site (``arrival``), by two sites (``shared``)."""
    rule = {"included": F.lit(True), "arrival": F.col("first") < F.col("seq"), "shared": F.col("first") < F.col("last")}[mode]
    if mode == "shared":
        master, rule = master.filter(rule), F.lit(True)
    if strategy == "auto":
        strategy = "broadcast" if spec.master_bits <= BROADCAST_ROWS else "shuffle"
    if strategy == "shuffle":
        met = exploded_bits(items, spec.master_bits, spec).join(master, "bit").filter(rule)
        return met.groupBy(*items.columns).agg(F.count(F.lit(1)).alias("rows")).filter(F.col("rows") == spec.k).drop("rows")
    out = items.withColumn("idx", F.explode(F.array(raw_indices(F.col("wire"), spec.k))))
    bits = master.select("bit", "first", "last")
    for i in range(spec.k):
        own = bits.select(F.col("bit").alias(f"bit{i}"), "first")
        out = out.join(F.broadcast(own), reduce_index(F.col("idx")[i], spec.master_bits) == F.col(f"bit{i}")).filter(rule).drop("first", f"bit{i}")
    return out.drop("idx")


def two_stage_match(wires: DataFrame, spec: FilterSpec, mode: str = "shared", strategy: str = "auto") -> DataFrame:
    """Master first, then the site filters at the low bits of the same indices. ``mode``: see :func:`survivors`."""
    numbers = arrival(wires)
    items = wires.join(F.broadcast(numbers), "site")
    left = survivors(items, master_bits(wires, numbers, spec), spec, mode, strategy)
    hits = probe(left, slices(wires, numbers, spec.site_bits, spec), spec.site_bits, spec, spec.sites, strategy)
    return others(hits, numbers, earlier=mode == "arrival")


def subscribe(published: DataFrame, subscribed: DataFrame, spec: FilterSpec) -> DataFrame:
    """One-sided: (subscriber, wire) for published wires found in subscribers' filters; both have site and wire."""
    numbers = arrival(subscribed)
    sites = numbers.count()
    hits = probe(published.select("wire").distinct(), slices(subscribed, numbers, spec.site_bits, spec), spec.site_bits, spec, sites)
    spread = hits.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(63)))).filter(F.call_function("getbit", F.col("mask"), F.col("b")) == 1).withColumn("seq", F.col("grp").cast("bigint") * 64 + F.col("b"))
    return spread.join(F.broadcast(numbers), "seq").select(F.col("site").alias("subscriber"), "wire")


def route(items: DataFrame, wire: Column, wanted: DataFrame, m: int, spec: FilterSpec, equal: bool = True) -> DataFrame:
    """Rows whose ``wire`` probably is in the filter of ``wanted`` (equal), or surely is not.

    A filter of up to ``BROADCAST_BYTES`` goes to every task as one value; a larger one is met by its bits.
    """
    own = wanted.select("wire").distinct().withColumn("site", F.lit("s"))
    if m // 8 <= BROADCAST_BYTES:
        words = dense(build_filters(own, m, spec), m, "site").select("words")
        met = F.coalesce(contains(F.col("words"), F.transform(raw_indices(wire, spec.k), lambda i: reduce_index(i, m))), F.lit(False))
        return items.join(F.broadcast(words), F.lit(True), "left").filter(met if equal else ~met).drop("words")  # one row: the filter
    asked = items.select(wire.alias("wire")).distinct()
    bits = exploded_bits(own.select("wire"), m, spec).select("bit").distinct()
    met = exploded_bits(asked, m, spec).join(bits, "bit").groupBy(F.col("wire").alias("met_wire")).agg(F.count(F.lit(1)).alias("rows")).filter(F.col("rows") == spec.k).select("met_wire")
    return items.join(met, wire == met["met_wire"], "left_semi" if equal else "left_anti")


def alive(items: DataFrame, table: DataFrame, m: int, spec: FilterSpec, sites: int) -> DataFrame:
    """``grp, mask, n``: how often a test of a bit was still due for the sites of a mask, stopping at an item's first zero bit.

    ``items`` has seq and wire, ``table`` is sliced. All sites but the item's own are due at the first bit; at each later one
    those whose bits before it are all set. Equal masks are counted together, so no row is made for a pair of site and item.
    """
    groups = items.sparkSession.range(-(-sites // 64)).select(F.col("id").cast("int").alias("grp"))
    every = F.when(F.col("grp") < sites // 64, F.lit(-1).cast("bigint")).otherwise(F.lit((1 << sites % 64) - 1).cast("bigint"))
    due = items.withColumn("i", F.explode(F.arrays_zip(F.sequence(F.lit(0), F.lit(spec.k - 1)).alias("pos"), raw_indices(F.col("wire"), spec.k).alias("raw"))))
    due = due.select("seq", "wire", F.col("i.pos").alias("pos"), reduce_index(F.col("i.raw"), m).alias("bit")).join(F.broadcast(groups), F.lit(True))  # a group is 64 sites
    met = due.join(table, ["bit", "grp"], "left").groupBy("seq", "wire", "grp").agg(F.map_from_entries(F.collect_list(F.struct("pos", F.coalesce("mask", F.lit(0).cast("bigint"))))).alias("masks"))
    own = F.when(F.floor(F.col("seq") / 64) == F.col("grp"), bit_of(F.col("seq"))).otherwise(F.lit(0).cast("bigint"))
    begin = every.bitwiseAND(F.bitwise_not(own))
    steps = [begin]
    for i in range(spec.k - 1):
        steps.append(steps[-1].bitwiseAND(F.element_at("masks", F.lit(i))))
    return met.select("grp", F.explode(F.array(*steps)).alias("mask")).filter("mask <> 0").groupBy("grp", "mask").agg(F.count(F.lit(1)).alias("n"))


def bit_tests(items: DataFrame, table: DataFrame, numbers: DataFrame, m: int, spec: FilterSpec) -> DataFrame:
    """``other, tests``: bit tests of every item against every other site's filter, with early stop."""
    due = alive(items, table, m, spec, spec.sites).withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(63)))).filter(F.call_function("getbit", F.col("mask"), F.col("b")) == 1)
    by = due.groupBy((F.col("grp").cast("bigint") * 64 + F.col("b")).alias("seq")).agg(F.sum("n").alias("tests"))
    return by.join(F.broadcast(numbers), "seq").select(F.col("site").alias("other"), "tests")


def master_tests(items: DataFrame, master: DataFrame, spec: FilterSpec) -> DataFrame:
    """``tests, without_stop``: bit tests of every item against the master, stopping at the first zero bit."""
    due = items.select("site", "wire", F.posexplode(raw_indices(F.col("wire"), spec.k)).alias("pos", "raw")).withColumn("bit", reduce_index(F.col("raw"), spec.master_bits))
    met = due.join(master.select("bit", F.lit(1).alias("one")), "bit", "left")
    per = met.groupBy("site", "wire").agg(F.coalesce(F.min(F.when(F.col("one").isNull(), F.col("pos") + 1)), F.lit(spec.k)).alias("tests"))
    return per.agg(F.sum("tests").cast("bigint").alias("tests"), (spec.k * F.count(F.lit(1))).alias("without_stop"))


def single_stage_match(members: DataFrame, spec: FilterSpec) -> DataFrame:
    """Sites send long hashes of the items, which are the indices already: ``submitter, item, other``; no 32-bit value collides."""
    numbers = arrival(members)
    bits = members.withColumn("bit", F.explode(single_stage_indices(F.col("item"), spec.k, spec.key))).withColumn("bit", reduce_index(F.col("bit"), spec.site_bits)).join(F.broadcast(numbers), "site")
    table = bits.groupBy("bit", F.floor(F.col("seq") / 64).cast("int").alias("grp")).agg(F.bit_or(bit_of(F.col("seq"))).alias("mask"))
    met = bits.join(table, "bit").groupBy("site", "seq", "item", "grp").agg(F.bit_and("mask").alias("mask"), F.count(F.lit(1)).alias("rows"))
    hits = met.filter((F.col("rows") == spec.k) & (F.col("mask") != 0)).select("site", "seq", F.col("item").alias("wire"), "grp", "mask")
    return others(hits, numbers).select("submitter", F.col("wire").alias("item"), "other")


def shard_of(wire: Column, shards: int) -> Column:
    """The broker that handles a wire value: its suffix."""
    return reduce_index(wire, shards)


def sharded_two_stage(wires: DataFrame, spec: FilterSpec, shards: int) -> DataFrame:
    """Each broker holds 1/shards of all values in filters 1/shards as large; one plan, keys lead with the shard.

    Site numbers travel in place of names; an item's indices are those of both levels, as the site's is the master's
    reduced; what fails the master is out before the sites' filters are met.
    """
    numbers = arrival(wires)
    items = wires.join(F.broadcast(numbers), "site").select(F.col("seq").cast("int").alias("seq"), "wire", shard_of(F.col("wire"), shards).cast("int").alias("shard"))
    m, big = spec.site_bits // shards, spec.master_bits // shards
    own = exploded_bits(items, big, spec)
    held = own.groupBy("shard", "bit", F.floor(F.col("seq") / 64).cast("int").alias("grp")).agg(F.bit_or(bit_of(F.col("seq"))).alias("mask"))
    master = held.groupBy("shard", "bit").agg(F.sum(F.bit_count("mask")).alias("n")).filter("n > 1").select("shard", "bit")
    table = held.groupBy("shard", reduce_index(F.col("bit"), m).alias("bit"), "grp").agg(F.bit_or("mask").alias("mask"))
    left = own.join(master, ["shard", "bit"]).groupBy("seq", "shard", "wire").agg(F.collect_list("bit").alias("bits")).filter(F.size("bits") == spec.k)
    met = left.select("seq", "shard", "wire", F.explode("bits").alias("big")).withColumn("bit", reduce_index(F.col("big"), m)).join(table, ["shard", "bit"])
    hits = met.groupBy("seq", "wire", "grp").agg(F.bit_and("mask").alias("mask"), F.count(F.lit(1)).alias("rows")).filter((F.col("rows") == spec.k) & (F.col("mask") != 0)).drop("rows")
    return others(hits.join(F.broadcast(numbers.select("site", F.col("seq").cast("int").alias("seq"))), "seq"), numbers)
