"""Exact methods: the plain hash table and the central, local, per-channel and trusted-broker baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def hash_table(wires: DataFrame) -> DataFrame:
    """``wire, submitters``: the master table; a list of up to as many entries as there are sites."""
    return wires.groupBy("wire").agg(F.sort_array(F.collect_set("site")).alias("submitters"))


def plain_match(wires: DataFrame) -> DataFrame:
    """Snapshot: every (submitter, wire, other); pairs only where an entry has several submitters."""
    shared = hash_table(wires).filter(F.size("submitters") > 1)
    each = shared.select("wire", F.explode("submitters").alias("submitter"), "submitters")
    return each.select("submitter", "wire", F.explode("submitters").alias("other")).filter("submitter <> other")


def plain_arrival(wires: DataFrame, order: DataFrame) -> DataFrame:
    """``wire, seq, submitter, earlier``: the list as an arrival finds it; only arrivals that find one notify.

    The list of a wire is made once, in order; what an arrival finds is the part of it before the arrival.
    """
    lists = wires.join(F.broadcast(order), "site").groupBy("wire").agg(F.sort_array(F.collect_set(F.struct("seq", "site"))).alias("held")).filter(F.size("held") > 1)
    each = lists.select("wire", "held", F.posexplode("held").alias("i", "own")).filter("i > 0")
    return each.select("wire", F.col("own.seq").alias("seq"), F.col("own.site").alias("submitter"), F.slice(F.col("held.site"), F.lit(1), F.col("i")).alias("earlier"))


def apply_updates(ops: DataFrame) -> DataFrame:
    """Last operation of each (site, wire) by ``seq`` counts; a delete is silent."""
    last = ops.groupBy("site", "wire").agg(F.max_by("op", "seq").alias("op"))
    return last.filter("op = 'add'").select("site", "wire")


def merge_updates(table: DataFrame, delta: DataFrame) -> DataFrame:
    """Incremental form: the standing (site, wire) rows and a delta with one op for each."""
    return table.withColumn("here", F.lit(True)).join(delta, ["site", "wire"], "full").filter(F.coalesce(F.col("op") == "add", F.col("here"))).select("site", "wire")


def central_augment(members: DataFrame) -> DataFrame:
    """Central repository of raw sets: each (site, item) with the other sites that hold it. The truth of all measures."""
    held = members.groupBy("item").agg(F.sort_array(F.collect_set("site")).alias("sites"))
    return held.select("item", F.explode("sites").alias("site"), "sites").select("site", "item", (F.size("sites") - 1).cast("bigint").alias("n_other"), F.array_remove("sites", F.col("site")).alias("others"))


def local_alerts(sightings: DataFrame, tau: int) -> DataFrame:
    """Isolated sites: items that reach the site's own threshold."""
    return sightings.groupBy("site", "item").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= tau)


def channel_plan(members: DataFrame) -> DataFrame:
    """A channel for each item: how many channels have how many subscribers."""
    return members.groupBy("item").agg(F.count(F.lit(1)).alias("subscribers")).groupBy("subscribers").agg(F.count(F.lit(1)).alias("channels"))


def trusted_route(members: DataFrame, policy: DataFrame) -> DataFrame:
    """A broker that sees raw items forwards a publisher's item to the subscribers whom ``policy(site, may_see)`` allows.

    The policy is one list a publisher, and an item's holders are met with it, so that no pair is made that it forbids.
    """
    allowed = policy.groupBy(F.col("site").alias("publisher")).agg(F.collect_set("may_see").alias("allowed"))
    held = members.groupBy("item").agg(F.collect_set("site").alias("sites")).filter(F.size("sites") > 1)
    each = held.select("item", "sites", F.explode("sites").alias("publisher")).join(allowed, "publisher")
    return each.select("publisher", F.explode(F.array_intersect("sites", "allowed")).alias("subscriber"), "item").filter("publisher <> subscriber")


def ordered_pairs(members: DataFrame) -> DataFrame:
    """The pairs of :func:`brute_force` at any size: rows are put in order by item, and only neighbours of one item are compared.

    The order is dealt to tasks by ranges of items; no item is in two of them.
    """
    held = members.repartitionByRange("item").groupBy("item").agg(F.sort_array(F.collect_set("site")).alias("held")).filter(F.size("held") > 1)
    each = held.select("item", "held", F.posexplode("held").alias("i", "a"))
    return each.select("a", F.explode(F.slice("held", F.col("i") + 2, F.size("held"))).alias("b"), "item")


def brute_force(members: DataFrame) -> DataFrame:
    """Every row against every other without any hash; a baseline for small inputs alone."""
    a, b = members.select(F.col("site").alias("a"), F.col("item").alias("x")), members.select(F.col("site").alias("b"), F.col("item").alias("y"))
    same = (F.length("x") == F.length("y")) & F.startswith(F.col("x"), F.col("y"))
    return a.join(b, (F.col("a") < F.col("b")) & (F.instr("x", F.col("y")) == 1) & F.col("x").endswith(F.col("y"))).filter(same).select("a", "b", F.col("x").alias("item"))
