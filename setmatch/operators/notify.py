"""Notifications: who is told about a match and how much."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.sizing import WORD, FilterSpec, power_of_two
from .filters import exploded_bits, pack_words


def fan_out(matches: DataFrame) -> DataFrame:
    """``recipient, wire, other``: the submitter and the matched site both hear of it."""
    back = matches.select(F.col("other").alias("recipient"), "wire", F.col("submitter").alias("other"))
    return matches.select(F.col("submitter").alias("recipient"), "wire", "other").unionByName(back).distinct()


def notify(matches: DataFrame, detail: str) -> DataFrame:
    """``seen``: the value alone; ``count``: how many others; ``identities``: which."""
    told = fan_out(matches)
    if detail == "seen":
        return told.select("recipient", "wire").distinct()
    by = told.groupBy("recipient", "wire")
    return by.agg(F.count(F.lit(1)).alias("n_sites")) if detail == "count" else by.agg(F.array_sort(F.collect_set("other")).alias("sites"))


def told_bits(told: DataFrame, spec: FilterSpec) -> int:
    """Bits of a notification: eight for each value of the recipient that is told most, rounded up to a power of two."""
    most = told.groupBy("recipient").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 1
    return max(WORD, power_of_two(spec.bits_per_item * most, "up"))


def told_filter(told: DataFrame, spec: FilterSpec) -> DataFrame:
    """``recipient, word, bits`` from (recipient, wire)."""
    return pack_words(exploded_bits(told.select("recipient", "wire"), told_bits(told, spec), spec), "recipient")


def notify_as_filter(matches: DataFrame, spec: FilterSpec) -> DataFrame:
    """``recipient, word, bits``: large match sets as filters."""
    return told_filter(notify(matches, "seen"), spec)


def read_filter(members: DataFrame, sent: DataFrame, m: int, spec: FilterSpec) -> DataFrame:
    """``recipient, wire``: each recipient's own values that are in the filter it was sent."""
    asked = exploded_bits(members.select(F.col("site").alias("recipient"), "wire"), m, spec).withColumn("word", F.floor(F.col("bit") / 64).cast("int"))
    met = asked.join(sent, ["recipient", "word"]).filter(F.call_function("getbit", F.col("bits"), F.pmod("bit", F.lit(64)).cast("int")) == 1)
    return met.groupBy("recipient", "wire").agg(F.count(F.lit(1)).alias("rows")).filter(F.col("rows") == spec.k).drop("rows")


def arrival_messages(wires: DataFrame) -> DataFrame:
    """Messages of a sequential run: the j-th holder's arrival is told to j sites, from the second on."""
    held = wires.groupBy("wire").agg(F.count(F.lit(1)).alias("c")).filter("c > 1")
    return held.agg(F.count(F.lit(1)).alias("values"), F.coalesce(F.sum(F.expr("c * (c + 1) div 2 - 1")), F.lit(0)).alias("messages"))


def recipient_verify(notifications: DataFrame, members: DataFrame) -> DataFrame:
    """A recipient keeps only values that it holds itself."""
    return notifications.join(members.select(F.col("site").alias("recipient"), "wire"), ["recipient", "wire"], "left_semi")


def escalate(sightings: DataFrame, tau: int) -> DataFrame:
    """``item, local_alert, collab_alert, stealthy``: under every site's threshold, yet seen by several sites."""
    per = sightings.groupBy("site", "item").agg(F.count(F.lit(1)).alias("n"))
    both = per.groupBy("item").agg(F.max(F.col("n") >= tau).alias("local_alert"), (F.count(F.lit(1)) > 1).alias("collab_alert"))
    return both.withColumn("stealthy", ~F.col("local_alert") & F.col("collab_alert"))
