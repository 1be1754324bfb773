"""Streams of sightings: filters of each round, and matches of each batch against a stored bank."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupStateTimeout

from ..functions.hashing import wire_hash
from ..functions.sizing import FilterSpec
from ..operators.aging import Policy, match_bank, publish_round
from ..operators.bloom import probe
from ..operators.filters import exploded_bits, pack_words, slices
from ..operators.watchset import arrival
from ..sources.tables import Bank

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def sightings(spark: SparkSession, path: str, spec: FilterSpec, files: int = 1) -> DataFrame:
    """``site, wire, ts``: the items are hashed on arrival. The tables' times have no zone; a watermark needs one."""
    events = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path)
    return events.select(F.col("event_type").alias("site"), wire_hash(F.col("user_id").cast("string"), spec.key, spec.wire_bits).alias("wire"), F.col("ts").cast("timestamp").alias("ts")).filter("site is not null and wire is not null")


def round_filters(stream: DataFrame, m: int, spec: FilterSpec, length: str = "1 day", late: str = "1 day", slide: str | None = None) -> DataFrame:
    """A filter for each site and window of time; words are ORed as sightings come, late ones are dropped past ``late``."""
    bits = exploded_bits(stream.withWatermark("ts", late), m, spec).withColumn("window", F.window("ts", length, slide))
    return pack_words(bits, "window", "site").select(F.col("window.start").alias("round"), "site", "word", "bits")


def sessions(stream: DataFrame, gap: str, late: str = "1 day") -> DataFrame:
    """Bursts of sightings of one value: ``wire, start, end, n``; a burst is told once nothing can join it any more."""
    by = stream.withWatermark("ts", late).groupBy("wire", F.session_window("ts", gap).alias("session"))
    return by.agg(F.count(F.lit(1)).alias("n")).select("wire", F.col("session.start").alias("start"), F.col("session.end").alias("end"), "n")


def once(stream: DataFrame, late: str = "1 day") -> DataFrame:
    """The stream without sightings that were sent again within the time that late ones have."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["site", "wire", "ts"])


def subscribed(stream: DataFrame, members: DataFrame, spec: FilterSpec) -> DataFrame:
    """Stream against a standing filter: ``subscriber, wire`` for published values found in the filters of ``members``."""
    numbers = arrival(members)
    hits = probe(stream.select("wire"), slices(members, numbers, spec.site_bits, spec), spec.site_bits, spec, spec.sites, "broadcast")
    spread = hits.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(63)))).filter(F.call_function("getbit", F.col("mask"), F.col("b")) == 1).withColumn("seq", F.col("grp").cast("bigint") * 64 + F.col("b"))
    return spread.join(F.broadcast(numbers), "seq").select(F.col("site").alias("subscriber"), "wire")


def followed(first: DataFrame, second: DataFrame, within: str, late: str = "1 day") -> DataFrame:
    """Two streams: ``wire, at, after`` where a value of the first is seen in the second within some time; state is kept that long only."""
    a = first.withWatermark("ts", late).select(F.col("wire").alias("wire"), F.col("ts").alias("at"))
    b = second.withWatermark("ts", late).select(F.col("wire").alias("other_wire"), F.col("ts").alias("after"))
    return a.join(b, F.expr(f"wire = other_wire and after >= at and after <= at + interval {within}")).select("wire", "at", "after")


def told_by_state(stream: DataFrame) -> DataFrame:
    """The hash-table broker as a state of one list for each value: ``wire, submitter, other``; a batch touches its own values only."""

    def arrive(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held, rows = list(state.get[0]) if state.exists else [], []
        for site in sorted({s for batch in batches for s in batch["site"]}):
            if site not in held:
                rows += [(key[0], site, other) for other in held]
                held.append(site)
        state.update((held,))
        yield pd.DataFrame(rows, columns=["wire", "submitter", "other"])

    return stream.select("wire", "site").groupBy("wire").applyInPandasWithState(arrive, "wire bigint, submitter string, other string", "held array<string>", "append", GroupStateTimeout.NoTimeout)


def run_to_end(stream: DataFrame, root: str) -> StreamingQuery:
    """Appends all that is there to parquet files in ``root/out``; with a watermark these are closed windows alone."""
    run = stream.writeStream.outputMode("append").format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start()
    run.awaitTermination()
    return run


def dropped(run: StreamingQuery) -> int:
    """Rows that came too late, as the query counted them."""
    return sum(op["numRowsDroppedByWatermark"] for progress in run.recentProgress for op in progress["stateOperators"])


class BankBroker:
    """The filter bank behind ``foreachBatch``: each batch is a round, matched against the bank as it stood and then published.

    Version ``n`` of the bank is what the batch ``n - 1`` left, so a batch that is run again meets the same bank and writes
    the same version and the same matches.
    """

    def __init__(self, spark: SparkSession, root: str, spec: FilterSpec, policy: Policy, sites: set[str]):
        self.spark, self.root, self.spec, self.policy, self.sites = spark, root.rstrip("/"), spec, policy, sites
        self.bank = Bank(spark, f"{self.root}/bank")

    def __call__(self, batch: DataFrame, number: int) -> None:
        batch.select("site", "wire").distinct().write.mode("overwrite").parquet(f"{self.root}/rounds/batch={number}")
        new = self.spark.read.schema("site string, wire bigint").parquet(f"{self.root}/rounds/batch={number}")
        if number:
            found = match_bank(new, self.bank.load(number), self.spec)
            found.write.mode("overwrite").parquet(f"{self.root}/told/batch={number}")
        publish_round(self.spark, self.bank, new, self.spec, self.policy, self.sites, number)


class Broker:
    """A hash table of submitters behind ``foreachBatch``: tells every new (wire, site) to the sites before it.

    The table is kept as one folder a batch; a batch that is run again writes the same folder and the same messages,
    so a restart repeats nothing.
    """

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")

    def known(self, before: int) -> DataFrame:
        """Rows of the batches up to ``before``."""
        table = self.spark.read.schema("wire bigint, site string, batch int").parquet(f"{self.root}/table")
        return table.filter(F.col("batch") < before).select("wire", "site")

    def __call__(self, batch: DataFrame, number: int) -> None:
        new = batch.select("wire", "site").distinct()
        if number:
            new = new.join(self.known(number), ["wire", "site"], "left_anti")
        new.write.mode("overwrite").parquet(f"{self.root}/table/batch={number}")
        new = self.spark.read.schema("wire bigint, site string").parquet(f"{self.root}/table/batch={number}")
        all_rows = new.withColumn("fresh", F.lit(True))
        if number:
            all_rows = all_rows.unionByName(self.known(number).withColumn("fresh", F.lit(False)))
        held = all_rows.groupBy("wire").agg(F.collect_set("site").alias("sites"), F.collect_set(F.when(F.col("fresh"), F.col("site"))).alias("fresh")).filter("size(sites) > 1 and size(fresh) > 0")
        told = held.select("wire", F.explode("fresh").alias("submitter"), "sites").select("wire", "submitter", F.explode("sites").alias("other")).filter("submitter <> other")
        told.write.mode("overwrite").parquet(f"{self.root}/told/batch={number}")
