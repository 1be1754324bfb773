"""Streaming queries run to the end of what is there, so that SQL can check them."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..functions.hashing import wire_hash
from ..functions.sizing import FilterSpec
from ..operators.aging import Policy
from ..operators.filters import set_bits
from ..queries import query
from ..sources.shared import shared_dir
from ..sources.tables import load
from .rounds import BankBroker, Broker, followed, once, round_filters, run_to_end, sessions, sightings, subscribed, told_by_state

SPEC = FilterSpec(n_hat=1024, sites=5)
BITS = "SELECT DISTINCT date_trunc('day', ts) AS round, event_type AS site, CAST('0x' || substr(sha256(CAST(wire AS VARCHAR)), 1 + 10 * i, 10) AS BIGINT) % 8192 AS bit FROM (SELECT ts, event_type, CAST('0x' || substr(sha256('k' || CAST(user_id AS VARCHAR)), 1, 8) AS BIGINT) AS wire FROM events), (SELECT unnest(range(6)) AS i)"


CLOSED = "(SELECT max(ts) FROM events) - INTERVAL 1 DAY"


def _root(spark, name):
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


@query(f"SELECT strftime(round, '%Y-%m-%d') AS round, site, count(*) AS n_bits, CAST(sum(bit) AS BIGINT) AS sum_bits FROM ({BITS}) WHERE round + INTERVAL 1 DAY <= {CLOSED} GROUP BY 1, 2")
def stream_round_filters(spark, sf_dir):
    """Filters of the daily rounds that the watermark has closed, appended as they close."""
    root = _root(spark, "rounds")
    run_to_end(round_filters(sightings(spark, f"{sf_dir}/event[s].parquet", SPEC), SPEC.site_bits, SPEC), root)
    return set_bits(spark.read.schema("round timestamp, site string, word int, bits bigint").parquet(f"{root}/out")).groupBy(F.date_format("round", "yyyy-MM-dd").alias("round"), "site").agg(F.count(F.lit(1)).alias("n_bits"), F.sum("bit").alias("sum_bits"))


@query(f"SELECT strftime(start, '%Y-%m-%d') AS round, site, count(*) AS n_bits, CAST(sum(bit) AS BIGINT) AS sum_bits FROM (SELECT DISTINCT round - to_days(CAST(d AS INT)) AS start, site, bit FROM ({BITS}), (SELECT unnest(range(7)) AS d)) WHERE start + INTERVAL 7 DAY <= {CLOSED} GROUP BY 1, 2")
def stream_sliding_filters(spark, sf_dir):
    """Filters of the last seven days, a new one every day."""
    root = _root(spark, "sliding")
    run_to_end(round_filters(sightings(spark, f"{sf_dir}/event[s].parquet", SPEC), SPEC.site_bits, SPEC, "7 days", "1 day", "1 day"), root)
    return set_bits(spark.read.schema("round timestamp, site string, word int, bits bigint").parquet(f"{root}/out")).groupBy(F.date_format("round", "yyyy-MM-dd").alias("round"), "site").agg(F.count(F.lit(1)).alias("n_bits"), F.sum("bit").alias("sum_bits"))


WIRES = "SELECT ts, event_type AS site, event_id, CAST('0x' || substr(sha256('k' || CAST(user_id AS VARCHAR)), 1, 8) AS BIGINT) AS wire FROM events"


@query(f"SELECT wire, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT wire, ts, sum(new) OVER (PARTITION BY wire ORDER BY ts, event_id) AS s FROM (SELECT wire, ts, event_id, CASE WHEN ts < lag(ts) OVER (PARTITION BY wire ORDER BY ts, event_id) + INTERVAL 4 HOUR THEN 0 ELSE 1 END AS new FROM ({WIRES}))) GROUP BY wire, s HAVING max(ts) + INTERVAL 4 HOUR <= {CLOSED}")
def stream_sessions(spark, sf_dir):
    """Bursts of sightings of a value with no pause of four hours."""
    root = _root(spark, "sessions")
    run_to_end(sessions(sightings(spark, f"{sf_dir}/event[s].parquet", SPEC), "4 hours"), root)
    return spark.read.schema("wire bigint, start timestamp, n bigint").parquet(f"{root}/out").select("wire", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@query(f"SELECT site, count(*) AS n FROM (SELECT DISTINCT site, wire, ts FROM ({WIRES})) GROUP BY site")
def stream_once(spark, sf_dir):
    """Sightings without those that were sent twice."""
    root = _root(spark, "once")
    run_to_end(once(sightings(spark, f"{sf_dir}/event[s].parquet", SPEC)), root)
    return spark.read.schema("site string, wire bigint, ts timestamp").parquet(f"{root}/out").groupBy("site").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH w AS (SELECT DISTINCT site, wire FROM ({WIRES})), ix AS (SELECT wire, CAST('0x' || substr(sha256(CAST(wire AS VARCHAR)), 1 + 10 * i, 10) AS BIGINT) % 8192 AS bit FROM (SELECT DISTINCT wire FROM w), (SELECT unnest(range(6)) AS i)), sb AS (SELECT DISTINCT site, bit FROM w JOIN ix USING (wire)) SELECT sb.site AS subscriber, ix.wire FROM ix JOIN sb USING (bit) GROUP BY 1, 2 HAVING count(*) = 6")
def stream_subscribed(spark, sf_dir):
    """Published values of the stream found in the standing filters of the sites."""
    events = load(spark, sf_dir, "events").select(F.col("event_type").alias("site"), wire_hash(F.col("user_id").cast("string"), SPEC.key, SPEC.wire_bits).alias("wire")).distinct()
    root = _root(spark, "subscribed")
    run_to_end(subscribed(sightings(spark, f"{sf_dir}/event[s].parquet", SPEC), events, SPEC), root)
    return spark.read.schema("subscriber string, wire bigint").parquet(f"{root}/out").distinct()


@query(f"SELECT a.wire, strftime(a.ts, '%Y-%m-%d %H:%M:%S') AS at_time, strftime(b.ts, '%Y-%m-%d %H:%M:%S') AS after_time FROM ({WIRES}) a JOIN ({WIRES}) b ON a.wire = b.wire AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR WHERE a.site = 'click' AND b.site = 'purchase'")
def stream_followed(spark, sf_dir):
    """Values of one site that another sees within six hours, stream against stream."""
    root = _root(spark, "followed")
    stream = lambda site: sightings(spark, f"{sf_dir}/event[s].parquet", SPEC).filter(F.col("site") == site)
    run_to_end(followed(stream("click"), stream("purchase"), "6 hours"), root)
    out = spark.read.schema("wire bigint, at timestamp, after timestamp").parquet(f"{root}/out")
    return out.select("wire", F.date_format("at", "yyyy-MM-dd HH:mm:ss").alias("at_time"), F.date_format("after", "yyyy-MM-dd HH:mm:ss").alias("after_time"))


@query(f"SELECT kind, site, count(*) AS n_bits FROM (SELECT DISTINCT 'site' AS kind, site, x % 8192 AS bit FROM (SELECT site, CAST('0x' || substr(sha256(CAST(wire AS VARCHAR)), 1 + 10 * i, 10) AS BIGINT) AS x FROM ({WIRES}), (SELECT unnest(range(6)) AS i)) UNION SELECT DISTINCT 'master', '*', x % 40960 FROM (SELECT CAST('0x' || substr(sha256(CAST(wire AS VARCHAR)), 1 + 10 * i, 10) AS BIGINT) AS x FROM ({WIRES}), (SELECT unnest(range(6)) AS i))) GROUP BY 1, 2")
def stream_bank(spark, sf_dir):
    """The bank that a stream leaves; the table is one file, so one batch and the start-up load."""
    root = _root(spark, "bank")
    broker = BankBroker(spark, root, SPEC, Policy(), {r[0] for r in load(spark, sf_dir, "events").select("event_type").distinct().collect()})
    run = sightings(spark, f"{sf_dir}/event[s].parquet", SPEC).writeStream.foreachBatch(broker).option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start()
    run.awaitTermination()
    return broker.bank.load().groupBy("kind", "site").agg(F.sum(F.bit_count("bits")).cast("bigint").alias("n_bits"))


@query("WITH w AS (SELECT DISTINCT event_type AS site, CAST('0x' || substr(sha256('k' || CAST(user_id AS VARCHAR)), 1, 8) AS BIGINT) AS wire FROM events) SELECT a.wire, a.site AS a, b.site AS b FROM w a JOIN w b ON a.wire = b.wire AND a.site < b.site")
def stream_matches(spark, sf_dir):
    """Pairs of sites told of a common value by the streaming broker; the order of arrival does not matter to them."""
    root = f"{shared_dir(spark)}/broker-{uuid.uuid4().hex}"
    run = sightings(spark, f"{sf_dir}/event[s].parquet", SPEC).writeStream.foreachBatch(Broker(spark, root)).option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start()
    run.awaitTermination()
    told = spark.read.schema("wire bigint, submitter string, other string, batch int").parquet(f"{root}/told")
    return told.select("wire", F.least("submitter", "other").alias("a"), F.greatest("submitter", "other").alias("b")).distinct()


@query("WITH w AS (SELECT DISTINCT event_type AS site, CAST('0x' || substr(sha256('k' || CAST(user_id AS VARCHAR)), 1, 8) AS BIGINT) AS wire FROM events) SELECT a.wire, a.site AS a, b.site AS b FROM w a JOIN w b ON a.wire = b.wire AND a.site < b.site")
def stream_state_matches(spark, sf_dir):
    """The same pairs by a broker whose table is the stream's own state."""
    root = _root(spark, "state")
    run_to_end(told_by_state(sightings(spark, f"{sf_dir}/event[s].parquet", SPEC)), root)
    told = spark.read.schema("wire bigint, submitter string, other string").parquet(f"{root}/out")
    return told.select("wire", F.least("submitter", "other").alias("a"), F.greatest("submitter", "other").alias("b")).distinct()
