"""The workloads on the given tables: as DataFrames, and as SQL that makes the same (site, item) rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.watchset import canonical, watchset
from .sources.tables import load

DAY = "date_format(l_shipdate, 'yyyy-MM-dd')"
SITE16 = "lpad(cast(l_suppkey % 16 as string), 3, '0')"
SITE16_SQL = "lpad(CAST(l_suppkey % 16 AS VARCHAR), 3, '0')"
DAY_SQL = "strftime(l_shipdate, '%Y-%m-%d')"


def rare(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rare overlap: nations and part, day, quantity."""
    df = nations(spark, sf_dir)
    return watchset(df, F.expr("lpad(cast(s_nationkey as string), 3, '0')"), canonical(F.col("l_partkey"), F.expr(DAY), F.expr("cast(l_quantity as int)")))


def moderate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Moderate overlap, uneven sites: nations and part, day."""
    df = nations(spark, sf_dir)
    return watchset(df, F.expr("lpad(cast(s_nationkey as string), 3, '0')"), canonical(F.col("l_partkey"), F.expr(DAY)))


def nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_returnflag")
    return lines.join(load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))


def sixteen(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sixteen even sites."""
    lines = load(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_shipdate")
    return watchset(lines, F.expr(SITE16), canonical(F.col("l_partkey"), F.expr(DAY)))


def all_shared(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Everyone sees everything: suppliers and parts."""
    lines = load(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey")
    return watchset(lines, F.expr("lpad(cast(l_suppkey as string), 6, '0')"), canonical(F.col("l_partkey")))


def sightings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Repeated sightings for thresholds: event types and users."""
    return load(spark, sf_dir, "events").select(F.col("event_type").alias("site"), F.col("user_id").cast("string").alias("item"))


def monthly(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Disjoint rounds: round, site, item of every month."""
    lines = load(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_shipdate")
    made = lines.select(F.expr("(year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1").cast("int").alias("round"), F.expr(SITE16).alias("site"), canonical(F.col("l_partkey"), F.expr("date_format(l_shipdate, 'yyyy-MM')")).alias("item"))
    return made.distinct()


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Similar rounds: every month each site publishes all that it saw in the last twelve."""
    lines = load(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_shipdate")
    made = lines.select(F.expr("(year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1").cast("int").alias("month"), F.expr(SITE16).alias("site"), canonical(F.col("l_partkey"), F.expr(DAY)).alias("item")).distinct()
    last = made.agg(F.max("month").alias("last"))
    return made.join(F.broadcast(last), F.lit(True)).select(F.explode(F.sequence("month", F.least(F.col("month") + 11, F.col("last")))).alias("round"), "site", "item").distinct()


MONTH = "(year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1"


def monthly_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rounds of :func:`monthly` as site, item, first, last; rows may repeat."""
    lines = load(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_shipdate")
    made = lines.select(F.expr(SITE16).alias("site"), canonical(F.col("l_partkey"), F.expr("date_format(l_shipdate, 'yyyy-MM')")).alias("item"), F.expr(MONTH).cast("int").alias("first"))
    return made.withColumn("last", F.col("first"))


def sliding_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rounds of :func:`sliding`: a sighting is published in its month and the eleven after it."""
    lines = load(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_shipdate")
    made = lines.select(F.expr(SITE16).alias("site"), canonical(F.col("l_partkey"), F.expr(DAY)).alias("item"), F.expr(MONTH).cast("int").alias("first"))
    last = lines.agg(F.max(F.expr(MONTH)).cast("int").alias("end"))
    return made.join(F.broadcast(last), F.lit(True)).select("site", "item", "first", F.least(F.col("first") + 11, F.col("end")).alias("last"))


def grams(spark: SparkSession, sf_dir: str, table: str, site: str | None, size: int = 8) -> DataFrame:
    """Runs of ``size`` words as items."""
    df = load(spark, sf_dir, table).select(F.col(site).alias("s") if site else F.lit(table).alias("s"), F.filter(F.split("text", "[\\x20\\x09-\\x0D]+"), lambda x: x != "").alias("w")).filter(F.size("w") >= size)
    each = df.select("s", F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - size + 1), lambda i: F.array_join(F.slice("w", i, size), " "))).alias("gram"))
    return watchset(each, F.col("s"), F.col("gram"))


def ordered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders dealt to 24 sites by their keys: customers and months."""
    made = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    return watchset(made, F.expr("lpad(cast(o_orderkey % 24 as string), 6, '0')"), canonical(F.col("o_custkey"), F.expr("date_format(o_orderdate, 'yyyy-MM')")))


def text_lines(spark: SparkSession, sf_dir: str, table: str, site: str | None) -> DataFrame:
    """Lines of texts as items; blank lines are none."""
    df = load(spark, sf_dir, table).select(F.col(site).alias("s") if site else F.lit(table).alias("s"), F.explode(F.split("text", "\n", -1)).alias("line")).filter("trim(line) <> ''")
    return watchset(df, F.col("s"), F.col("line"))


RARE_SQL = f"SELECT DISTINCT lpad(CAST(s_nationkey AS VARCHAR), 3, '0') AS site, concat_ws('|', l_partkey, {DAY_SQL}, CAST(trunc(l_quantity) AS INT)) AS item FROM lineitem JOIN supplier ON l_suppkey = s_suppkey"
MODERATE_SQL = f"SELECT DISTINCT lpad(CAST(s_nationkey AS VARCHAR), 3, '0') AS site, concat_ws('|', l_partkey, {DAY_SQL}) AS item FROM lineitem JOIN supplier ON l_suppkey = s_suppkey"
SIXTEEN_SQL = f"SELECT DISTINCT {SITE16_SQL} AS site, concat_ws('|', l_partkey, {DAY_SQL}) AS item FROM lineitem"
ALL_SHARED_SQL = "SELECT DISTINCT lpad(CAST(l_suppkey AS VARCHAR), 6, '0') AS site, CAST(l_partkey AS VARCHAR) AS item FROM lineitem"
ORDERED_SQL = "SELECT DISTINCT lpad(CAST(o_orderkey % 24 AS VARCHAR), 6, '0') AS site, concat_ws('|', o_custkey, strftime(o_orderdate, '%Y-%m')) AS item FROM orders"
SIGHTINGS_SQL = "SELECT event_type AS site, CAST(user_id AS VARCHAR) AS item FROM events"
MONTHLY_SQL = f"SELECT DISTINCT (year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS round, {SITE16_SQL} AS site, concat_ws('|', l_partkey, strftime(l_shipdate, '%Y-%m')) AS item FROM lineitem"
DOCUMENT_LINES_SQL = "SELECT DISTINCT source AS site, line AS item FROM (SELECT source, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE trim(line) <> ''"
BENCHMARK_LINES_SQL = "SELECT DISTINCT 'benchmark' AS site, line AS item FROM (SELECT unnest(string_split(text, chr(10))) AS line FROM benchmark) WHERE trim(line) <> ''"
SLIDING_SQL = f"SELECT DISTINCT CAST(r AS INT) AS round, site, item FROM (SELECT unnest(range(month, least(month + 11, last) + 1)) AS r, site, item FROM (SELECT (year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS month, {SITE16_SQL} AS site, concat_ws('|', l_partkey, {DAY_SQL}) AS item FROM lineitem), (SELECT max((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1) AS last FROM lineitem))"


def grams_sql(table: str, site: str, size: int = 8) -> str:
    return f"SELECT DISTINCT s AS site, array_to_string(list_slice(w, i, i + {size - 1}), ' ') AS item FROM (SELECT s, w, unnest(range(1, len(w) - {size - 2})) AS i FROM (SELECT {site} AS s, regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+') AS w FROM {table}) WHERE len(w) >= {size})"
