"""Relational operators that users of the methods need around them, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from . import workloads as W
from .operators import exact
from .operators.watchset import plan_spec, wires
from .queries import B3, TRUTH, query
from .sources.tables import load

SITE = W.SITE16


def sql_twin(name: str, spark: str, duck: str | None = None):
    """A query that is one SQL text over the given tables; ``duck`` where the dialects differ."""

    def run(session, sf_dir):
        for table in ("region", "nation", "supplier", "customer", "part", "orders", "lineitem", "events", "pages", "documents", "benchmark", "conversations"):
            load(session, sf_dir, table).createOrReplaceTempView(table)
        return session.sql(spark)

    run.__name__ = name
    query(duck or spark)(run)


@query(f"SELECT count(*) AS n, CAST(sum(l_partkey) AS BIGINT) AS parts FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1996-03-01'")
def op_scan_prune(spark, sf_dir):
    lines = load(spark, sf_dir, "lineitem").filter("l_shipdate >= timestamp_ntz '1996-01-01' and l_shipdate < timestamp_ntz '1996-03-01'")
    return lines.agg(F.count(F.lit(1)).alias("n"), F.sum("l_partkey").alias("parts"))


sql_twin("op_project_filter", "SELECT p_partkey, lower(p_brand) AS brand FROM part WHERE p_partkey BETWEEN 10 AND 500 AND p_brand LIKE '%1' AND p_partkey NOT IN (11, 12)")
sql_twin("op_join_inner", "SELECT n_name, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
sql_twin("op_join_broadcast", "SELECT /*+ BROADCAST(region) */ r_name, count(*) AS n FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
sql_twin("op_join_left", "SELECT n_name, count(s_suppkey) AS n FROM nation LEFT JOIN supplier ON s_nationkey = n_nationkey GROUP BY n_name")
sql_twin("op_join_full", "SELECT coalesce(a.l_partkey, b.l_partkey) AS part, a.n AS n_a, b.n AS n_b FROM (SELECT l_partkey, count(*) AS n FROM lineitem WHERE l_suppkey % 16 = 0 GROUP BY l_partkey) a FULL OUTER JOIN (SELECT l_partkey, count(*) AS n FROM lineitem WHERE l_suppkey % 16 = 1 GROUP BY l_partkey) b ON a.l_partkey = b.l_partkey")
sql_twin("op_join_semi", "SELECT p_partkey FROM part LEFT SEMI JOIN (SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R') r ON p_partkey = l_partkey", "SELECT p_partkey FROM part SEMI JOIN (SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R') r ON p_partkey = l_partkey")
sql_twin("op_join_anti", "SELECT p_partkey FROM part LEFT ANTI JOIN (SELECT l_partkey FROM lineitem WHERE l_suppkey % 16 = 3) r ON p_partkey = l_partkey", "SELECT p_partkey FROM part ANTI JOIN (SELECT l_partkey FROM lineitem WHERE l_suppkey % 16 = 3) r ON p_partkey = l_partkey")
sql_twin("op_join_theta", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
sql_twin("op_join_interval", "SELECT d.i AS day, count(*) AS n FROM events JOIN (SELECT explode(sequence(0, 29)) AS i) d ON ts >= timestamp_ntz '2024-01-01' + make_dt_interval(d.i) AND ts < timestamp_ntz '2024-01-01' + make_dt_interval(d.i + 1) GROUP BY d.i", "SELECT d.i AS day, count(*) AS n FROM events JOIN (SELECT CAST(unnest(range(30)) AS INT) AS i) d ON ts >= TIMESTAMP '2024-01-01' + to_days(d.i) AND ts < TIMESTAMP '2024-01-01' + to_days(d.i + 1) GROUP BY d.i")


@query("SELECT a.event_id, b.ts AS before FROM (SELECT * FROM events WHERE event_type <> 'purchase') a ASOF LEFT JOIN (SELECT user_id, ts FROM events WHERE event_type = 'purchase') b ON a.user_id = b.user_id AND a.ts >= b.ts")
def op_join_asof(spark, sf_dir):
    """Every other event with the user's last purchase up to it: both sides in one order, the last purchase carried on."""
    events = load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    bought = events.filter("event_type = 'purchase'").select(F.lit(None).cast("bigint").alias("event_id"), "user_id", "ts", F.lit(0).alias("side"))
    both = bought.unionByName(events.filter("event_type <> 'purchase'").select("event_id", "user_id", "ts", F.lit(1).alias("side")))
    past = Window.partitionBy("user_id").orderBy("ts", "side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("before", F.last(F.when(F.col("side") == 0, F.col("ts")), ignorenulls=True).over(past)).filter("side = 1").select("event_id", "before")


@query(f"WITH m AS ({W.SIXTEEN_SQL}), s AS (SELECT DISTINCT site FROM m), c AS (SELECT x.site AS a, y.site AS b, count(*) AS n FROM m x JOIN m y ON x.item = y.item AND x.site < y.site GROUP BY 1, 2) SELECT x.site AS a, y.site AS b, coalesce(n, 0) AS shared FROM s x CROSS JOIN s y LEFT JOIN c ON c.a = x.site AND c.b = y.site WHERE x.site < y.site")
def op_cross(spark, sf_dir):
    """All pairs of sites, those with nothing in common too: a nested loop over the sites, of which there are few."""
    m = W.sixteen(spark, sf_dir)
    sites = m.select("site").distinct()
    pairs = sites.select(F.col("site").alias("a")).crossJoin(sites.select(F.col("site").alias("b"))).filter("a < b")
    lists = m.groupBy("item").agg(F.sort_array(F.collect_set("site")).alias("held")).filter(F.size("held") > 1)
    each = lists.select("held", F.posexplode("held").alias("i", "a")).select("a", F.explode(F.slice("held", F.col("i") + 2, F.size("held"))).alias("b"))
    return pairs.join(each.groupBy("a", "b").agg(F.count(F.lit(1)).alias("n")), ["a", "b"], "left").select("a", "b", F.coalesce("n", F.lit(0)).alias("shared"))


sql_twin("op_agg_distinct", "SELECT l_suppkey % 16 AS site, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_suppkey % 16")


@query(None)
def op_agg_approx(spark, sf_dir):
    """Approximate sizes of watch-sets, for planning."""
    return W.sixteen(spark, sf_dir).groupBy("site").agg(F.hll_sketch_estimate(F.hll_sketch_agg("item")).alias("n"))


GROUPED = "SELECT r_name, n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY "
sql_twin("op_rollup", GROUPED + "ROLLUP (r_name, n_name)")
sql_twin("op_cube", GROUPED + "CUBE (r_name, n_name)")
sql_twin("op_grouping_sets", GROUPED + "GROUPING SETS ((r_name), (n_name), ())")


@query("SELECT event_type, count(*) FILTER (WHERE value < 50) AS low, count(*) FILTER (WHERE value >= 50) AS high FROM events GROUP BY event_type")
def op_pivot(spark, sf_dir):
    marked = load(spark, sf_dir, "events").withColumn("band", F.when(F.col("value") < 50, "low").otherwise("high"))
    return marked.groupBy("event_type").pivot("band", ["low", "high"]).count().na.fill(0)


sql_twin("op_window_rank", "SELECT s_suppkey, rank() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) AS r, dense_rank() OVER (PARTITION BY s_nationkey % 5 ORDER BY s_nationkey) AS d, ntile(4) OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) AS q FROM supplier")
sql_twin("op_window_lag", "SELECT m, n, n - lag(n) OVER (ORDER BY m) AS change FROM (SELECT year(l_shipdate) * 12 + month(l_shipdate) AS m, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY year(l_shipdate) * 12 + month(l_shipdate))")
sql_twin("op_window_rows", "SELECT event_id, sum(1) OVER (PARTITION BY event_type ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW) AS n FROM events", "SELECT event_id, CAST(sum(1) OVER (PARTITION BY event_type ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW) AS BIGINT) AS n FROM events")
sql_twin("op_window_range", "SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY user_id RANGE BETWEEN 10 PRECEDING AND CURRENT ROW) AS n FROM events")
sql_twin("op_topk", "SELECT l_partkey, count(DISTINCT l_suppkey % 16) AS sites FROM lineitem GROUP BY l_partkey ORDER BY sites DESC, l_partkey LIMIT 20")
sql_twin("op_topk_per_site", "SELECT site, l_partkey, n FROM (SELECT site, l_partkey, n, row_number() OVER (PARTITION BY site ORDER BY n DESC, l_partkey) AS r FROM (SELECT l_suppkey % 16 AS site, l_partkey, count(*) AS n FROM lineitem GROUP BY l_suppkey % 16, l_partkey)) WHERE r <= 3")
sql_twin("op_sort_limit", "SELECT o_orderkey, o_custkey FROM orders ORDER BY o_orderkey DESC LIMIT 25")
A, B = ("SELECT l_partkey FROM lineitem WHERE l_suppkey % 16 = 0", "SELECT l_partkey FROM lineitem WHERE l_suppkey % 16 = 1")
sql_twin("op_union", f"{A} UNION {B}")
sql_twin("op_intersect", f"{A} INTERSECT {B}")
sql_twin("op_except", f"{A} EXCEPT {B}")
sql_twin("op_string", "SELECT page_id, upper(substr(url, 1, 5)) AS scheme, length(trim(url)) AS n, concat_ws('-', 'p', page_id) AS tag, md5(url) AS digest FROM pages")
sql_twin("op_date", "SELECT o_orderkey, date_format(o_orderdate, 'yyyy-MM') AS month, cast(date_trunc('month', o_orderdate) AS date) AS first_day, year(o_orderdate) AS y FROM orders", "SELECT o_orderkey, strftime(o_orderdate, '%Y-%m') AS month, CAST(date_trunc('month', o_orderdate) AS DATE) AS first_day, CAST(year(o_orderdate) AS INT) AS y FROM orders")
sql_twin("op_math", "SELECT p_partkey, round(ln(p_partkey), 9) AS l, CAST(pow(p_partkey % 10, 2) AS BIGINT) AS sq, CAST(ceil(p_partkey / 7.0) AS BIGINT) AS c FROM part WHERE p_partkey > 0")
sql_twin("op_array", "SELECT l_orderkey, array_join(array_sort(collect_set(CAST(l_suppkey % 16 AS STRING))), ',') AS sites FROM lineitem GROUP BY l_orderkey", "SELECT l_orderkey, array_to_string(list_sort(list(DISTINCT CAST(l_suppkey % 16 AS VARCHAR))), ',') AS sites FROM lineitem GROUP BY l_orderkey")
sql_twin("op_map", "SELECT user_id, map_from_entries(collect_list(struct(event_type, n)))['click'] AS clicks FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY user_id, event_type) GROUP BY user_id", "SELECT user_id, sum(n)::BIGINT AS clicks FROM (SELECT user_id, CASE WHEN event_type = 'click' THEN 1 END AS n FROM events) GROUP BY user_id")
sql_twin("op_json", "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
sql_twin("op_url", "SELECT page_id, parse_url(url, 'HOST') AS host FROM pages", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host FROM pages")
sql_twin("op_bits", "SELECT l_suppkey % 16 AS site, bit_or(shiftleft(1L, CAST(l_partkey % 60 AS INT))) AS ored, bit_count(bit_or(shiftleft(1L, CAST(l_partkey % 60 AS INT)))) AS n FROM lineitem GROUP BY l_suppkey % 16", "SELECT l_suppkey % 16 AS site, bit_or(1::BIGINT << CAST(l_partkey % 60 AS INT)) AS ored, CAST(bit_count(bit_or(1::BIGINT << CAST(l_partkey % 60 AS INT))) AS INT) AS n FROM lineitem GROUP BY l_suppkey % 16")


@query(f"{B3} SELECT wire FROM (SELECT DISTINCT wire FROM wires) WHERE wire % 100 < 5")
def op_sample_hash(spark, sf_dir):
    """A sample by hash: the same values at every site and every run."""
    members = W.sixteen(spark, sf_dir)
    return wires(members, plan_spec(members)).select("wire").distinct().filter(F.pmod("wire", F.lit(100)) < 5)


@query(f"{B3} SELECT submitter, wire, other FROM ({TRUTH})")
def op_sql_udf(spark, sf_dir):
    """The same match as SQL text with inlined SQL functions."""
    load(spark, sf_dir, "lineitem").createOrReplaceTempView("lineitem")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION site_wire(item STRING) RETURNS BIGINT RETURN CAST(conv(substring(sha2(concat('k', item), 256), 1, 8), 16, 10) AS BIGINT)")
    return spark.sql(f"WITH w AS (SELECT DISTINCT {SITE} AS site, site_wire(concat_ws('|', CAST(l_partkey AS STRING), {W.DAY})) AS wire FROM lineitem) SELECT a.site AS submitter, a.wire, b.site AS other FROM w a JOIN w b ON a.wire = b.wire AND a.site <> b.site")


@query(f"{B3} SELECT b.wire, b.site AS submitter, a.site AS told FROM wires a JOIN wires b ON a.wire = b.wire AND a.site <= b.site WHERE b.wire IN (SELECT wire FROM wires GROUP BY wire HAVING count(*) > 1) AND b.site <> (SELECT min(site) FROM wires c WHERE c.wire = b.wire)")
def op_udtf_arrivals(spark, sf_dir):
    """The fan-out of arrivals by a table function over submitter lists."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="submitter string, told string")
    class Arrivals:
        def eval(self, submitters):
            for j in range(1, len(submitters)):
                for told in submitters[: j + 1]:
                    yield submitters[j], told

    spark.udtf.register("expand_arrivals", Arrivals)
    members = W.sixteen(spark, sf_dir)
    exact.hash_table(wires(members, plan_spec(members))).filter(F.size("submitters") > 1).createOrReplaceTempView("setmatch_table")
    return spark.sql("SELECT wire, submitter, told FROM setmatch_table, LATERAL expand_arrivals(submitters)")


sql_twin("op_window_tumbling", "SELECT date_format(window.start, 'yyyy-MM-dd HH:mm:ss') AS start, event_type, count(*) AS n FROM events GROUP BY window(ts, '6 hours'), event_type", "SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2024-01-01'), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
sql_twin("op_window_sliding", "SELECT date_format(window.start, 'yyyy-MM-dd') AS start, count(*) AS n FROM events GROUP BY window(ts, '7 days', '1 day') ", "SELECT strftime(d, '%Y-%m-%d') AS start, count(*) AS n FROM (SELECT date_trunc('day', ts) - to_days(CAST(unnest(range(7)) AS INT)) AS d FROM events) GROUP BY 1")
sql_twin("op_window_session", "SELECT user_id, date_format(session_window.start, 'yyyy-MM-dd HH:mm:ss') AS start, count(*) AS n FROM events GROUP BY user_id, session_window(ts, '4 hours')", "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT user_id, ts, event_id, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 4 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")

