"""One query for each method, variant, baseline, measure and operator, each with the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads as W
from .functions import sizing as Z
from .functions.hashing import raw_indices, wire_hash
from .operators import aging, bloom, exact, filters, notify, round_blocks
from .operators.watchset import arrival, plan_spec, staged, wires
from .sources.tables import load

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
#: SQL that covers a part of what its query does, or a smaller setting; no oracle of the whole.
PARTS: dict[str, str] = {}


def query(sql: str | None, part: str | None = None):
    def keep(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        if part:
            PARTS[f.__name__] = part
        return f

    return keep


# SQL of the relational oracle: distinct bits in place of words, an item is positive where all its index rows meet.

N_PRIME = {
    "log": "CAST(pow(2, round(log2(nh))) AS BIGINT)",
    "up": "CAST(pow(2, ceil(log2(nh))) AS BIGINT)",
    "down": "CAST(pow(2, floor(log2(nh))) AS BIGINT)",
    "nearest": "CAST(CASE WHEN nh - pow(2, floor(log2(nh))) < 2 * pow(2, floor(log2(nh))) - nh THEN pow(2, floor(log2(nh))) ELSE 2 * pow(2, floor(log2(nh))) END AS BIGINT)",
}


def base(members: str, sizing: str = "nested", rounding: str = "log", factor: int = 1, pow2: bool = False, n_hat: str = "ceil(avg(n))") -> str:
    np = f"greatest(8, {factor} * {N_PRIME[rounding]})"
    m = "8 * nh" if sizing == "plain" else f"8 * {np}"
    c = "CAST(pow(2, ceil(log2(c))) AS BIGINT)" if pow2 else "c"
    return f"""WITH members AS ({members}),
sites AS (SELECT site, row_number() OVER (ORDER BY site) - 1 AS seq FROM (SELECT DISTINCT site FROM members)),
wires AS MATERIALIZED (SELECT DISTINCT site, CAST('0x' || substr(sha256('k' || item), 1, 8) AS BIGINT) AS wire FROM members),
sz AS (SELECT CAST({n_hat} AS BIGINT) AS nh, count(*) AS c FROM (SELECT site, count(*) AS n FROM members GROUP BY site)),
spec AS MATERIALIZED (SELECT nh, c, {np} AS np, greatest(64, {m}) AS m, 8 * {c} * {np} AS mm FROM sz),
idx AS MATERIALIZED (SELECT wire, i, CAST('0x' || substr(sha256(CAST(wire AS VARCHAR)), 1 + 10 * i, 10) AS BIGINT) AS x FROM (SELECT DISTINCT wire FROM wires), (SELECT unnest(range(6)) AS i)),
ix AS MATERIALIZED (SELECT wire, i, x % m AS s, x % mm AS g FROM idx, spec),
sbits AS MATERIALIZED (SELECT DISTINCT site, s AS bit FROM wires JOIN ix USING (wire)),
mbits AS MATERIALIZED (SELECT g AS bit, min(seq) AS f, max(seq) AS l FROM wires JOIN ix USING (wire) JOIN sites USING (site) GROUP BY 1)
"""


def hits(where: str, source: str = "wires") -> str:
    return f"SELECT w.site AS submitter, w.wire, b.site AS other FROM {source} w JOIN ix USING (wire) JOIN sbits b ON b.bit = s WHERE {where} GROUP BY 1, 2, 3 HAVING count(*) = 6"


def left(rule: str) -> str:
    return f"SELECT w.site, w.wire FROM wires w JOIN ix USING (wire) JOIN sites p ON p.site = w.site JOIN mbits b ON b.bit = g WHERE {rule} GROUP BY 1, 2 HAVING count(*) = 6"


NOT_SELF, EARLIER = "b.site <> w.site", "b.site < w.site"
TRUTH = "SELECT a.site AS submitter, a.wire, b.site AS other FROM wires a JOIN wires b ON a.wire = b.wire AND a.site <> b.site"
B3 = base(W.SIXTEEN_SQL)
B3P = base(W.SIXTEEN_SQL, "plain")
B2 = base(W.MODERATE_SQL)
TWO = f"lft AS MATERIALIZED ({left('f < l')}), two AS ({hits(NOT_SELF, 'lft')})"


def w3(spark, sf_dir, **options):
    members = W.sixteen(spark, sf_dir)
    spec = plan_spec(members, **options)
    return staged(wires(members, spec)), spec


def w2(spark, sf_dir, **options):
    members = W.moderate(spark, sf_dir)
    spec = plan_spec(members, **options)
    return staged(wires(members, spec)), spec


# Building blocks


@query(f"SELECT site, count(*) AS n FROM ({W.SIXTEEN_SQL}) GROUP BY site")
def watchset_sizes(spark, sf_dir):
    return W.sixteen(spark, sf_dir).groupBy("site").agg(F.count(F.lit(1)).alias("n"))


@query(f"{B3} SELECT site, wire FROM wires")
def wire_hash_values(spark, sf_dir):
    return w3(spark, sf_dir)[0]


@query(f"{B3} SELECT wire, i, x FROM idx")
def bit_indices_k6(spark, sf_dir):
    values, _ = w3(spark, sf_dir)
    return values.select("wire").distinct().select("wire", F.posexplode(raw_indices(F.col("wire"), 6)).alias("i", "x")).select("wire", F.col("i").cast("bigint").alias("i"), "x")


@query(f"{B3} SELECT site, count(*) AS n_bits, CAST(sum(bit) AS BIGINT) AS sum_bits FROM sbits GROUP BY site")
def filter_words_site(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    return filters.set_bits(filters.build_filters(values, spec.site_bits, spec)).groupBy("site").agg(F.count(F.lit(1)).alias("n_bits"), F.sum("bit").alias("sum_bits"))


@query(f"{B3} SELECT site, count(*) AS n_bits FROM sbits GROUP BY site")
def filter_bitmap_count(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    return filters.bitmap_filters(values, spec.site_bits, spec).groupBy("site").agg(F.sum(F.bitmap_count("bitmap")).cast("bigint").alias("n_bits"))


@query(f"{B3} SELECT site, round(count(*) / CAST(any_value(m) AS DOUBLE), 9) AS fill FROM sbits, spec GROUP BY site")
def filter_fill_ratio(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    return filters.fill_ratio(filters.build_filters(values, spec.site_bits, spec), spec.site_bits).select("site", F.round("fill", 9).alias("fill"))


@query(f"{B3} SELECT count(DISTINCT bit) AS n_bits, CAST(sum(DISTINCT bit) AS BIGINT) AS sum_bits FROM sbits")
def filter_merge_or(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    merged = filters.merge_filters(filters.build_filters(values, spec.site_bits, spec)).withColumn("site", F.lit("all"))
    return filters.set_bits(merged).agg(F.count(F.lit(1)).alias("n_bits"), F.sum("bit").alias("sum_bits"))


@query(f"{B3} SELECT site, count(*) AS n_bits, CAST(sum(bit) AS BIGINT) AS sum_bits FROM sbits GROUP BY site")
def filter_fold(spark, sf_dir):
    """Each site's set in a filter of master size, folded to site size: the site's own filter."""
    values, spec = w3(spark, sf_dir)
    folded = filters.fold(filters.build_filters(values, spec.master_bits, spec), spec.site_bits)
    return filters.set_bits(folded).groupBy("site").agg(F.count(F.lit(1)).alias("n_bits"), F.sum("bit").alias("sum_bits"))


DELETES = f"SELECT lpad(CAST(s_nationkey AS VARCHAR), 3, '0') AS site, concat_ws('|', l_partkey, {W.DAY_SQL}) AS item, min(CAST(l_returnflag = 'R' AS INT)) AS gone FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2"
GONE = f"gone AS (SELECT site, CAST('0x' || substr(sha256('k' || item), 1, 8) AS BIGINT) AS wire, min(gone) AS gone FROM ({DELETES}) GROUP BY 1, 2)"


def updates(spark, sf_dir, spec):
    """Adds of all, then deletes of those whose every sighting was returned."""
    df = W.nations(spark, sf_dir)
    held = df.groupBy(F.expr("lpad(cast(s_nationkey as string), 3, '0')").alias("site"), F.concat_ws("|", F.col("l_partkey").cast("string"), F.expr(W.DAY)).alias("item")).agg(F.min(F.col("l_returnflag") == "R").alias("gone"))
    held = held.groupBy("site", wire_hash(F.col("item"), spec.key, spec.wire_bits).alias("wire")).agg(F.min("gone").alias("gone"))
    adds = held.select("site", "wire", F.lit("add").alias("op"), F.lit(1).alias("seq"))
    return adds.unionByName(held.filter("gone").select("site", "wire", F.lit("del").alias("op"), F.lit(2).alias("seq")))


@query(f"{B2}, {GONE} SELECT site, count(*) AS n_bits, CAST(sum(bit) AS BIGINT) AS sum_bits FROM (SELECT DISTINCT site, x % m AS bit FROM gone JOIN idx USING (wire), spec WHERE gone = 0) GROUP BY site")
def counting_filter(spark, sf_dir):
    """After the deletes a counting filter equals one built anew."""
    _, spec = w2(spark, sf_dir)
    counted = filters.counting_filter(updates(spark, sf_dir, spec), spec.site_bits, spec).filter("count > 0")
    return counted.groupBy("site").agg(F.count(F.lit(1)).alias("n_bits"), F.sum("bit").alias("sum_bits"))


@query(f"{B3} SELECT site, count(*) AS found FROM wires GROUP BY site")
def filter_query_members(spark, sf_dir):
    """Members are always found: each site's own bit is in the mask of its items."""
    values, spec = w3(spark, sf_dir)
    numbers = arrival(values)
    hits = bloom.probe(values.join(F.broadcast(numbers), "site"), filters.slices(values, numbers, spec.site_bits, spec), spec.site_bits, spec, spec.sites)
    own = (F.floor(F.col("seq") / 64) == F.col("grp")) & (F.call_function("getbit", F.col("mask"), F.pmod("seq", F.lit(64)).cast("int")) == 1)
    return hits.filter(own).groupBy("site").agg(F.count(F.lit(1)).alias("found"))


# Sizing, for the sites of the sixteen-site workload

SIZES_SQL = f"(SELECT site, count(*) AS n FROM ({W.SIXTEEN_SQL}) GROUP BY site)"


def sizes(spark, sf_dir) -> DataFrame:
    return W.sixteen(spark, sf_dir).groupBy("site").agg(F.count(F.lit(1)).alias("n"))


def by_size(spark, sf_dir, schema: str, made: Callable[[int], list[tuple]]) -> DataFrame:
    """Rows made from the number of a site's items; as many numbers as there are sites reach the driver."""
    rows = [(r["site"], *x) for r in sizes(spark, sf_dir).collect() for x in made(r["n"])]
    return spark.createDataFrame(rows, f"site string, {schema}")


def rates_sql(digits: int) -> str:
    return f"SELECT site, b AS bits_per_item, k, round(pow(1 - pow(1 - 1.0 / (b * n), CAST(k AS DOUBLE) * n), k), {digits}) AS rate FROM {SIZES_SQL}, (SELECT unnest(range(4, 33, 4)) AS b), (SELECT unnest(range(1, 13)) AS k)"


GRID_SQL = "SELECT b AS bits_per_item, k, round(pow(1 - pow(1 - 1.0 / (b * 4096), CAST(k AS DOUBLE) * 4096), k), 9) AS rate FROM (SELECT unnest(range(4, 33, 4)) AS b), (SELECT unnest(range(1, 13)) AS k)"


@query(rates_sql(9))
def sizing_fpr_grid(spark, sf_dir):
    """The rate of each site's filter over bits an item and k."""
    grid = spark.range(4, 33, 4).withColumnRenamed("id", "bits_per_item").crossJoin(spark.range(1, 13).withColumnRenamed("id", "k"))
    each = sizes(spark, sf_dir).join(F.broadcast(grid), F.lit(True)).withColumn("m", (F.col("bits_per_item") * F.col("n")).cast("double"))
    return each.selectExpr("site", "bits_per_item", "k", f"round({Z.FPR_SQL}, 9) as rate")


@query(f"SELECT site, bits_per_item, round(bits_per_item * ln(2), 9) AS best, arg_min(k, rate) AS whole FROM ({rates_sql(15)}) GROUP BY 1, 2")
def sizing_best_k(spark, sf_dir):
    """The best number of hashes at each number of bits an item, and the best whole one for each site's items."""
    return by_size(spark, sf_dir, "bits_per_item bigint, best double, whole bigint", lambda n: [(b, round(Z.best_k(b, 1), 9), Z.best_whole_k(b * n, n, 12)) for b in range(4, 33, 4)])


@query(f"SELECT site, 8 * n AS bits, x AS n, round(1 - pow(1 - 1.0 / (8 * n), 6 * x), 6) AS p, round(6 * x * (1 - pow(1 - 1.0 / (8 * n), 6 * x)), 4) AS hits, round(8 * n / CAST(x AS DOUBLE), 6) AS bits_per_item FROM (SELECT site, n, min(x) AS x FROM (SELECT site, n, unnest(range(1, CAST(2 * sqrt(8 * n / 6.0) AS BIGINT) + 50)) AS x FROM {SIZES_SQL}) WHERE 6 * x * (1 - pow(1 - 1.0 / (8 * n), 6 * x)) >= 6 GROUP BY 1, 2)")
def sizing_pure_limit(spark, sf_dir):
    """The least number of items with which bare filters of each site's size are confused."""
    def limit(n: int) -> list[tuple]:
        m = 8 * n
        x = Z.max_items_unconfusable(m, 6) + 1
        return [(m, x, round(Z.fill_probability(m, 6, x), 6), round(Z.expected_hits(m, 6, x), 4), round(m / x, 6))]

    return by_size(spark, sf_dir, "bits bigint, n bigint, p double, hits double, bits_per_item double", limit)


@query(f"SELECT site, n, round(6 * (3 + log2(n)), 9) AS bits, round(6 * (3 + log2(n)) / 32, 9) AS growth FROM {SIZES_SQL}")
def sizing_rehash_bits(spark, sf_dir):
    """Bits of a long hash for each site's items, beside the wire's 32."""
    return by_size(spark, sf_dir, "n bigint, bits double, growth double", lambda n: [(n, round(Z.rehash_bits(n), 9), round(Z.rehash_bits(n) / 32, 9))])


@query(f"SELECT site, kind, round(each * n, 3) AS table_bits, 32.0 * CAST(n AS DOUBLE) AS filter_bits, round(32 / each, 9) AS ratio FROM {SIZES_SQL}, (VALUES ('open', CAST(128 AS DOUBLE)), ('chained', 64 / 0.75 + 64)) t(kind, each)")
def sizing_memory_table(spark, sf_dir):
    """Bits of each site's items in tables with submitters and in both filter levels with twice the items."""
    return by_size(spark, sf_dir, "kind string, table_bits double, filter_bits double, ratio double", lambda n: [(kind, round(Z.hash_table_bits(n, kind), 3), float(Z.two_level_bits(1, 2 * n)), round(Z.two_level_bits(1, 2 * n) / Z.hash_table_bits(n, kind), 9)) for kind in ("open", "chained")])


@query("SELECT k, min(b) AS bits_per_item FROM (" + GRID_SQL.replace("range(4, 33, 4)", "range(1, 200)").replace("AS bits_per_item", "AS b").replace(", 9) AS rate", ", 15) AS rate") + ") WHERE rate <= 0.02 GROUP BY k")
def sizing_tradeoff(spark, sf_dir):
    """Least whole bits an item for a rate of 2 % at each k."""
    rows = [(k, -(-Z.min_bits(4096, k, 0.02) // 4096)) for k in range(1, 13)]
    return spark.createDataFrame(rows, "k bigint, bits_per_item bigint")


# Exact methods


@query(f"WITH members AS ({W.MODERATE_SQL}), held AS (SELECT item, list_sort(list(site)) AS sites FROM members GROUP BY item) SELECT m.site, m.item, len(sites) - 1 AS n_other, array_to_string(list_filter(sites, lambda x: x <> m.site), ',') AS others FROM members m JOIN held USING (item)")
def central_augment(spark, sf_dir):
    return exact.central_augment(W.moderate(spark, sf_dir)).withColumn("others", F.array_join("others", ","))


@query(f"{B3} {TRUTH}")
def plain_match_snapshot(spark, sf_dir):
    return exact.plain_match(w3(spark, sf_dir)[0])


@query(f"{B3} SELECT b.wire, p.seq AS seq, b.site AS submitter, string_agg(a.site, ',' ORDER BY a.site) AS earlier FROM wires b JOIN sites p ON p.site = b.site JOIN wires a ON a.wire = b.wire AND a.site < b.site GROUP BY 1, 2, 3")
def plain_match_arrival(spark, sf_dir):
    values, _ = w3(spark, sf_dir)
    return exact.plain_arrival(values, arrival(values)).withColumn("earlier", F.array_join("earlier", ","))


@query(f"{B2}, {GONE} SELECT a.site AS submitter, a.wire, b.site AS other FROM gone a JOIN gone b ON a.wire = b.wire AND a.site <> b.site WHERE a.gone = 0 AND b.gone = 0")
def plain_update_delete(spark, sf_dir):
    _, spec = w2(spark, sf_dir)
    return exact.plain_match(exact.apply_updates(updates(spark, sf_dir, spec)))


@query(f"SELECT subscribers, count(*) AS channels FROM (SELECT item, count(*) AS subscribers FROM ({W.MODERATE_SQL}) GROUP BY item) GROUP BY subscribers")
def channel_plan(spark, sf_dir):
    return exact.channel_plan(W.moderate(spark, sf_dir))


@query(f"WITH members AS ({W.MODERATE_SQL}), policy AS (SELECT lpad(CAST(a.n_nationkey AS VARCHAR), 3, '0') AS site, lpad(CAST(b.n_nationkey AS VARCHAR), 3, '0') AS may_see FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey) SELECT a.site AS publisher, b.site AS subscriber, a.item FROM members a JOIN members b ON a.item = b.item AND a.site <> b.site JOIN policy ON policy.site = a.site AND may_see = b.site")
def trusted_route(spark, sf_dir):
    """A site's items go to sites of its own region only."""
    n = load(spark, sf_dir, "nation").select(F.expr("lpad(cast(n_nationkey as string), 3, '0')").alias("site"), "n_regionkey")
    return exact.trusted_route(W.moderate(spark, sf_dir), n.join(n.withColumnRenamed("site", "may_see"), "n_regionkey").select("site", "may_see"))


@query(f"SELECT site, item, count(*) AS n FROM ({W.SIGHTINGS_SQL}) GROUP BY 1, 2 HAVING count(*) >= 18")
def local_alerts(spark, sf_dir):
    return exact.local_alerts(W.sightings(spark, sf_dir), 18)


@query(f"{base(W.ALL_SHARED_SQL)} SELECT other_count, count(*) AS n FROM (SELECT wire, count(*) - 1 AS other_count FROM wires GROUP BY wire) GROUP BY other_count")
def plain_all_shared(spark, sf_dir):
    """Where everybody holds everything, lists suffice: no pairs are made."""
    members = W.all_shared(spark, sf_dir)
    return exact.hash_table(wires(members, plan_spec(members))).groupBy((F.size("submitters") - 1).cast("bigint").alias("other_count")).agg(F.count(F.lit(1)).alias("n"))


# Bloom methods


@query(f"{B3P} SELECT a.site AS a, b.site AS b, count(*) AS common_bits, count(*) >= 6 AS suspect FROM sbits a JOIN sbits b ON a.bit = b.bit AND a.site < b.site GROUP BY 1, 2")
def pure_pairs(spark, sf_dir):
    values, spec = w3(spark, sf_dir, sizing="plain")
    return bloom.pure_compare(filters.build_filters(values, spec.site_bits, spec), spec.k)


SPARSE = base(W.RARE_SQL) + ", few AS (SELECT site, wire FROM (SELECT site, wire, row_number() OVER (PARTITION BY site ORDER BY wire) AS r FROM wires) WHERE r <= 200), fb AS (SELECT DISTINCT site, x % 262144 AS bit FROM few JOIN idx USING (wire))"


@query(None, part=f"{SPARSE} SELECT a.site AS a, b.site AS b, count(*) AS common_bits, count(*) >= 6 AS suspect FROM fb a JOIN fb b ON a.bit = b.bit AND a.site < b.site GROUP BY 1, 2 HAVING count(*) > 0")
def pure_pairs_sparse(spark, sf_dir):
    """All items in filters so large that the fullest site's are sparse: common bits by chance stay near the expected handful."""
    members = W.rare(spark, sf_dir)
    spec = plan_spec(members, n_hat="max")
    spec = replace(spec, wire_bits=60) if spec.n_hat**2 > 1 << spec.wire_bits else spec  # else wires of two sites are equal by chance
    return bloom.pure_compare_sparse(wires(members, spec), Z.unconfusable_bits(spec.n_hat, spec.k), spec)


@query(f"{B3P} {hits(NOT_SELF)}")
def hybrid_match(spark, sf_dir):
    values, spec = w3(spark, sf_dir, sizing="plain")
    return bloom.hybrid_match(values, spec)


@query(f"{B3P} {hits(NOT_SELF)}")
def hybrid_match_shuffled(spark, sf_dir):
    """The same by the strategy for filters too large to broadcast."""
    values, spec = w3(spark, sf_dir, sizing="plain")
    return bloom.hybrid_match(values, spec, strategy="shuffle")


@query(f"{B3P} {hits(EARLIER)}")
def hybrid_arrival(spark, sf_dir):
    values, spec = w3(spark, sf_dir, sizing="plain")
    return bloom.hybrid_match(values, spec, earlier=True)


@query(f"{B3P} SELECT submitter AS recipient, wire, string_agg(other, ',' ORDER BY other) AS sites FROM (SELECT submitter, wire, other FROM ({hits(NOT_SELF)}) UNION SELECT other, wire, submitter FROM ({hits(NOT_SELF)})) GROUP BY 1, 2")
def hybrid_tagged(spark, sf_dir):
    values, spec = w3(spark, sf_dir, sizing="plain")
    return notify.notify(bloom.hybrid_match(values, spec), "identities").withColumn("sites", F.array_join("sites", ","))


@query(f"{B3}, {TWO} SELECT * FROM two")
def two_stage_match(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    return bloom.two_stage_match(values, spec)


@query(f"{B3}, {TWO} SELECT * FROM two")
def two_stage_shuffled(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    return bloom.two_stage_match(values, spec, strategy="shuffle")


@query(f"{B2}, {TWO} SELECT * FROM two")
def two_stage_shared(spark, sf_dir):
    """Uneven sites whose number is no power of two."""
    values, spec = w2(spark, sf_dir)
    return bloom.two_stage_match(values, spec, "shared")


@query(f"{B3}, lft AS MATERIALIZED ({left('true')}) {hits(NOT_SELF, 'lft')}")
def two_stage_included(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    return bloom.two_stage_match(values, spec, "included")


@query(f"{B3}, lft AS MATERIALIZED ({left('f < p.seq')}) {hits(EARLIER, 'lft')}")
def two_stage_arrival(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    return bloom.two_stage_match(values, spec, "arrival")


@query(f"{base(W.SIXTEEN_SQL, factor=2)}, {TWO} SELECT * FROM two")
def two_stage_double_n(spark, sf_dir):
    values, spec = w3(spark, sf_dir, factor=2)
    return bloom.two_stage_match(values, spec)


@query(f"{base(W.MODERATE_SQL, pow2=True, rounding='nearest')}, {TWO} SELECT * FROM two")
def two_stage_any_sites(spark, sf_dir):
    """The number of sites rounded up to a power of two: both reductions are masks."""
    values, spec = w2(spark, sf_dir, pow2_sites=True, rounding="nearest")
    return bloom.two_stage_match(values, spec)


@query(f"{B3} SELECT 'shared' AS mode, count(*) AS n FROM ({left('f < l')}) UNION ALL SELECT 'arrival', count(*) FROM ({left('f < p.seq')}) UNION ALL SELECT 'included', count(*) FROM ({left('true')})")
def master_survivors(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    numbers = arrival(values)
    items, master = values.join(F.broadcast(numbers), "site"), bloom.master_bits(values, numbers, spec)
    parts = [bloom.survivors(items, master, spec, mode).agg(F.count(F.lit(1)).alias("n")).select(F.lit(mode).alias("mode"), "n") for mode in ("shared", "arrival", "included")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


SHARD = "w.wire % 16"


@query(f"""{B3}, e AS (SELECT site, seq, wire, wire % 16 AS shard, x FROM wires JOIN sites USING (site) JOIN idx USING (wire)),
mb AS (SELECT shard, x % (mm // 16) AS bit FROM e, spec GROUP BY 1, 2 HAVING min(seq) < max(seq)),
lf AS (SELECT site, seq, e.shard, wire FROM (SELECT e.*, x % (mm // 16) AS g FROM e, spec) e JOIN mb ON mb.shard = e.shard AND mb.bit = g GROUP BY 1, 2, 3, 4 HAVING count(*) = 6),
sb AS (SELECT DISTINCT shard, site, x % (m // 16) AS bit FROM e, spec)
SELECT lf.site AS submitter, lf.wire, sb.site AS other FROM (SELECT lf.*, x % (m // 16) AS s FROM lf JOIN idx USING (wire), spec) lf JOIN sb ON sb.shard = lf.shard AND sb.bit = s WHERE sb.site <> lf.site GROUP BY 1, 2, 3 HAVING count(*) = 6""")
def sharded_two_stage(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    return bloom.sharded_two_stage(values, spec, 16)


@query(f"{B3} SELECT a.wire % 16 AS shard, count(*) AS matches FROM wires a JOIN wires b ON a.wire = b.wire AND a.site <> b.site GROUP BY 1")
def sharded_plain(spark, sf_dir):
    values, _ = w3(spark, sf_dir)
    return exact.plain_match(values).groupBy(bloom.shard_of(F.col("wire"), 16).alias("shard")).agg(F.count(F.lit(1)).alias("matches"))


def _lines(spark, sf_dir):
    subscribed, published = W.text_lines(spark, sf_dir, "benchmark", None), W.text_lines(spark, sf_dir, "documents", "source")
    spec = plan_spec(subscribed)
    return wires(subscribed, spec), wires(published, spec), spec


BASE_LINES = base(W.BENCHMARK_LINES_SQL) + f", pub AS (SELECT DISTINCT CAST('0x' || substr(sha256('k' || item), 1, 8) AS BIGINT) AS wire FROM ({W.DOCUMENT_LINES_SQL})), pidx AS (SELECT wire, i, CAST('0x' || substr(sha256(CAST(wire AS VARCHAR)), 1 + 10 * i, 10) AS BIGINT) AS x FROM pub, (SELECT unnest(range(6)) AS i))"
IN_FILTER = "SELECT b.site AS subscriber, wire FROM (SELECT wire, x % m AS s FROM pidx, spec) JOIN sbits b ON b.bit = s GROUP BY 1, 2 HAVING count(*) = 6"


@query(f"{BASE_LINES} {IN_FILTER}")
def subscribe_benchmark(spark, sf_dir):
    """Benchmark lines subscribe by their filter alone, document lines are published."""
    subscribed, published, spec = _lines(spark, sf_dir)
    return bloom.subscribe(published, subscribed, spec)


@query(f"{BASE_LINES} SELECT wire FROM ({IN_FILTER})")
def route_eq(spark, sf_dir):
    subscribed, published, spec = _lines(spark, sf_dir)
    return bloom.route(published.select("wire").distinct(), F.col("wire"), subscribed, spec.site_bits, spec)


@query(f"{BASE_LINES} SELECT wire FROM pub WHERE wire NOT IN (SELECT wire FROM ({IN_FILTER}))")
def route_ne(spark, sf_dir):
    subscribed, published, spec = _lines(spark, sf_dir)
    return bloom.route(published.select("wire").distinct(), F.col("wire"), subscribed, spec.site_bits, spec, equal=False)


# Aging: the primary in each round as the values since the swap before the last

DUE = {"all_submitted": "len(seen2) >= c", "timer": "since2 >= 3", "either": "len(seen2) >= c OR since2 >= 3", "never": "false"}


def rounds_sql(members: str, policy: str) -> str:
    """Swaps by recursion over the rounds; ``win``: the first round whose values the primary holds; ``frc``: publications in force."""
    return f"""WITH RECURSIVE members AS ({members}), wires AS MATERIALIZED (SELECT DISTINCT round, site, CAST('0x' || substr(sha256('k' || item), 1, 8) AS BIGINT) AS wire FROM members),
sz AS (SELECT CAST(ceil(avg(n)) AS BIGINT) AS nh, count(DISTINCT site) AS c FROM (SELECT round, site, count(*) AS n FROM wires GROUP BY 1, 2)), spec AS MATERIALIZED (SELECT c, nh, greatest(64, 8 * greatest(8, {N_PRIME["log"]})) AS m, 8 * c * greatest(8, {N_PRIME["log"]}) AS mm FROM sz),
idx AS MATERIALIZED (SELECT wire, CAST('0x' || substr(sha256(CAST(wire AS VARCHAR)), 1 + 10 * i, 10) AS BIGINT) AS x FROM (SELECT DISTINCT wire FROM wires), (SELECT unnest(range(6)) AS i)),
e AS MATERIALIZED (SELECT round, site, wire, x % mm AS bit, x % m AS low FROM wires JOIN idx USING (wire), spec), mb AS (SELECT DISTINCT round AS made, bit FROM e),
subs AS (SELECT round, list(DISTINCT site) AS ss, row_number() OVER (ORDER BY round) AS no FROM wires GROUP BY round),
st AS (SELECT CAST(1 AS BIGINT) AS no, CAST([] AS VARCHAR[]) AS seen, CAST(0 AS BIGINT) AS since, CAST(NULL AS BIGINT) AS s1, CAST(NULL AS BIGINT) AS s2
UNION ALL SELECT no + 1, CASE WHEN due THEN [] ELSE seen2 END, CASE WHEN due THEN 0 ELSE since2 END, CASE WHEN due THEN round ELSE s1 END, CASE WHEN due THEN s1 ELSE s2 END
FROM (SELECT *, no > 1 AND ({DUE[policy]}) AS due FROM (SELECT st.no, subs.round, s1, s2, CASE WHEN st.no = 1 THEN seen ELSE list_distinct(seen || ss) END AS seen2, CASE WHEN st.no = 1 THEN 0 ELSE since + 1 END AS since2, c FROM st JOIN subs ON subs.no = st.no, spec))),
win AS (SELECT subs.round AS rnd, CASE WHEN s2 IS NOT NULL THEN s2 + 1 WHEN s1 IS NOT NULL THEN (SELECT round FROM subs WHERE no = 2) ELSE (SELECT min(round) FROM subs) END AS since FROM st JOIN subs ON subs.no = st.no),
pr AS MATERIALIZED (SELECT DISTINCT w.rnd, bit FROM mb JOIN win w ON made >= since AND made < w.rnd),
ps AS MATERIALIZED (SELECT round, site, wire FROM e JOIN pr ON pr.rnd = round AND pr.bit = e.bit GROUP BY 1, 2, 3 HAVING count(*) = 6),
frc AS MATERIALIZED (SELECT r.round AS rnd, w.site, max(w.round) AS made FROM subs r JOIN (SELECT DISTINCT round, site FROM wires) w ON w.round < r.round GROUP BY 1, 2)"""


PASSED = "SELECT CAST(r.round AS INT) AS round, coalesce(b.n, 0) AS set_bits, r.n AS submitted, coalesce(p.n, 0) AS passed FROM (SELECT round, count(*) AS n FROM wires GROUP BY round) r LEFT JOIN (SELECT rnd, count(*) AS n FROM pr GROUP BY rnd) b ON b.rnd = r.round LEFT JOIN (SELECT round, count(*) AS n FROM ps GROUP BY round) p ON p.round = r.round"
REPORTED = """, sb AS (SELECT DISTINCT rnd, e.site, low AS bit FROM frc JOIN e ON e.round = made AND e.site = frc.site),
rep AS MATERIALIZED (SELECT ps.round, ps.site, ps.wire, sb.site AS other FROM ps JOIN e ON e.round = ps.round AND e.site = ps.site AND e.wire = ps.wire JOIN sb ON sb.rnd = ps.round AND sb.bit = e.low WHERE sb.site <> ps.site GROUP BY 1, 2, 3, 4 HAVING count(*) = 6),
tru AS MATERIALIZED (SELECT w.round, w.site, w.wire, v.site AS other FROM wires w JOIN frc ON frc.rnd = w.round AND frc.site <> w.site JOIN wires v ON v.round = frc.made AND v.site = frc.site AND v.wire = w.wire)
SELECT CAST(r.round AS INT) AS round, r.n AS submitted, coalesce(p.n, 0) AS passed, coalesce(q.n, 0) AS reported, coalesce(q.n, 0) - coalesce(h.n, 0) AS false_matches, coalesce(t.n, 0) - coalesce(h.n, 0) AS missed FROM (SELECT round, count(*) AS n FROM wires GROUP BY round) r LEFT JOIN (SELECT round, count(*) AS n FROM ps GROUP BY round) p USING (round) LEFT JOIN (SELECT round, count(*) AS n FROM rep GROUP BY round) q USING (round) LEFT JOIN (SELECT round, count(*) AS n FROM tru GROUP BY round) t USING (round) LEFT JOIN (SELECT rep.round, count(*) AS n FROM rep JOIN tru USING (round, site, wire, other) GROUP BY 1) h USING (round)"""


def _rounds(members):
    """The submissions (round, site, wire) and the sizes for them."""
    per = members.groupBy("round", "site").agg(F.count_distinct(wire_hash(F.col("item"))).alias("n")).agg(F.ceil(F.avg("n")).alias("n"), F.count_distinct("site").alias("c")).first()
    return members.select("round", "site", wire_hash(F.col("item")).alias("wire")).distinct(), Z.FilterSpec(n_hat=int(per["n"] or 1), sites=per["c"] or 1)


POLICIES = {"all_submitted": aging.Policy("all_submitted"), "timer": aging.Policy("timer", 3), "either": aging.Policy("either", 3), "never": aging.Policy("never")}


@query(f"{rounds_sql(W.MONTHLY_SQL, 'all_submitted')} {PASSED}")
def aging_rounds(spark, sf_dir):
    """The masters swap once all sites have published; here after every month, if every site has something."""
    return aging.master_rounds(*_rounds(W.monthly(spark, sf_dir)), POLICIES["all_submitted"])


@query(f"{rounds_sql(W.MONTHLY_SQL, 'timer')} {PASSED}")
def aging_timer(spark, sf_dir):
    """The masters swap every three rounds."""
    return aging.master_rounds(*_rounds(W.monthly(spark, sf_dir)), POLICIES["timer"])


@query(f"{rounds_sql(W.MONTHLY_SQL, 'either')} {PASSED}")
def aging_either(spark, sf_dir):
    """Whichever comes first."""
    return aging.master_rounds(*_rounds(W.monthly(spark, sf_dir)), POLICIES["either"])


@query(f"{rounds_sql(W.MONTHLY_SQL, 'never')} {PASSED}")
def aging_never(spark, sf_dir):
    """One ever-growing master."""
    return aging.master_rounds(*_rounds(W.monthly(spark, sf_dir)), POLICIES["never"])


def round_measures(spans: DataFrame, policy: aging.Policy) -> DataFrame:
    """Per round: submitted, through the primary, reported in the end, falsely so, and true matches that were missed."""
    return round_blocks.measures(spans.select("site", wire_hash(F.col("item")).alias("wire"), "first", "last"), policy)


@query(rounds_sql(W.MONTHLY_SQL, "timer") + REPORTED)
def acc_rounds(spark, sf_dir):
    """Disjoint rounds: the primary lets more through as it fills up within a swap period, the reported matches stay level."""
    return round_measures(W.monthly_spans(spark, sf_dir), POLICIES["timer"])


@query(rounds_sql(W.SLIDING_SQL, "timer") + REPORTED)
def acc_rounds_similar(spark, sf_dir):
    """Rounds that repeat most of what was published before: their own values are in the primary and pass it."""
    return round_measures(W.sliding_spans(spark, sf_dir), POLICIES["timer"])


@query(rounds_sql(W.MONTHLY_SQL, "never") + REPORTED)
def acc_rounds_never(spark, sf_dir):
    """Without aging the master ends up letting everything through, and matches are false as without a master."""
    return round_measures(W.monthly_spans(spark, sf_dir), POLICIES["never"])


# Notifications


def _told(spark, sf_dir):
    return exact.plain_match(w3(spark, sf_dir)[0])


@query(f"{B3} SELECT DISTINCT submitter AS recipient, wire FROM ({TRUTH})")
def notify_seen(spark, sf_dir):
    return notify.notify(_told(spark, sf_dir), "seen")


@query(f"{B3} SELECT submitter AS recipient, wire, count(*) AS n_sites FROM ({TRUTH}) GROUP BY 1, 2")
def notify_count(spark, sf_dir):
    return notify.notify(_told(spark, sf_dir), "count")


@query(f"{B3} SELECT submitter AS recipient, wire, string_agg(other, ',' ORDER BY other) AS sites FROM ({TRUTH}) GROUP BY 1, 2")
def notify_identities(spark, sf_dir):
    return notify.notify(_told(spark, sf_dir), "identities").withColumn("sites", F.array_join("sites", ","))


@query(f"{B3}, t AS (SELECT DISTINCT submitter AS recipient, wire FROM ({TRUTH})), z AS (SELECT greatest(64, CAST(pow(2, ceil(log2(8 * max(n)))) AS BIGINT)) AS m2 FROM (SELECT count(*) AS n FROM t GROUP BY recipient)) SELECT recipient, count(*) AS n_bits, CAST(sum(bit) AS BIGINT) AS sum_bits FROM (SELECT DISTINCT recipient, x % m2 AS bit FROM t JOIN idx USING (wire), z) GROUP BY 1")
def notify_filter(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    return filters.set_bits(notify.notify_as_filter(exact.plain_match(values), spec)).groupBy("recipient").agg(F.count(F.lit(1)).alias("n_bits"), F.sum("bit").alias("sum_bits"))


@query(f"{B3} SELECT count(*) AS \"values\", CAST(coalesce(sum(c * (c + 1) // 2 - 1), 0) AS BIGINT) AS messages FROM (SELECT wire, count(*) AS c FROM wires GROUP BY wire HAVING count(*) > 1)")
def arrival_messages(spark, sf_dir):
    return notify.arrival_messages(w3(spark, sf_dir)[0])


@query(f"{B3}, {TWO}, told AS (SELECT submitter AS recipient, wire FROM two UNION SELECT other, wire FROM two) SELECT recipient, wire FROM told WHERE (recipient, wire) IN (SELECT (site, wire) FROM wires)")
def recipient_verify(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    return notify.recipient_verify(notify.notify(bloom.two_stage_match(values, spec), "seen"), values)


@query(f"SELECT item, max(n >= 18) AS local_alert, count(*) > 1 AS collab_alert, NOT max(n >= 18) AND count(*) > 1 AS stealthy FROM (SELECT site, item, count(*) AS n FROM ({W.SIGHTINGS_SQL}) GROUP BY 1, 2) GROUP BY item")
def stealthy_escalation(spark, sf_dir):
    return notify.escalate(W.sightings(spark, sf_dir), 18)


RANGES_SQL = "SELECT DISTINCT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/]+(/[^?#]*)', 1) AS path FROM pages"
LEVELS_SQL = f"SELECT site, 0 AS level, host || path AS item FROM (SELECT split_part(path, '/', 2) AS site, host, path FROM ({RANGES_SQL})) UNION SELECT split_part(path, '/', 2), 1, host FROM ({RANGES_SQL}) UNION SELECT split_part(path, '/', 2), 2, regexp_extract(host, '([^.]+[.][^.]+)$', 1) FROM ({RANGES_SQL})"


@query(f"SELECT level, count(*) AS items, count(*) FILTER (WHERE n > 1) AS shared FROM (SELECT level, item, count(DISTINCT site) AS n FROM ({LEVELS_SQL}) GROUP BY 1, 2) GROUP BY level")
def range_levels(spark, sf_dir):
    """Ranges as items: path, host and domain each match by equality alone."""
    host, path = F.regexp_extract("url", "^[a-z]+://([^/]+)", 1), F.regexp_extract("url", "^[a-z]+://[^/]+(/[^?#]*)", 1)
    pages = load(spark, sf_dir, "pages").select(host.alias("host"), path.alias("path")).withColumn("site", F.get(F.split("path", "/"), F.lit(1)))
    levels = F.array(F.concat("host", "path"), F.col("host"), F.regexp_extract("host", "([^.]+[.][^.]+)$", 1))
    each = pages.select("site", F.posexplode(levels).alias("level", "item")).groupBy("level", "item").agg(F.count_distinct("site").alias("n"))
    return each.groupBy("level").agg(F.count(F.lit(1)).alias("items"), F.count_if(F.col("n") > 1).alias("shared"))


@query(f"WITH members AS ({W.RARE_SQL}), held AS (SELECT item, count(*) AS n FROM members GROUP BY item) SELECT CAST(sum(n) AS BIGINT) AS memberships, CAST(sum(CASE WHEN n > 1 THEN n ELSE 0 END) AS BIGINT) AS matched, round(sum(CASE WHEN n > 1 THEN n ELSE 0 END) / CAST(sum(n) AS DOUBLE), 9) AS rate FROM held")
def correlation_rate(spark, sf_dir):
    held = W.rare(spark, sf_dir).groupBy("item").agg(F.count(F.lit(1)).alias("n"))
    total, matched = F.sum("n"), F.coalesce(F.sum(F.when(F.col("n") > 1, F.col("n"))), F.lit(0))
    return held.agg(total.alias("memberships"), matched.alias("matched"), F.round(matched / total, 9).alias("rate"))


# Costs and accuracy


@query(f"{B3} SELECT site, 32 * count(*) AS wire_bits, any_value(m) AS filter_bits, CAST(round(6 * log2(8 * any_value(nh)) * count(*)) AS BIGINT) AS single_stage_bits FROM wires, spec GROUP BY site")
def cost_submission_bits(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    n = F.count(F.lit(1))
    return values.groupBy("site").agg((32 * n).alias("wire_bits"), F.lit(spec.site_bits).cast("bigint").alias("filter_bits"), F.round(n * Z.rehash_bits(spec.n_hat)).cast("bigint").alias("single_stage_bits"))


@query(f"{B3} SELECT 32 * count(*) AS seen, 64 * count(*) AS counted, CAST(sum(32 + 32 * n) AS BIGINT) AS identities, 8 * count(*) AS as_filter FROM (SELECT submitter, wire, count(*) AS n FROM ({TRUTH}) GROUP BY 1, 2)")
def cost_notification_bits(spark, sf_dir):
    told = notify.notify(_told(spark, sf_dir), "count")
    n = F.count(F.lit(1))
    return told.agg((32 * n).alias("seen"), (64 * n).alias("counted"), F.sum(32 + 32 * F.col("n_sites")).alias("identities"), (8 * n).alias("as_filter"))


@query(f"{B3} SELECT (SELECT 64 * count(DISTINCT wire) + 64 * count(*) FROM wires) AS open_table, (SELECT CAST(round(64 / 0.75 * count(DISTINCT wire)) AS BIGINT) + 64 * count(*) FROM wires) AS chained_table, 8 * c * nh AS hybrid, 16 * c * np AS two_level, 24 * c * np AS aging FROM spec")
def cost_memory_bits(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    own = values.agg(F.count_distinct("wire").alias("d"), F.count(F.lit(1)).alias("n"))
    return own.select((64 * F.col("d") + 64 * F.col("n")).alias("open_table"), (F.round(64 / 0.75 * F.col("d")).cast("bigint") + 64 * F.col("n")).alias("chained_table"), *(F.lit(int(v)).cast("bigint").alias(k) for k, v in (("hybrid", Z.hybrid_bits(spec.sites, spec.n_hat)), ("two_level", Z.two_level_bits(spec.sites, spec.n_prime)), ("aging", Z.aging_bits(spec.sites, spec.n_prime)))))


@query(f"{B3}, t AS (SELECT w.wire, w.site, s.site AS other, min(CASE WHEN b.bit IS NULL THEN i + 1 ELSE 6 END) AS tests FROM wires w JOIN ix USING (wire) JOIN sites s ON s.site <> w.site LEFT JOIN sbits b ON b.site = s.site AND b.bit = ix.s GROUP BY 1, 2, 3) SELECT other, CAST(sum(tests) AS BIGINT) AS tests, 6 * count(*) AS without_stop FROM t GROUP BY other")
def cost_bit_tests(spark, sf_dir):
    """Bit tests of the hybrid probe, stopping at the first zero bit."""
    values, spec = w3(spark, sf_dir)
    numbers = arrival(values)
    tests = bloom.bit_tests(values.join(F.broadcast(numbers), "site"), filters.slices(values, numbers, spec.site_bits, spec), numbers, spec.site_bits, spec)
    own = values.groupBy(F.col("site").alias("other")).agg(F.count(F.lit(1)).alias("own"))
    every = values.agg(F.count(F.lit(1)).alias("every"))
    return tests.join(own, "other").join(F.broadcast(every), F.lit(True)).select("other", "tests", (spec.k * (F.col("every") - F.col("own"))).alias("without_stop"))


@query(f"{B3} SELECT wire % 16 AS shard, count(*) AS n FROM wires GROUP BY 1")
def cost_shard_balance(spark, sf_dir):
    values, _ = w3(spark, sf_dir)
    return values.groupBy(bloom.shard_of(F.col("wire"), 16).alias("shard")).agg(F.count(F.lit(1)).alias("n"))


def false_sql(begin: str, found: str) -> str:
    return f"{begin}, truth AS ({TRUTH}), found AS ({found}) SELECT (SELECT count(*) FROM truth) AS true_matches, (SELECT count(*) FROM found) AS reported, (SELECT count(*) FROM found ANTI JOIN truth USING (submitter, wire, other)) AS false_matches, (SELECT count(*) FROM truth ANTI JOIN found USING (submitter, wire, other)) AS missed"


def false_counts(values: DataFrame, found: DataFrame) -> DataFrame:
    truth = exact.plain_match(values).withColumn("t", F.lit(1))
    both = found.withColumn("f", F.lit(1)).join(truth, ["submitter", "wire", "other"], "full")
    return both.agg(F.count("t").alias("true_matches"), F.count("f").alias("reported"), F.count_if(F.col("t").isNull()).alias("false_matches"), F.count_if(F.col("f").isNull()).alias("missed"))


@query(false_sql(B3P, hits(NOT_SELF)))
def acc_false_matches_hybrid(spark, sf_dir):
    values, spec = w3(spark, sf_dir, sizing="plain")
    return false_counts(values, bloom.hybrid_match(values, spec))


@query(false_sql(f"{B3}, {TWO}", "SELECT * FROM two"))
def acc_false_matches_two_stage(spark, sf_dir):
    values, spec = w3(spark, sf_dir)
    return false_counts(values, bloom.two_stage_match(values, spec))


@query(false_sql(f"{B2}, {TWO}", "SELECT * FROM two"))
def acc_false_matches_uneven(spark, sf_dir):
    values, spec = w2(spark, sf_dir)
    return false_counts(values, bloom.two_stage_match(values, spec))


@query(f"{B3}, h AS ({hits(NOT_SELF)}), t AS ({TRUTH}), fl AS (SELECT other AS site, count(*) AS n FROM (SELECT * FROM h ANTI JOIN t USING (submitter, wire, other)) GROUP BY 1), tr AS (SELECT other AS site, count(*) AS n FROM t GROUP BY 1), own AS (SELECT site, count(*) AS n FROM wires GROUP BY 1) SELECT own.site, round(coalesce(fl.n, 0) / CAST((SELECT count(*) FROM wires) - own.n - coalesce(tr.n, 0) AS DOUBLE), 9) AS observed FROM own LEFT JOIN fl USING (site) LEFT JOIN tr USING (site)")
def acc_fpr_by_site(spark, sf_dir):
    """False positives for each test of a value that a site does not hold."""
    values, spec = w3(spark, sf_dir)
    false = bloom.hybrid_match(values, spec).join(exact.plain_match(values), ["submitter", "wire", "other"], "left_anti").groupBy(F.col("other").alias("site")).agg(F.count(F.lit(1)).alias("false"))
    own = values.groupBy("site").agg(F.count(F.lit(1)).alias("n"))
    true = exact.plain_match(values).groupBy(F.col("other").alias("site")).agg(F.count(F.lit(1)).alias("true"))
    total = values.agg(F.count(F.lit(1)).alias("all"))
    return own.join(true, "site", "left").join(false, "site", "left").crossJoin(F.broadcast(total)).select("site", F.round(F.coalesce("false", F.lit(0)) / (F.col("all") - F.col("n") - F.coalesce("true", F.lit(0))), 9).alias("observed"))


@query(f"{B3P}, p AS (SELECT site, count(*) AS ones FROM sbits GROUP BY site), c AS (SELECT a.site AS a, b.site AS b, count(*) AS common FROM sbits a JOIN sbits b ON a.bit = b.bit AND a.site < b.site GROUP BY 1, 2) SELECT a, b, common, round(pa.ones * CAST(pb.ones AS DOUBLE) / m, 6) AS by_bits, round(6.0 * nh * (1 - pow(1 - 1.0 / m, 6.0 * nh)), 6) AS by_trials FROM c JOIN p pa ON pa.site = a JOIN p pb ON pb.site = b, spec")
def acc_pure_common_bits(spark, sf_dir):
    """Common bits of pairs against both models."""
    values, spec = w3(spark, sf_dir, sizing="plain")
    built = filters.build_filters(values, spec.site_bits, spec)
    ones = built.groupBy("site").agg(F.sum(F.bit_count("bits")).alias("ones"))
    pairs = bloom.pure_compare(built, spec.k).join(ones.select(F.col("site").alias("a"), F.col("ones").alias("oa")), "a").join(ones.select(F.col("site").alias("b"), F.col("ones").alias("ob")), "b")
    return pairs.select("a", "b", F.col("common_bits").alias("common"), F.round(F.col("oa") * F.col("ob").cast("double") / spec.site_bits, 6).alias("by_bits"), F.lit(round(Z.expected_hits(spec.site_bits, spec.k, spec.n_hat), 6)).alias("by_trials"))


@query(f"{B3} SELECT (SELECT count(DISTINCT item) FROM members) AS items, count(DISTINCT wire) AS wires, (SELECT count(DISTINCT item) FROM members) - count(DISTINCT wire) AS collisions FROM wires")
def acc_wire_collisions(spark, sf_dir):
    members = W.sixteen(spark, sf_dir)
    both = members.select(F.count_distinct("item").alias("items"), F.count_distinct(wire_hash(F.col("item"))).alias("wires"))
    return both.withColumn("collisions", F.col("items") - F.col("wires"))


@query(f"{B3}, {TWO}, told AS (SELECT submitter AS recipient, wire FROM two UNION SELECT other, wire FROM two), truth AS (SELECT DISTINCT submitter AS recipient, wire FROM ({TRUTH})) SELECT count(*) AS told, count(*) FILTER (WHERE t.wire IS NULL) AS disclosed FROM told LEFT JOIN truth t USING (recipient, wire)")
def disclosure(spark, sf_dir):
    """Values told to somebody without any true overlap."""
    values, spec = w3(spark, sf_dir)
    told = notify.notify(bloom.two_stage_match(values, spec), "seen")
    truth = notify.notify(exact.plain_match(values), "seen").withColumn("t", F.lit(1))
    return told.join(truth, ["recipient", "wire"], "left").agg(F.count(F.lit(1)).alias("told"), F.count_if(F.col("t").isNull()).alias("disclosed"))
