import hashlib

import pytest

import setmatch.measure_queries  # noqa: F401
import setmatch.op_queries  # noqa: F401
from setmatch import queries
from setmatch.functions import sizing as Z
from setmatch.operators import aging, bloom, exact, filters, notify
from setmatch.operators.watchset import arrival, plan_spec, wires
from setmatch.plans.planner import Engine
from setmatch.sources.tables import Bank
from setmatch.streaming.rounds import BankBroker, dropped, round_filters, run_to_end, sightings
from tests.oracle import connect


def test_printed_sizes():
    assert Z.fpr(8, 5, 1) == pytest.approx((1 - (7 / 8) ** 5) ** 5) and 0.02 < Z.fpr(8 * 10**5, 5, 10**5) < 0.022
    assert Z.best_k(8, 1) == pytest.approx(5.545, abs=1e-3) and Z.best_whole_k(8 * 4096, 4096) == 6
    assert Z.max_items_unconfusable(1 << 23, 6) in (1182, 1183)
    assert Z.fill_probability(1 << 23, 6, 1183) == pytest.approx(0.000846, abs=1e-6)
    assert Z.hash_table_bits(1, "open") == 128 and Z.hash_table_bits(1, "chained") == pytest.approx(149.3, abs=0.1)
    assert (round(Z.rehash_bits(2000)), round(Z.rehash_bits(128000))) == (84, 120)
    assert Z.two_level_bits(16, 2) / (16 * Z.hash_table_bits(1, "open")) == 0.25
    assert [Z.power_of_two(23994, r) for r in ("nearest", "log", "up", "down")] == [16384, 32768, 32768, 16384]
    assert Z.fpr(Z.min_bits(1000, 6, 0.02), 6, 1000) <= 0.02 < Z.fpr(Z.min_bits(1000, 6, 0.02) - 1, 6, 1000)


def members(spark, rows):
    return spark.createDataFrame(rows, "site string, item string").distinct()


def test_three_sites(spark):
    m = members(spark, [("A", "1"), ("A", "2"), ("A", "3"), ("B", "3"), ("B", "4"), ("C", "3"), ("C", "5"), ("C", "5")])
    spec = plan_spec(m)
    w = wires(m, spec)
    assert exact.plain_match(w).count() == 6
    assert notify.arrival_messages(w).first()["messages"] == 2 + 3
    assert sorted(len(r.earlier) for r in exact.plain_arrival(w, arrival(w)).collect()) == [1, 2]
    ops = w.selectExpr("site", "wire", "'add' op", "1 seq").unionByName(w.filter("site = 'B'").selectExpr("site", "wire", "'del' op", "2 seq"))
    assert exact.plain_match(exact.apply_updates(ops)).count() == 2


@pytest.mark.parametrize("rows", [[], [("A", "1")], [("A", "1"), ("B", "1"), ("C", "1")]])
def test_edges_agree(spark, rows):
    m = members(spark, rows)
    spec = plan_spec(m)
    w = wires(m, spec)
    truth = set(map(tuple, exact.plain_match(w).collect()))
    for strategy in ("broadcast", "shuffle"):
        assert truth <= set(map(tuple, bloom.hybrid_match(w, spec, strategy=strategy).collect()))
        assert truth <= set(map(tuple, bloom.two_stage_match(w, spec, strategy=strategy).collect()))


def test_strategies_and_inclusions(spark):
    m = members(spark, [(f"s{i % 5}", str(i * i % 701)) for i in range(3000)])
    spec = plan_spec(m, k=7)
    w = wires(m, spec)
    truth, hybrid, dense, two, shuffled = (set(map(tuple, d.collect())) for d in (exact.plain_match(w), bloom.hybrid_match(w, spec), bloom.hybrid_dense(w, spec), bloom.two_stage_match(w, spec), bloom.two_stage_match(w, spec, strategy="shuffle")))
    assert hybrid == dense and two == shuffled and truth <= two <= hybrid
    built = filters.build_filters(w, spec.master_bits, spec)
    folded = {tuple(r) for r in filters.fold(built, spec.site_bits).select("site", "word", "bits").collect()}
    assert folded == {tuple(r) for r in filters.build_filters(w, spec.site_bits, spec).select("site", "word", "bits").collect()}


def test_swaps():
    sites, every = {"a", "b"}, [(r, s) for r in range(1, 6) for s in "ab"]
    assert aging.swap_rounds(every, sites, aging.Policy()) == [1, 2, 3, 4, 5]
    assert aging.swap_rounds([p for p in every if p[1] == "a"], sites, aging.Policy()) == []
    assert aging.swap_rounds(every, sites, aging.Policy("timer", 2)) == [2, 4]


def test_bank_rounds(spark, tmp_path):
    bank, spec = Bank(spark, str(tmp_path)), Z.FilterSpec(n_hat=64, sites=2)
    for r in range(3):
        w = wires(members(spark, [(s, f"{r}-{i}") for s in "ab" for i in range(20)]), spec)
        aging.publish_round(spark, bank, w, spec, aging.Policy(), {"a", "b"})
    rows = bank.load().collect()
    assert {r.kind for r in rows} == {"site", "master"} and bank.state()["version"] == 3


@pytest.mark.parametrize(("name", "policy"), [("aging_rounds", aging.Policy()), ("aging_timer", aging.Policy("timer", 3)), ("aging_either", aging.Policy("either", 3)), ("aging_never", aging.Policy("never"))])
def test_aging_covers_every_month(spark, name, policy):
    """Both masters by hand over all months."""
    sf = "/root/testdata/sf0.001"
    con = connect(sf)
    rows = con.execute("SELECT DISTINCT (year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1, l_suppkey % 16, concat_ws('|', l_partkey, strftime(l_shipdate, '%Y-%m')) FROM lineitem").fetchall()
    rounds, sites = {}, {s for _, s, _ in rows}
    for r, s, item in rows:
        rounds.setdefault(r, set()).add((s, int(hashlib.sha256(f"k{item}".encode()).hexdigest()[:8], 16)))
    spec = Z.FilterSpec(n_hat=-(-sum(map(len, rounds.values())) // len({(r, s) for r, s, _ in rows})), sites=len(sites))
    bits = lambda w: {int(hashlib.sha256(str(w).encode()).hexdigest()[10 * i : 10 * i + 10], 16) % spec.master_bits for i in range(spec.k)}
    want, primary, shadow, seen, since = {}, set(), set(), set(), 0
    for at, r in enumerate(sorted(rounds)):
        own = rounds[r]
        want[r] = (len(primary), len(own), sum(bits(w) <= primary for _, w in own))
        new = set().union(*(bits(w) for _, w in own))
        primary |= new
        if at:
            shadow |= new
            seen, since = seen | {s for s, _ in own}, since + 1
            if {"all_submitted": seen >= sites, "timer": since >= policy.rounds, "either": seen >= sites or since >= policy.rounds, "never": False}[policy.kind]:
                primary, shadow, seen, since = shadow, set(), set(), 0
    got = {r["round"]: (r.set_bits, r.submitted, r.passed) for r in queries.QUERIES[name](spark, sf).collect()}
    assert len(got) == 83 and got == want


def test_sparse_pairs_hold_all_items(spark):
    """All bits of all items by hand; the first 200 values of a site at 2**18 bits, as the kept SQL has them, are only a part."""
    sf = "/root/testdata/sf0.001"
    con = connect(sf)
    sites = {}
    for site, item in con.execute(queries.W.RARE_SQL).fetchall():
        sites.setdefault(site, set()).add(int(hashlib.sha256(f"k{item}".encode()).hexdigest()[:8], 16))
    assert max(map(len, sites.values())) > 200
    m = Z.unconfusable_bits(max(map(len, sites.values())), 6)
    bits = {s: {int(hashlib.sha256(str(w).encode()).hexdigest()[10 * i : 10 * i + 10], 16) % m for w in ws for i in range(6)} for s, ws in sites.items()}
    want = {(a, b): len(bits[a] & bits[b]) for a in bits for b in bits if a < b and bits[a] & bits[b]}
    assert {(r.a, r.b): r.common_bits for r in queries.QUERIES["pure_pairs_sparse"](spark, sf).collect()} == want
    assert all(want[a, b] >= 6 for a in bits for b in bits if a < b and sites[a] & sites[b])


def test_approximate_sizes_are_near(spark):
    sf = "/root/testdata/sf0.001"
    exact_sizes = {r.site: r.n for r in queries.QUERIES["watchset_sizes"](spark, sf).collect()}
    near = {r.site: r.n for r in queries.QUERIES["op_agg_approx"](spark, sf).collect()}
    assert near.keys() == exact_sizes.keys() and all(abs(near[s] - n) <= 0.05 * n for s, n in exact_sizes.items())


def test_ageing_keeps_reported_matches_level(spark):
    """What the measures are for: the ageing master lets less through than one that only grows, and nothing true is lost."""
    sf = "/root/testdata/sf0.001"
    aged, grown = ({r["round"]: r for r in queries.QUERIES[name](spark, sf).collect()} for name in ("acc_rounds", "acc_rounds_never"))
    last = [r for r in sorted(aged) if r >= 40]
    passed = lambda rounds: sum(rounds[r].passed for r in last) / sum(rounds[r].submitted for r in last)
    assert passed(aged) < 0.8 * passed(grown) and passed(grown) > 0.9
    assert all(r.missed == 0 for r in grown.values())


def test_runtime_filter_is_planned(spark):
    on, off = (queries.QUERIES[f"runtime_filter_{x}"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString() for x in ("on", "off"))
    assert "might_contain" in on and "might_contain" not in off


def test_enlarging_needs_the_values(spark):
    spec = Z.FilterSpec(n_hat=64, sites=2)
    w = wires(members(spark, [(s, str(i)) for s in "ab" for i in range(20)]), spec)
    small = filters.build_filters(w, spec.site_bits, spec)
    rows = lambda df: {tuple(r) for r in df.select("site", "word", "bits").collect()}
    assert rows(filters.resize(small, 512, 1024, spec, w)) == rows(filters.build_filters(w, 1024, spec))
    assert rows(filters.resize(small, 512, 128, spec)) == rows(filters.build_filters(w, 128, spec))
    with pytest.raises(ValueError, match="values"):
        filters.resize(small, 512, 1024, spec)


def test_stored_filters_of_sparse_sites_are_smaller(spark, tmp_path):
    spec = Z.FilterSpec(n_hat=4096, sites=2)
    few = wires(members(spark, [("a", str(i)) for i in range(100)]), spec)
    many = wires(members(spark, [("a", str(i)) for i in range(4000)]), spec)
    sizes = [filters.stored_bytes(filters.build_filters(w, spec.site_bits, spec), str(tmp_path / name)) for w, name in ((few, "few"), (many, "many"))]
    bounds = [filters.transport_bits(filters.build_filters(w, spec.site_bits, spec), spec.site_bits).first()["bits"] for w in (few, many)]
    assert sizes[0] < sizes[1] and bounds[0] < bounds[1] <= spec.site_bits


def test_routes_of_large_and_small_filters_agree(spark, monkeypatch):
    spec = Z.FilterSpec(n_hat=64, sites=1)
    w = wires(members(spark, [("a", str(i)) for i in range(50)]), spec)
    items = wires(members(spark, [("b", str(i)) for i in range(0, 300, 3)]), spec).select("wire")
    for equal in (True, False):
        small = {r.wire for r in bloom.route(items, items["wire"], w, 512, spec, equal).collect()}
        monkeypatch.setattr(bloom, "BROADCAST_BYTES", 1)
        assert small == {r.wire for r in bloom.route(items, items["wire"], w, 512, spec, equal).collect()}
        monkeypatch.undo()
    none = w.filter("wire < 0")
    assert bloom.route(items, items["wire"], none, 512, spec).count() == 0 and bloom.route(items, items["wire"], none, 512, spec, False).count() == 100


def test_engine_methods_agree_on_truth(spark):
    m = members(spark, [(f"s{i % 3}", str(i % 40)) for i in range(100)])
    engine = Engine()
    truth = set(map(tuple, engine.match(m, "plain").collect()))
    for method in ("hybrid", "two_stage"):
        assert truth <= set(map(tuple, engine.match(m, method).collect()))
    assert {r.n_sites for r in engine.match(m, "plain", detail="count").collect()} == {1, 2}
    with pytest.raises(ValueError, match="no method"):
        engine.match(m, "guess")


def test_bank_broker_rounds_repeat_without_harm(spark, tmp_path):
    spec = Z.FilterSpec(n_hat=64, sites=2)
    broker = BankBroker(spark, f"file://{tmp_path}", spec, aging.Policy(), {"a", "b"})
    rounds = [wires(members(spark, [("a", f"x{i}") for i in range(20)] + [("b", f"y{i}") for i in range(20)]), spec), wires(members(spark, [("a", f"y{i}") for i in range(5)] + [("b", f"z{i}") for i in range(20)]), spec), wires(members(spark, [("a", f"z{i}") for i in range(20)]), spec)]
    for n, w in enumerate(rounds):
        broker(w, n)
    told = lambda n: {tuple(r) for r in spark.read.parquet(f"{tmp_path}/told/batch={n}").collect()}
    first, second = told(1), told(2)
    assert {(s, w, o) for s, w, o in first if s == "a"} >= {("a", r.wire, "b") for r in rounds[1].filter("site = 'a'").collect()}
    assert {("a", r.wire, "b") for r in rounds[2].collect()} <= second
    bank = {tuple(r) for r in broker.bank.load().collect()}
    broker(rounds[2], 2)
    assert told(2) == second and {tuple(r) for r in broker.bank.load().collect()} == bank


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    import datetime as dt

    for days in ([1, 2, 3, 9], [10], [2]):  # the last comes when its round is closed
        rows = [(i, dt.datetime(2024, 1, d, 12), i, "s", 0.0, "") for i, d in enumerate(days)]
        spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    run = run_to_end(round_filters(sightings(spark, f"{tmp_path}/in", Z.FilterSpec(n_hat=64)), 512, Z.FilterSpec(n_hat=64)), str(tmp_path / "out"))
    assert dropped(run) > 0
    assert {r.round.day for r in spark.read.parquet(f"{tmp_path}/out/out").collect()} == {1, 2, 3}
