"""Aging: rounds of publication against a primary and a shadow master."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.hashing import bit_of
from ..functions.sizing import FilterSpec
from ..sources.tables import Bank
from .bloom import others, probe, survivors
from .filters import build_filters, exploded_bits, set_bits
from .watchset import arrival


@dataclass(frozen=True)
class Policy:
    """When the masters swap: ``all_submitted``, ``timer`` (every ``rounds`` rounds), ``either`` or ``never``."""

    kind: str = "all_submitted"
    rounds: int = 1


def swap_rounds(submitted: list[tuple[int, str]], sites: set[str], policy: Policy) -> list[int]:
    """Rounds after which the masters swap, from the (round, site) pairs: as many as rounds times sites."""
    out, seen, since = [], set(), 0
    for r in sorted({r for r, _ in submitted}):
        seen |= {s for q, s in submitted if q == r}
        since += 1
        due = {"all_submitted": seen >= sites, "timer": since >= policy.rounds, "either": seen >= sites or since >= policy.rounds, "never": False}[policy.kind]
        if due:
            out, seen, since = [*out, r], set(), 0
    return out


def primary_window(rounds: list[int], swaps: list[int]) -> list[tuple[int, int]]:
    """(round, first round whose values are in the primary then): the primary was the shadow since the swap before the last."""
    out = []
    for r in rounds:
        past = [s for s in swaps if s < r]
        out.append((r, past[-2] + 1 if len(past) > 1 else (rounds[1] if len(past) == 1 and len(rounds) > 1 else rounds[0])))
    return out


def plan_rounds(submissions: DataFrame, policy: Policy) -> tuple[DataFrame, DataFrame]:
    """``at, since`` (which values the primary of each round holds) and ``at, site, made`` (which publication of a site is in force).

    Both come from the (round, site) pairs, rounds times sites at most, which the driver holds.
    """
    spark = submissions.sparkSession
    pairs = [(r["round"], r["site"]) for r in submissions.select("round", "site").distinct().collect()]
    rounds, last, force = sorted({r for r, _ in pairs}), {}, []
    windows = primary_window(rounds, swap_rounds([p for p in pairs if p[0] > rounds[0]], {s for _, s in pairs}, policy)) if rounds else []
    by = {}
    for r, s in pairs:
        by.setdefault(r, []).append(s)
    for r in rounds:
        force += [(r, s, made) for s, made in last.items()]
        last.update((s, r) for s in by[r])
    return spark.createDataFrame(windows, "at int, since int"), spark.createDataFrame(force, "at int, site string, made int")


def primary_bits(submissions: DataFrame, windows: DataFrame, spec: FilterSpec) -> DataFrame:
    """``at, bit``: the primary that each round's submissions meet.

    The first round is the start-up load and goes to the primary alone. Of the rounds that made a bit only the last before
    a round decides, so each round and bit is met once, over however many rounds.
    """
    bits = exploded_bits(submissions.select("round", "wire"), spec.master_bits, spec).groupBy("round", "bit").agg(F.lit(1).alias("one")).select(F.col("round").alias("made"), "bit")
    bits = bits.withColumn("again", F.lead("made").over(Window.partitionBy("bit").orderBy("made")))
    return bits.join(F.broadcast(windows), (F.col("made") >= F.col("since")) & (F.col("made") < F.col("at")) & (F.col("again").isNull() | (F.col("again") >= F.col("at")))).select("at", "bit")


def passing(submissions: DataFrame, primary: DataFrame, spec: FilterSpec) -> DataFrame:
    """The submissions (round, site, wire) whose master bits are all set in the primary they meet."""
    asked = exploded_bits(submissions.select("round", "site", "wire"), spec.master_bits, spec)
    return asked.join(primary.withColumnRenamed("at", "round"), ["round", "bit"]).groupBy("round", "site", "wire").agg(F.count(F.lit(1)).alias("rows")).filter(F.col("rows") == spec.k).drop("rows")


def master_rounds(submissions: DataFrame, spec: FilterSpec, policy: Policy) -> DataFrame:
    """``round, set_bits, submitted, passed`` for every round. ``submissions``: round, site, wire."""
    primary = primary_bits(submissions, plan_rounds(submissions, policy)[0], spec)
    met = passing(submissions, primary, spec)
    totals = submissions.groupBy("round").agg(F.count(F.lit(1)).alias("submitted"))
    return totals.join(met.groupBy("round").agg(F.count(F.lit(1)).alias("passed")), "round", "left").join(primary.groupBy(F.col("at").alias("round")).agg(F.count(F.lit(1)).alias("set_bits")), "round", "left").select("round", F.coalesce("set_bits", F.lit(0)).alias("set_bits"), "submitted", F.coalesce("passed", F.lit(0)).alias("passed"))


def in_force(submissions: DataFrame, force: DataFrame) -> DataFrame:
    """``at, site, wire``: the values behind the site filters that a round meets, those of each site's last publication."""
    return submissions.withColumnRenamed("round", "made").join(F.broadcast(force), ["made", "site"]).select("at", "site", "wire")


def match_rounds(submissions: DataFrame, spec: FilterSpec, policy: Policy) -> tuple[DataFrame, DataFrame]:
    """``round, submitter, wire, other`` of all rounds, and the survivors of the primary (round, site, wire).

    A round's submissions meet the primary, and what passes it the filters of the other sites' last publications, which
    the round then replaces: every site has one filter, and no value outlives its site's next publication there.
    """
    windows, force = plan_rounds(submissions, policy)
    met = passing(submissions, primary_bits(submissions, windows, spec), spec)
    numbers = arrival(submissions)
    held = exploded_bits(in_force(submissions, force).join(F.broadcast(numbers), "site"), spec.site_bits, spec)
    table = held.groupBy("at", "bit", F.floor(F.col("seq") / 64).cast("int").alias("grp")).agg(F.bit_or(bit_of(F.col("seq"))).alias("mask"))
    asked = exploded_bits(met.join(F.broadcast(numbers), "site"), spec.site_bits, spec)
    hits = asked.join(table.withColumnRenamed("at", "round"), ["round", "bit"]).groupBy("round", "site", "seq", "wire", "grp").agg(F.bit_and("mask").alias("mask"), F.count(F.lit(1)).alias("rows"))
    hits = hits.filter((F.col("rows") == spec.k) & (F.col("mask") != 0))
    spread = hits.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(63)))).filter(F.call_function("getbit", F.col("mask"), F.col("b")) == 1).withColumn("no", F.col("grp").cast("bigint") * 64 + F.col("b")).filter("no <> seq")
    names = numbers.select(F.col("site").alias("other"), F.col("seq").alias("no"))
    return spread.join(F.broadcast(names), "no").select("round", F.col("site").alias("submitter"), "wire", "other"), met


def true_rounds(submissions: DataFrame, policy: Policy) -> DataFrame:
    """The same by values: what another site held in its last publication before the round."""
    held = in_force(submissions, plan_rounds(submissions, policy)[1]).select(F.col("at").alias("round"), F.col("site").alias("other"), "wire")
    return submissions.select("round", F.col("site").alias("submitter"), "wire").join(held, ["round", "wire"]).filter("submitter <> other").select("round", "submitter", "wire", "other")


def match_bank(wires: DataFrame, bank: DataFrame, spec: FilterSpec) -> DataFrame:
    """``submitter, wire, other`` of a round's submissions against a stored bank: its master, then its site filters."""
    sites = set_bits(bank.filter("kind = 'site'").select("site", "word", "bits"))
    numbers = arrival(wires.select("site").unionByName(bank.filter("kind = 'site'").select("site")))
    master = set_bits(bank.filter("kind = 'master'").select("word", "bits")).select("bit", F.lit(0).cast("bigint").alias("first"), F.lit(0).cast("bigint").alias("last"))
    left = survivors(wires.join(F.broadcast(numbers), "site"), master, spec, "included")
    table = sites.join(F.broadcast(numbers), "site").groupBy("bit", F.floor(F.col("seq") / 64).cast("int").alias("grp")).agg(F.bit_or(bit_of(F.col("seq"))).alias("mask"))
    return others(probe(left, table, spec.site_bits, spec, max(spec.sites, numbers.count())), numbers)


def publish_round(spark: SparkSession, bank: Bank, wires: DataFrame, spec: FilterSpec, policy: Policy, sites: set[str], version: int | None = None) -> None:
    """One round on a stored bank: the sites' filters are replaced, both masters gain the values, and they swap when due.

    The driver keeps the names of the sites that have submitted since the last swap, in the manifest. With ``version`` the
    round is put on that version of the bank (0: on none), so that it can be repeated; else on the one in force.
    """
    state, old = (bank.state(version) or {"version": 0, "seen": [], "since": 0}, bank.load(version)) if version != 0 else ({"version": 0, "seen": [], "since": 0}, None)
    new = build_filters(wires, spec.site_bits, spec).select(F.lit("site").alias("kind"), "site", "word", "bits")
    values = build_filters(wires.withColumn("site", F.lit("*")), spec.master_bits, spec)
    masters = values.select(F.lit("master").alias("kind"), "site", "word", "bits")
    if old is not None:
        masters = masters.unionByName(values.select(F.lit("shadow").alias("kind"), "site", "word", "bits"))
        new = old.filter("kind = 'site'").join(new.select("site").distinct(), "site", "left_anti").select("kind", "site", "word", "bits").unionByName(new)
        masters = old.filter("kind <> 'site'").unionByName(masters).groupBy("kind", "site", "word").agg(F.bit_or("bits").alias("bits"))
    seen, since = set(state["seen"]), state["since"]
    if old is not None:
        seen, since = seen | {r[0] for r in wires.select("site").distinct().collect()}, since + 1
    due = {"all_submitted": seen >= sites, "timer": since >= policy.rounds, "either": seen >= sites or since >= policy.rounds, "never": False}[policy.kind]
    if old is not None and due:
        masters = masters.filter("kind = 'shadow'").withColumn("kind", F.lit("master"))
        seen, since = set(), 0
    bank.save(new.unionByName(masters), state["version"] + 1, seen=sorted(seen), since=since)
