"""Benchmark decontamination by template canonicalisation; DataFrame functions only.

Texts are brought to a template: numbers, names (capitalised words inside a sentence) and units behind a number become
typed placeholders, other words lose case and punctuation. Windows of ``window`` template words are hash-joined with
those of the benchmark and compared. Matched windows of one document and item on one diagonal (document position minus
item position) are judged together: the words behind the placeholders must map consistently, each item value to
one document value (and names one-to-one), so a question asked again with other numbers or names is caught while a
chance alignment is not. A window counts if its slots hold the same values as the item's, or if none of them breaks the
mapping; a slot that breaks it costs only the windows that hold it. A window with fewer than ``literals`` literal words is
bare: it is joined by its values, not by its template, so it is found only as it stands in the item. A document is
contaminated by an item when counted windows make up ``share`` of the item's windows, or of those that are not bare,
or are at least ``enough``.

Defined cases: null and empty texts match nothing; an item shorter than a window is one window of its own length, bare
unless all its words or ``literals`` of them are literal; items with equal text count once; an item's window counts once,
however often a document repeats it; every row is judged on its own, whether or not it repeats a doc_id or has none;
an empty benchmark or table gives no contamination or an empty result; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Stages, named, row_keys, text_id

NAME, NUMBER, UNIT = "\x01", "\x02", "\x03"
#: Units that may follow a number (fixed values).
UNITS = "km kg cm mm mg ml kwh kw mph kmh km/h hz khz mhz ghz kb mb gb tb meters metres meter metre miles mile inches inch feet foot yards pounds ounces grams gram kilograms liters litres hours hour minutes minute seconds second days day weeks week months month years year dollars dollar euros euro cents percent degrees % € $ m g l s h"
NUMBER_WORD = r"(?<![\p{L}\p{N}])([0-9](?:[0-9.,]*[0-9])?)"
NAME_WORD = r"(?<=[^.!?:\s][ ])(\p{Lu}[\p{L}\p{N}]*)"


@dataclass(frozen=True)
class LeakSpec:
    window: int = 8
    literals: int = 4
    share: float = 0.5
    enough: int = 10
    broadcast_windows: int = 1_000_000  # benchmark windows that may be broadcast; beyond that a shuffled join
    broadcast_rows: int = 1_000_000  # documents with a matched window that may be broadcast by their two numbers; beyond that a shuffled join


def valued(text: Column) -> Column:
    """The text with marked slots, their values still behind the marks."""
    units = "|".join(sorted((x.replace("$", r"\$") for x in UNITS.split()), key=len, reverse=True))
    t = F.translate(F.coalesce(text, F.lit("")), NAME + NUMBER + UNIT, "")
    t = F.regexp_replace(t, NUMBER_WORD, NUMBER + "$1")
    t = F.regexp_replace(t, NAME_WORD, NAME + "$1")
    t = F.regexp_replace(t, rf"(\x02[0-9.,]*[0-9]) ?({units})(?![\p{{L}}\p{{N}}])", f"$1 {UNIT}$2")
    return F.lower(F.regexp_replace(t, r"[^\p{L}\p{N}\s\x01-\x03%€$]+", ""))


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, r"\s+"), lambda x: x != "")


def template(value: Column) -> Column:
    return F.regexp_replace(value, r"([\x01-\x03])\S+", "$1")


def windows_of(words: Column, size: Column | int) -> Column:
    """Hash of every window of ``size`` words, by position."""
    n = F.size(words) - size + 1
    return F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.xxhash64(F.slice(words, i + 1, size))))


def literal_count(words: Column) -> Column:
    return F.size(F.filter(words, lambda x: ~x.isin(NAME, NUMBER, UNIT)))


def bare(words: Column, spec: LeakSpec) -> Column:
    return literal_count(words) < F.least(F.lit(spec.literals), F.size(words))


def bare_starts(words: Column, places: Column, size: int, spec: LeakSpec) -> Column:
    """Where bare windows of ``size`` words begin, from the places of slots: as many slots within a window as make it bare."""
    need = size - min(spec.literals, size) + 1
    last = F.size(words) - size
    spans = F.transform(places, lambda p, j: F.struct(F.greatest(F.get(places, j + need - 1) - size + 1, F.lit(0)).alias("a"), F.least(p, last).alias("b"), (F.get(places, j + need - 1) - p < size).alias("near")))
    return F.array_distinct(F.flatten(F.transform(F.filter(spans, lambda x: x["near"] & (x["a"] <= x["b"])), lambda x: F.sequence(x["a"], x["b"]))))


def valued_at(starts: Column, size: int) -> Column:
    return F.transform(starts, lambda i: F.xxhash64(F.slice("values", i + 1, size)))


def benchmark_windows(benchmark: DataFrame, spec: LeakSpec) -> DataFrame:
    """``key, item_id, at, size, words, values, bare`` of every window; a first word counts also as a name if it is capitalised."""
    items = benchmark.filter("item_id is not null").groupBy(F.coalesce("text", F.lit("")).alias("text")).agg(F.min(F.col("item_id").cast("long")).alias("item_id"))
    first = F.concat(F.lit(NAME), valued(F.regexp_replace("text", r"^\s+", "")))  # as it reads inside a document's sentence
    told = items.select("item_id", F.posexplode(F.array(valued(F.col("text")), first)).alias("led", "value"), F.regexp_like(F.col("text"), F.lit(r"^\s*\p{Lu}")).alias("capital")).filter("led = 0 or capital")
    words = told.select("item_id", "led", words_of(F.col("value")).alias("values")).select("item_id", "led", "values", words_of(template(F.array_join("values", " "))).alias("words"))
    sized = words.withColumn("size", F.least(F.size("words"), F.lit(spec.window))).filter("size > 0")
    out = sized.select("item_id", "led", "values", "words", "size", F.posexplode(windows_of(F.col("words"), F.col("size"))).alias("at", "key")).filter("led = 0 or at = 0")
    out = out.withColumn("own", F.slice("words", F.col("at") + 1, F.col("size"))).withColumn("bare", bare(F.col("own"), spec))
    return out.withColumn("key", F.when(F.col("bare"), F.xxhash64(F.slice("values", F.col("at") + 1, F.col("size")))).otherwise(F.col("key")))


def find_leaks(docs: DataFrame, benchmark: DataFrame, spec: LeakSpec = LeakSpec()) -> tuple[DataFrame, bool]:
    """``id, tid, item_id, n_windows, n_item_windows, same_slots`` for every contaminated row and item, and whether they may be broadcast."""
    grams = benchmark_windows(benchmark, spec)
    counted = grams.groupBy("size").agg(F.count(F.lit(1)).alias("count"), F.max("bare").alias("bare")).collect()  # at most ``window`` rows
    sizes, bare_sizes, n_grams = [r["size"] for r in counted], sorted(r["size"] for r in counted if r["bare"]), sum(r["count"] for r in counted)
    wanted = grams.select("key").distinct()
    own_id, own_tid = row_keys(docs)
    texts = docs.select(own_id.alias("id"), own_tid.alias("tid"), "text")
    told = texts.select("id", "tid", valued(F.col("text")).alias("value"))
    words = told.select("id", "tid", words_of(template(F.col("value"))).alias("words"), *([words_of(F.col("value")).alias("values")] if bare_sizes else []))
    for s in bare_sizes:
        words = words.withColumn("places", F.filter(F.transform("words", lambda x, i: F.when(x.isin(NAME, NUMBER, UNIT), i)), lambda i: i.isNotNull())).withColumn(f"bare{s}", bare_starts(F.col("words"), F.col("places"), s, spec))
    hashed = F.concat(*(F.coalesce(windows_of(F.col("words"), s), F.array().cast("array<bigint>")) for s in sorted(sizes)), *(valued_at(F.col(f"bare{s}"), s) for s in bare_sizes)) if sizes else F.array().cast("array<bigint>")
    keys = words.select("id", "tid", F.explode(hashed).alias("key"))
    met = keys.join(F.broadcast(wanted) if n_grams <= spec.broadcast_windows else wanted, "key", "left_semi").select("id", "tid").distinct()
    hits = Stages(docs.sparkSession, "leaks").write(met, "hits")
    small = hits.count() <= spec.broadcast_rows
    return judge(texts, F.broadcast(hits) if small else hits, grams, sizes, spec), small


def judge(texts: DataFrame, hits: DataFrame, grams: DataFrame, sizes: list[int], spec: LeakSpec) -> DataFrame:
    """The rows with a matched window again, with the words behind their slots."""
    own = texts.join(hits, ["id", "tid"], "left_semi").select("id", "tid", words_of(valued(F.col("text"))).alias("values"))
    own = own.select("id", "tid", "values", words_of(template(F.array_join("values", " "))).alias("words"))
    placed = None
    key = lambda own, found: F.when(bare(own, spec), F.xxhash64(found)).otherwise(F.xxhash64(own))
    for s in sorted(sizes):
        part = own.select("id", "tid", F.posexplode(F.transform(windows_of(F.col("words"), s), lambda _, i: F.struct(F.slice("words", i + 1, s).alias("own"), F.slice("values", i + 1, s).alias("found")))).alias("at", "w")).select("id", "tid", F.col("at").alias("doc_at"), key(F.col("w.own"), F.col("w.found")).alias("key"), "w.*", F.lit(s).alias("size"))
        placed = part if placed is None else placed.unionByName(part)
    if placed is None:
        placed = own.select("id", "tid", F.lit(0).alias("doc_at"), F.lit(0).cast("long").alias("key"), F.col("words").alias("own"), F.col("values").alias("found"), F.lit(0).alias("size")).limit(0)
    items = grams.select("key", "size", "own", "item_id", "bare", F.col("at").alias("item_at"), F.slice("values", F.col("at") + 1, F.col("size")).alias("asked"))
    met = placed.join(items, ["key", "size", "own"]).withColumn("same", F.col("asked") == F.col("found")).filter(~F.col("bare") | F.col("same"))
    slot = F.filter(F.arrays_zip("asked", "found"), lambda x: F.substring(x["asked"], 1, 1).isin(NAME, NUMBER, UNIT))
    window = F.struct("item_at", "bare", "same", slot.alias("slots"))
    diagonal = met.groupBy("id", "tid", "item_id", (F.col("doc_at") - F.col("item_at")).alias("diagonal")).agg(F.collect_set(window).alias("windows"))
    diagonal = diagonal.withColumn("slots", F.array_distinct(F.flatten(F.col("windows.slots")))).withColumn("names", F.filter("slots", lambda x: F.substring(x["asked"], 1, 1) == NAME))
    several = lambda slots, of: F.array_distinct(F.filter(F.transform(slots, lambda x: x[of]), lambda v: F.size(F.filter(slots, lambda x: x[of] == v)) > 1))  # noqa: E731  (slots are distinct pairs)
    diagonal = diagonal.withColumn("split", several(F.col("slots"), "asked")).withColumn("shared", several(F.col("names"), "found"))
    breaks = lambda x: F.array_contains("split", x["asked"]) | F.array_contains("shared", x["found"])
    diagonal = diagonal.withColumn("held", F.filter("windows", lambda w: w["same"] | ~F.exists(w["slots"], breaks))).filter(F.size("held") > 0)
    held = diagonal.select("id", "tid", "item_id", F.explode("held").alias("w"))
    judged = held.groupBy("id", "tid", "item_id").agg(F.count_distinct("w.item_at").alias("n_windows"), F.count_distinct(F.when(~F.col("w.bare"), F.col("w.item_at"))).alias("n_told"), F.min("w.same").alias("same_slots"))
    totals = grams.groupBy("item_id").agg(F.count_distinct("at").alias("n_item_windows"), F.count_distinct(F.when(~F.col("bare"), F.col("at"))).alias("n_item_told"))
    part = (F.col("n_windows") >= spec.share * F.col("n_item_windows")) | ((F.col("n_told") > 0) & (F.col("n_told") >= spec.share * F.col("n_item_told")))
    return judged.join(totals, "item_id").filter(part | (F.col("n_windows") >= spec.enough)).select("id", "tid", "item_id", F.col("n_windows").cast("long").alias("n_windows"), F.col("n_item_windows").cast("long").alias("n_item_windows"), "same_slots")


def verdicts(docs: DataFrame, benchmark: DataFrame, spec: LeakSpec = LeakSpec()) -> DataFrame:
    """One row per document: ``doc_id, contaminated, n_items, n_windows, item_id`` (the item with most windows, then the least id)."""
    found, small = find_leaks(docs, benchmark, spec)
    leaks = found.groupBy("id", "tid").agg(F.count(F.lit(1)).alias("n_items"), F.max("n_windows").alias("n_windows"), F.max(F.struct("n_windows", (-F.col("item_id")).alias("minus"))).alias("top"))
    own_id, own_tid = row_keys(docs)
    rows = docs.select(own_id.alias("id"), own_tid.alias("tid")).join(F.broadcast(leaks) if small else leaks, ["id", "tid"], "left")
    return rows.select(named(F.col("id")), F.col("n_items").isNotNull().alias("contaminated"), F.coalesce("n_items", F.lit(0)).alias("n_items"), F.coalesce("n_windows", F.lit(0)).alias("n_windows"), (-F.col("top.minus")).alias("item_id"))


def remove_leaks(docs: DataFrame, benchmark: DataFrame, spec: LeakSpec = LeakSpec()) -> DataFrame:
    """The rows, all columns, without the contaminated ones."""
    found, small = find_leaks(docs.select("doc_id", "text"), benchmark, spec)
    leaks = found.select(F.col("id").alias("leaked_id"), F.col("tid").alias("leaked_tid")).distinct()
    own_id, own_tid = row_keys(docs)
    return docs.join(F.broadcast(leaks) if small else leaks, (own_id == leaks["leaked_id"]) & (own_tid == leaks["leaked_tid"]), "left_anti")
