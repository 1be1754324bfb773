"""Line dedup by content-defined chunks of lines; DataFrame functions only.

A worded line (one that holds a word) ends a chunk where the rolling hash of it and the ``span - 1`` worded lines before
is 0 modulo ``divisor``, so a boundary depends on nearby lines alone and an inserted line moves at most a few of them.
Neighbouring chunks share their boundary line, so two neighbouring worded lines, with what blank lines are between them,
lie in one chunk. Chunks whose hash occurs more than once in the corpus are compared by their bytes, and all but the first
of its kind (least doc_id, then position) are removed. A passage that is shorter than its chunks, or that stands
among other lines, is found in a second round: the chunks that stay are cut at every worded line, and these least chunks
go the same way. The first of each of them stands in a chunk that stays, so every repeated passage of two worded lines or
more is found wherever it stands, and a line is only removed where an equal line stands earlier. Counting is a
partial aggregation on the hash; bytes are only brought for chunks whose hash repeats.

Defined cases: a null text stays null and takes no part; the empty text has no chunk; a row is known by
doc_id and the hash of its text, so rows that repeat both are one document and are treated alike, and a null doc_id
sorts first; an empty table gives an empty result; all other columns are carried along untouched, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import NULL_ID, Stages

SPAN, DIVISOR = 3, 4
PRIME, BASE = (1 << 31) - 1, 1_103_515_245  # products of two numbers below PRIME are longs


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def chunk_bounds(worded: Column) -> Column:
    """Array of (a, b): the first and last line of each chunk. ``worded``: the numbers of the lines with a word."""
    return F.transform(F.slice(worded, 1, F.greatest(F.size(worded) - 1, F.lit(0))), lambda a, k: F.struct(a.alias("a"), F.get(worded, k + 1).alias("b")))


def with_chunks(rows: DataFrame, text: str) -> DataFrame:
    """Adds the lines and the chunk bounds; the helper names stand in a frame of our own making."""
    split = rows.withColumn("lines", lines_of(F.col(text)))
    worded = split.withColumn("worded", F.filter(F.transform("lines", lambda x, i: F.when(F.trim(x) != "", i)), lambda i: i.isNotNull()))
    return worded.withColumn("bounds", chunk_bounds(F.col("worded")))


def rolling(hashes: str, span: int) -> Column:
    """At each place of a column of numbers below PRIME the rolling hash of the last ``span``, fewer at the start."""
    term = lambda i, d: F.pmod(F.coalesce(F.get(F.col(hashes), i - d), F.lit(0).cast("long")) * F.lit(pow(BASE, d, PRIME)), F.lit(PRIME))
    return F.transform(hashes, lambda h, i: F.pmod(sum((term(i, d) for d in range(1, span)), h), F.lit(PRIME)))


def with_spans(split: DataFrame, span: int = SPAN, divisor: int = DIVISOR) -> DataFrame:
    """Adds ``spans``, (a, b) for each chunk: its first and last worded line, as numbers in ``worded``.

    What a lambda asks for is a column of its own, as it would be made anew for each element.
    """
    last = F.size("worded") - 1
    hashed = split.withColumn("hashes", F.transform("worded", lambda i: F.pmod(F.xxhash64(F.get(F.col("lines"), i)), F.lit(PRIME))))
    ends = F.filter(F.transform(rolling("hashes", span), lambda x, i: F.when((x % divisor == 0) & (i >= span - 1), i)), lambda i: i.isNotNull())
    marked = hashed.withColumn("marks", F.concat(F.array(F.lit(0)), F.array_except(ends, F.array(last)), F.array(last)))
    pairs = F.transform(F.slice("marks", 1, F.size("marks") - 1), lambda a, k: F.struct(a.alias("a"), F.get(F.col("marks"), k + 1).alias("b")))
    return marked.withColumn("spans", F.when(last > 0, pairs)).drop("hashes", "marks")


def chunk_text(a: Column, b: Column) -> Column:
    """The lines from worded line ``a`` to worded line ``b``."""
    first = F.get("worded", a)
    return F.array_join(F.slice(F.col("lines"), first + 1, F.get("worded", b) - first + 1), "\n")


def key_of(chunk: Column) -> Column:
    """What chunks are counted by; whether they are equal is seen from their bytes."""
    return F.xxhash64(chunk)


def later_copies(stages: Stages, texts: DataFrame, chunks: DataFrame, name: str) -> DataFrame:
    """``id, tid, a, b``: the chunks before which an equal one stands. ``texts``: id, tid, text; ``chunks``: id, tid, a, b, key.

    Hashes that occur again and the first place of each chunk are written before the joins with them, so that a chunk which
    a third of all rows holds can be dealt to several tasks. All sides grow with the corpus, so they are joined alike at every size.
    """
    again = stages.write(chunks.groupBy("key").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("key"), f"{name}_again")
    wanted = stages.write(chunks.join(again.hint("merge"), "key", "left_semi").groupBy("id", "tid").agg(F.collect_set(F.struct("a", "b")).alias("spans")), f"{name}_wanted")
    split = with_chunks(texts.join(wanted.hint("merge"), ["id", "tid"]), "text")
    asked = stages.write(split.select("id", "tid", F.explode(F.transform("spans", lambda s: F.struct(s["a"].alias("a"), s["b"].alias("b"), chunk_text(s["a"], s["b"]).alias("chunk")))).alias("c")).select("id", "tid", "c.*"), f"{name}_asked")
    place = F.struct("id", "tid", "a")
    first = stages.write(asked.groupBy("chunk").agg(F.count(F.lit(1)).alias("n"), F.min(place).alias("first")).filter("n > 1").select("chunk", "first"), f"{name}_first")
    later = stages.write(asked.join(first.hint("merge"), "chunk").filter(place != F.col("first")).select("id", "tid", "a", "b").distinct(), f"{name}_later")
    for done in ("again", "wanted", "asked", "first"):
        stages.drop(f"{name}_{done}")
    return later


def removed_chunks(held: DataFrame) -> DataFrame:
    """``id, tid, gone``: the numbers of the least chunks to remove from each document. ``held``: row, id, tid."""
    stages = Stages(held.sparkSession, "lines")
    texts = held.select("id", "tid", F.col("row.text").alias("text"))
    least = lambda a, b: F.transform(F.sequence(a, b - 1), lambda k: key_of(chunk_text(k, k + 1)))
    keyed = F.transform("spans", lambda s: F.struct(s["a"].alias("a"), s["b"].alias("b"), key_of(chunk_text(s["a"], s["b"])).alias("key"), least(s["a"], s["b"]).alias("least")))
    chunks = stages.write(with_spans(with_chunks(texts, "text")).select("id", "tid", F.explode(keyed).alias("c")).select("id", "tid", "c.*"), "chunks")
    whole = later_copies(stages, texts, chunks.select("id", "tid", "a", "b", "key"), "whole")
    stay = chunks.join(whole.hint("merge"), ["id", "tid", "a"], "left_anti").select("id", "tid", "a", F.posexplode("least").alias("k", "key"))
    parts = later_copies(stages, texts, stay.select("id", "tid", (F.col("a") + F.col("k")).alias("a"), (F.col("a") + F.col("k") + 1).alias("b"), "key"), "parts")
    both = whole.select("id", "tid", F.explode(F.sequence("a", F.col("b") - 1)).alias("no")).unionByName(parts.select("id", "tid", F.col("a").alias("no")))
    gone = stages.write(both.groupBy("id", "tid").agg(F.collect_set("no").alias("gone")), "gone")
    for done in ("chunks", "whole_later", "parts_later"):
        stages.drop(done)
    return gone


def remove_chunks(docs: DataFrame) -> DataFrame:
    """``row`` (the document as it was), ``kept`` (its text without removed chunks), ``n_lines, n_chunks, n_removed, n_removed_lines``."""
    held = docs.select(F.struct(*(docs[c] for c in docs.columns)).alias("row")).select("row", F.coalesce(F.col("row.doc_id").cast("long"), F.lit(NULL_ID)).alias("id"), F.coalesce(F.xxhash64("row.text"), F.lit(0)).alias("tid"))
    split = with_chunks(held.join(removed_chunks(held).hint("merge"), ["id", "tid"], "left").withColumn("text", F.col("row.text")), "text")
    lost = F.array_distinct(F.flatten(F.transform("gone", lambda k: F.sequence(F.get("bounds", k)["a"], F.get("bounds", k)["b"]))))
    cut = split.withColumn("lost", lost)
    stay = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), "lost")
    text = F.when(F.col("gone").isNull(), F.col("text")).otherwise(F.array_join(F.transform(stay, lambda i: F.get("lines", i)), "\n"))
    return cut.select("row", text.alias("kept"), F.size("lines").cast("long").alias("n_lines"), F.size("bounds").cast("long").alias("n_chunks"), F.when(F.col("gone").isNull(), 0).otherwise(F.size("gone")).cast("long").alias("n_removed"), F.when(F.col("gone").isNull(), 0).otherwise(F.size("lost")).cast("long").alias("n_removed_lines"))


def dedup_lines(docs: DataFrame) -> DataFrame:
    """The documents with their columns, texts without repeated chunks, and ``n_chars`` (if there) set anew."""
    done = remove_chunks(docs)
    take = {"text": F.col("kept"), "n_chars": F.length("kept").cast(docs.schema["n_chars"].dataType) if "n_chars" in docs.columns else None}
    return done.select(*(take.get(c, F.col("row")[c]).alias(c) for c in docs.columns))
