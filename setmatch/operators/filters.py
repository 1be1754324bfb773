"""Bloom filters as packed words (site, word, bits), their algebra, and sliced form (bit -> sites that set it)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import bit_of, raw_indices, reduce_index, single_stage_indices
from ..functions.sizing import FilterSpec


def exploded_bits(wires: DataFrame, m: int, spec: FilterSpec) -> DataFrame:
    """Every input column and one row for each of the item's ``k`` indices."""
    return wires.withColumn("bit", F.explode(raw_indices(F.col("wire"), spec.k))).withColumn("bit", reduce_index(F.col("bit"), m))


def pack_words(bits: DataFrame, *keys: str) -> DataFrame:
    """Partial aggregation on (keys, word): the shuffle carries words, not items."""
    return bits.groupBy(*keys, F.floor(F.col("bit") / 64).cast("int").alias("word")).agg(F.bit_or(bit_of(F.col("bit"))).alias("bits"))


def build_filters(wires: DataFrame, m: int, spec: FilterSpec, *keys: str) -> DataFrame:
    return pack_words(exploded_bits(wires, m, spec), *(keys or ("site",)))


def rebuild(wires: DataFrame | None, m: int, spec: FilterSpec) -> DataFrame:
    """Filters of another size; a filter cannot grow by itself, so the values it was made from are needed."""
    if wires is None:
        raise ValueError("a filter can be enlarged only from the values it was made from")
    return build_filters(wires, m, spec)


def resize(filters: DataFrame, old: int, new: int, spec: FilterSpec, wires: DataFrame | None = None) -> DataFrame:
    """Filters of ``new`` bits: folded where that divides ``old``, else built again from the values."""
    return fold(filters, new) if old % new == 0 and new % 64 == 0 else rebuild(wires, new, spec)


def single_stage_filters(members: DataFrame, m: int, spec: FilterSpec) -> DataFrame:
    """Filters whose indices come from one long hash of the item itself, as a site would send it."""
    bits = members.withColumn("bit", F.explode(single_stage_indices(F.col("item"), spec.k, spec.key))).withColumn("bit", reduce_index(F.col("bit"), m))
    return pack_words(bits, "site")


def stored_bytes(filters: DataFrame, path: str) -> int:
    """Bytes of the filters as compressed files: the practical counterpart of :func:`transport_bits`."""
    spark = filters.sparkSession
    filters.write.mode("overwrite").option("compression", "zstd").parquet(path)
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    return folder.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(folder).getLength()


def set_bits(filters: DataFrame) -> DataFrame:
    """The relational form: one row for each set bit."""
    spread = filters.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(63))))
    return spread.filter(F.call_function("getbit", F.col("bits"), F.col("b")) == 1).withColumn("bit", F.col("word").cast("bigint") * 64 + F.col("b")).drop("b", "word", "bits")


def merge_filters(filters: DataFrame, *by: str) -> DataFrame:
    return filters.groupBy(*by, "word").agg(F.bit_or("bits").alias("bits"))


def fold(filters: DataFrame, m: int, *keys: str) -> DataFrame:
    """A filter of m bits from one of a multiple of m; m is a multiple of 64."""
    if m % 64:
        raise ValueError("only whole words can be folded")
    return filters.groupBy(*(keys or ("site",)), F.pmod("word", F.lit(m // 64)).alias("word")).agg(F.bit_or("bits").alias("bits"))


def fill_ratio(filters: DataFrame, m: int, *keys: str) -> DataFrame:
    return filters.groupBy(*(keys or ("site",))).agg((F.sum(F.bit_count("bits")) / F.lit(m)).alias("fill"))


def bitmap_filters(wires: DataFrame, m: int, spec: FilterSpec) -> DataFrame:
    """The same filters in 4 KiB buckets; index 0 would fall in a bucket of its own, so places are counted from 1."""
    place = F.col("bit") + 1
    return exploded_bits(wires, m, spec).groupBy("site", F.bitmap_bucket_number(place).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(place)).alias("bitmap"))


def counting_filter(ops: DataFrame, m: int, spec: FilterSpec) -> DataFrame:
    """Counters from ``site, wire, op`` (add or del); a bit is set where its counter is above zero, so deletes are allowed."""
    step = F.when(F.col("op") == "add", 1).otherwise(-1)
    return exploded_bits(ops, m, spec).groupBy("site", "bit").agg(F.sum(step).alias("count"))


def contains(words: Column, indices: Column) -> Column:
    """All bits set in a dense array of words; stops at the first zero."""
    return F.forall(indices, lambda i: F.call_function("getbit", F.element_at(words, F.floor(i / 64).cast("int") + 1), F.pmod(i, F.lit(64)).cast("int")) == 1)


def dense(filters: DataFrame, m: int, *keys: str) -> DataFrame:
    """One row with an array of all words for each key; for filters small enough to be one value.

    Words that are not there are rows of zero beside the others, so the array is one sort of its words.
    """
    every = filters.select(*keys).distinct().join(F.broadcast(filters.sparkSession.range(-(-m // 64)).select(F.col("id").cast("int").alias("word"))), F.lit(True)).withColumn("bits", F.lit(0).cast("bigint"))
    words = filters.select(*keys, "word", "bits").unionByName(every).groupBy(*keys, "word").agg(F.bit_or("bits").alias("bits"))
    return words.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("have")).select(*keys, F.col("have.bits").alias("words"))


def slices(wires: DataFrame, numbers: DataFrame, m: int, spec: FilterSpec) -> DataFrame:
    """Transposed filters: ``bit, grp, mask``; mask has a bit for each of the 64 sites of the group ``grp``."""
    numbered = wires.join(F.broadcast(numbers), "site")
    return exploded_bits(numbered, m, spec).groupBy("bit", F.floor(F.col("seq") / 64).cast("int").alias("grp")).agg(F.bit_or(bit_of(F.col("seq"))).alias("mask"))


def transport_bits(filters: DataFrame, m: int) -> DataFrame:
    """Entropy bound of each filter in transit: m * H(p)."""
    p = F.col("fill")
    h = F.when((p <= 0) | (p >= 1), 0.0).otherwise(-p * F.log2(p) - (1 - p) * F.log2(1 - p))
    return fill_ratio(filters, m).select("site", (F.lit(m) * h).alias("bits"))
