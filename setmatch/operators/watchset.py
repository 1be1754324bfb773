"""Watch-sets: who suspects what, as distinct (site, item) rows and as wire values."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import wire_hash
from ..functions.sizing import FilterSpec
from ..sources.shared import shared_dir


def canonical(*parts: Column) -> Column:
    """One text key of several parts."""
    return F.concat_ws("|", *(p.cast("string") for p in parts))


def watchset(df: DataFrame, site: Column, item: Column) -> DataFrame:
    """Distinct (site, item); rows without a site or an item are no sighting."""
    return df.select(site.cast("string").alias("site"), item.cast("string").alias("item")).filter("site is not null and item is not null").distinct()


def wires(members: DataFrame, spec: FilterSpec) -> DataFrame:
    """Distinct (site, wire): all that leaves a site."""
    return members.select("site", wire_hash(F.col("item"), spec.key, spec.wire_bits).alias("wire")).distinct()


def staged(wires: DataFrame) -> DataFrame:
    """The same rows written once to the shared folder: the numbers, slices, master and items of a method all begin with them."""
    path = f"{shared_dir(wires.sparkSession)}/wires-{uuid.uuid4().hex}"
    wires.write.mode("overwrite").parquet(path)
    return wires.sparkSession.read.schema(wires.schema).parquet(path)


def plan_spec(members: DataFrame, **options) -> FilterSpec:
    """Estimates n per site (``n_hat``: avg, max or a number) and counts the sites: one row to the driver."""
    n_hat = options.pop("n_hat", "avg")
    row = members.groupBy("site").agg(F.count(F.lit(1)).alias("n")).agg(F.ceil(F.avg("n")).alias("avg"), F.max("n").alias("max"), F.count(F.lit(1)).alias("sites")).first()
    size = int(row[n_hat] or 1) if isinstance(n_hat, str) else int(n_hat)
    return FilterSpec(n_hat=max(1, size), sites=max(1, row["sites"]), **options)


def arrival(members: DataFrame) -> DataFrame:
    """``site, seq``: sites in the order of their names; as many rows as there are sites."""
    names = sorted(r[0] for r in members.select("site").distinct().collect())
    return members.sparkSession.createDataFrame([(s, i) for i, s in enumerate(names)], "site string, seq bigint")


def numbered(wires: DataFrame) -> DataFrame:
    """``site, seq, wire``, written to the shared folder."""
    numbers = arrival(wires).select("site", F.col("seq").cast("int").alias("seq"))
    return staged(wires.join(F.broadcast(numbers), "site").select("site", "seq", "wire"))
