"""Connected components of an edge table, by alternating large-star and small-star rounds over written tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Stages


def star(edges: DataFrame, large: bool) -> DataFrame:
    """One round on edges (u > v): every node hangs its larger (or smaller) neighbours on its least neighbour."""
    flow = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))) if large else edges
    least = flow.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    moved = flow.join(least, "u")
    if large:
        out = moved.filter(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        out = moved.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
    return out.filter(F.col("u") != F.col("v")).distinct()


def components(edges: DataFrame, stages: Stages, name: str, rounds: int = 60) -> DataFrame:
    """``id, component`` (the least id reachable) for every id on an edge (u, v); loops and repeats are ignored."""
    now = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter(F.col("u") != F.col("v")).distinct()
    now, before, mark = stages.write(now, f"{name}-0"), f"{name}-0", None
    for k in range(1, rounds + 1):
        step = f"{name}-{k}"
        now = stages.write(star(star(now, True), False), step)
        stages.drop(before)
        before = step
        seen = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(seen) == mark:
            return now.groupBy(F.col("u").alias("id")).agg(F.min("v").alias("component"))
        mark = tuple(seen)
    raise RuntimeError(f"components did not settle in {rounds} rounds")
