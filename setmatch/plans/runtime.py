"""Spark's own Bloom filter of a join's small side, as a baseline."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The runtime settings of that filter; the thresholds are those under which it is tried at all.
SETTINGS = {
    "spark.sql.optimizer.runtime.bloomFilter.enabled": None,
    "spark.sql.optimizer.runtime.bloomFilter.applicationSideScanSizeThreshold": "1",
    "spark.sql.autoBroadcastJoinThreshold": "-1",
}


def filtered_join(spark: SparkSession, lines: DataFrame, parts: DataFrame, on: bool) -> DataFrame:
    """Lines for each brand of some parts by a shuffled join, planned with or without the filter; the session is left as it was."""
    before = {k: spark.conf.get(k) for k in SETTINGS}
    try:
        for k, v in SETTINGS.items():
            spark.conf.set(k, v or str(on).lower())
        out = lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))
        out._jdf.queryExecution().executedPlan()  # planned under these settings
        return out
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
