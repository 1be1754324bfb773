"""Given tables, watch-list files and the versioned filter bank."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession

WATCHLIST = "site string, item string, ts timestamp, weight bigint"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_watchlist(spark: SparkSession, path: str, fmt: str, site: str | None = None) -> DataFrame:
    """Watch-lists as csv or json with the declared schema, or as text with one item a line and ``site`` given."""
    if fmt == "text":
        return spark.read.text(path).selectExpr(f"'{site}' as site", "value as item", "cast(null as timestamp) as ts", "1L as weight")
    reader = spark.read.schema(WATCHLIST)
    return reader.csv(path, header=True) if fmt == "csv" else reader.json(path)


class Bank:
    """Filters on disk: one folder a version, and a small manifest that names the one in force."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        self._fs_path = spark._jvm.org.apache.hadoop.fs.Path(self.root)
        self._fs = self._fs_path.getFileSystem(spark._jsc.hadoopConfiguration())

    def _path(self, name: str):
        return self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")

    def _put(self, name: str, state: dict) -> None:
        out = self._fs.create(self._path("manifest.tmp"), True)
        out.write(bytearray(json.dumps(state).encode()))
        out.close()
        if self._fs.exists(self._path(name)):
            self._fs.delete(self._path(name), False)
        self._fs.rename(self._path("manifest.tmp"), self._path(name))

    def save(self, filters: DataFrame, version: int, **state) -> None:
        """Writes a version, then its own manifest, then the one in force; saving a version again replaces it."""
        filters.write.mode("overwrite").partitionBy("kind").parquet(f"{self.root}/v{version}")
        self._put(f"manifest-{version}.json", {"version": version, **state})
        self._put("manifest.json", {"version": version, **state})

    def state(self, version: int | None = None) -> dict | None:
        """The manifest in force, or the one that a version was saved with."""
        name = "manifest.json" if version is None else f"manifest-{version}.json"
        if not self._fs.exists(self._path(name)):
            return None
        return json.loads(self.spark.read.text(f"{self.root}/{name}", wholetext=True).first()[0])

    def load(self, version: int | None = None) -> DataFrame | None:
        state = self.state(version)
        return None if state is None else self.spark.read.parquet(f"{self.root}/v{state['version']}").select("kind", "site", "word", "bits")
