"""Shared pieces of the training-data operators: inputs, staging in the shared folder, word hashing."""

from __future__ import annotations

import ctypes
import gc
import hashlib
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are maximal runs of code points outside this class (ASCII white space).
WORD_BREAK = r"[\x20\x09-\x0D]+"
NULL_ID = -(1 << 63)  # stands for a null doc_id


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bytes_of(docs: DataFrame) -> DataFrame:
    """``doc_id`` and the whole text as UTF-8 bytes; a null text is empty. Other columns are left behind."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("data"))


def text_id(data: Column) -> Column:
    """60 bits of the SHA-256 digest of some bytes."""
    return F.conv(F.substring(F.sha2(data, 256), 1, 15), 16, 10).cast("long")


def row_keys(docs: DataFrame) -> tuple[Column, Column]:
    """The columns (id, tid) that name a row: its doc_id, a null one being the least, and its text."""
    return F.coalesce(docs["doc_id"].cast("long"), F.lit(NULL_ID)), text_id(F.coalesce(docs["text"], F.lit("")).cast("binary"))


def rows_of(docs: DataFrame) -> DataFrame:
    """``doc_id, tid`` and the bytes: ``tid`` tells rows that repeat a doc_id apart by their texts. A null doc_id is the least."""
    own = bytes_of(docs).select(F.coalesce("doc_id", F.lit(NULL_ID)).alias("doc_id"), "data")
    return own.select("doc_id", text_id(F.col("data")).alias("tid"), "data")


def named(doc_id: Column) -> Column:
    """The doc_id of a row's key."""
    return F.when(doc_id != NULL_ID, doc_id).alias("doc_id")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: the session's ``spark.checkpoint.dir``, or one of our own where it is unset."""
    path = spark.conf.get("spark.checkpoint.dir", "") or spark.sparkContext.getConf().get("spark.checkpoint.dir", "")
    if not path:
        chosen = spark.sparkContext._jsc.sc().getCheckpointDir()
        if chosen.isDefined():
            path = chosen.get()
        else:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            path = "file://" + tempfile.mkdtemp(prefix="setmatch-")
            spark.sparkContext.setCheckpointDir(path)
    return path.rstrip("/")


class Stages:
    """Written tables that cut lineage; each run has a folder of its own in the shared folder."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.root = spark, f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"

    def write(self, df: DataFrame, name: str) -> DataFrame:
        """Writes and reads again; shuffle files that only earlier plans used are given back (Spark frees them on collection)."""
        df.write.mode("overwrite").option("compression", "zstd").parquet(f"{self.root}/{name}")
        del df
        gc.collect()
        self.spark._jvm.System.gc()
        return self.read(name)

    def read(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.root}/{name}")

    def last(self, df: DataFrame) -> DataFrame:
        """Writes a result and gives back everything that was written for it."""
        out = self.write(df, "result")
        folder = self.spark._jvm.org.apache.hadoop.fs.Path(self.root)
        for entry in folder.getFileSystem(self.spark._jsc.hadoopConfiguration()).listStatus(folder):
            if entry.getPath().getName() != "result":
                self.drop(entry.getPath().getName())
        return out

    def drop(self, name: str) -> None:
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def tidy(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same rows; at the end of a task its memory goes back to the system, since an idle worker lives on beside the next stage."""

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
            if trim:
                trim(0)

    return wrapped


class WordHashes(dict):
    """64-bit hashes of words, remembered for as many words as ``most``; a forgotten word is hashed again."""

    def __init__(self, seed: int = 0, most: int = 300_000):
        self.seed, self.most = seed, most

    def __missing__(self, word: bytes) -> int:
        value = xxhash.xxh3_64_intdigest(word, self.seed)
        if len(self) < self.most:
            self[word] = value
        return value

    def array(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


class PublicHashes(WordHashes):
    """The same as the first half of the MD5 digest, which SQL has too."""

    def __missing__(self, word: bytes) -> int:
        value = int.from_bytes(hashlib.md5(word, usedforsecurity=False).digest()[:8], "big")
        if len(self) < self.most:
            self[word] = value
        return value


class SecretHashes(WordHashes):
    """The same under a secret seed, so that words that collide cannot be written in advance."""

    def __init__(self, key: bytes, most: int = 300_000):
        super().__init__(int.from_bytes(key[:8], "little"), most)


K1, K2, K3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93), np.uint64(0xC2B2AE3D27D4EB4F)
S32, S29 = np.uint64(32), np.uint64(29)


def pair_hash(left: np.ndarray, right: np.ndarray, by: np.uint64 = K1) -> np.ndarray:
    """One 64-bit hash for each ordered pair; ``by``: an odd multiplier, secret where collisions must not be written by hand."""
    x = left * by
    x += right
    x ^= x >> S32
    x *= K2
    x ^= x >> S29
    return x
