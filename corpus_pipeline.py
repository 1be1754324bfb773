"""Corpus pipeline: quality rules, line dedup, near-dedup, benchmark decontamination, byte-level BPE.

Each stage takes (spark, docs, sf_dir), works on all that the one before kept and returns the columns of documents; the
last returns each kept document's ids as counts and digests. Between stages the rows are written and read again.

Defined cases, in every stage: null or empty texts fail the quality rules and so leave in the first stage; a stage run
on its own keeps them, linked with nothing and not contaminated; extra columns are carried to the last stage; an empty
table stays empty; of rows that share a doc_id all that pass a stage stay.
"""

from __future__ import annotations

from setmatch import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setmatch.llm import bpe, decontaminate, line_dedup, minhash_dedup, quality_rules
from setmatch.llm.common import Stages, documents, table

ORACLE_SQL = None  # hashed likelihood ratios, content-defined chunks and merges are beyond SQL; tests hold brute force against it


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the base rules or the likelihood ratio go. The verdict travels with its row, without a join."""
    return quality_rules.keep(docs, table(spark, sf_dir, "labels"))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return line_dedup.dedup_lines(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Five-word shingles, similarity 0.8; the least doc_id of each group stays."""
    groups = minhash_dedup.near_groups(spark, docs, minhash_dedup.NearSpec())
    gone = groups.filter(~F.col("kept")).select(F.col("doc_id").alias("copied_id")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["copied_id"], "left_anti")


def leak_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.remove_leaks(docs, table(spark, sf_dir, "benchmark"))


def encode_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return bpe.round_trip(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("quality_rules", quality_stage),
    ("line_dedup", line_stage),
    ("near_dedup", near_stage),
    ("decontamination", leak_stage),
    ("byte_bpe", encode_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    stages, docs = Stages(spark, "pipeline"), documents(spark, sf_dir)
    for k, (name, stage) in enumerate(STAGES):
        docs = stages.write(stage(spark, docs, sf_dir), name)
        if k:
            stages.drop(STAGES[k - 1][0])
    return docs
