"""The queries of the ten operators and of the pipeline, and their SQL where SQL can express them."""

from __future__ import annotations

from setmatch import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, decontaminate, line_dedup, minhash_dedup, quality_classifier, quality_rules, rlz_dedup, secret_scan, suffix_dedup, token_files
from .common import Stages, documents, table
from .oracles import ORACLES  # noqa: F401


def op1_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{Stages(spark, 'token-files').root}/files"
    token_files.write_ids(documents(spark, sf_dir), path, _tokenizer_assets.path("byte_bpe_50k.json"), end_id=2)
    return token_files.read_ids(spark, path)


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(documents(spark, sf_dir), table(spark, sf_dir, "labels")).withColumn("score", F.round("score", 9))


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op4_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_classifier.classify(documents(spark, sf_dir), table(spark, sf_dir, "labels"))


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.verdicts(documents(spark, sf_dir), table(spark, sf_dir, "benchmark"))


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_dedup.remove_chunks(documents(spark, sf_dir).select("doc_id", "text"))
    return done.select("row.doc_id", "n_lines", "n_chunks", "n_removed", "n_removed_lines", F.sha2(F.coalesce("kept", F.lit("")).cast("binary"), 256).alias("kept_sha256"))


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(spark, documents(spark, sf_dir), window=200)


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secret_scan.scan(spark, documents(spark, sf_dir), words=secret_scan.word_list(_tokenizer_assets.path("byte_bpe_50k.tiktoken")))
    return found.select("doc_id", "no", F.sha2(F.col("value").cast("binary"), 256).alias("value_sha256"), F.length("value").cast("long").alias("length"), "vote", "secret")


def op9_minhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash_dedup.near_groups(spark, documents(spark, sf_dir), minhash_dedup.NearSpec(shingle=2, percent=80))


def op10_rlz_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rlz_dedup.remove_copied(spark, documents(spark, sf_dir), window=20)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_token_files, op2_quality_rules, op3_byte_bpe, op4_quality_classifier, op5_decontamination, op6_line_dedup, op7_suffix_dedup, op8_secret_scan, op9_minhash_dedup, op10_rlz_dedup, pipeline)}
