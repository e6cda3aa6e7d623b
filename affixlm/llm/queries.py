"""Queries of the pipeline operators: each applies one operator, with production parameters, to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import metric_join, minhash, packing, pii, quality, recompress, secrets, sentencepiece_scan, simhash, token_counts
from .common import load
from .sqltwins import OP2, OP9, OP10


def op1_quality_bayes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def op2_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metric_join.near_duplicates(load(spark, sf_dir, "embeddings"))


def op3_simhash_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.digest(load(spark, sf_dir, "documents"))


def op4_sentencepiece_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentencepiece_scan.digest(load(spark, sf_dir, "documents"))


def op5_length_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(load(spark, sf_dir, "documents"))


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.find(load(spark, sf_dir, "documents"))


def op7_contextual_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(load(spark, sf_dir, "documents"))


def op8_edit_aware_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count(load(spark, sf_dir, "documents"), edits=token_counts.sample_edits("text")).drop("lengths", "counts")


def op9_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(load(spark, sf_dir, "documents"))


def op10_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return recompress.digest(load(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_quality_bayes, op2_embedding_near_dedup, op3_simhash_fingerprints, op4_sentencepiece_scan, op5_length_packing, op6_secret_scan, op7_contextual_pii, op8_edit_aware_counts, op9_minhash_near_dedup, op10_substring_dedup)}
ORACLES = {"op2_embedding_near_dedup": OP2, "op9_minhash_near_dedup": OP9, "op10_substring_dedup": OP10}
