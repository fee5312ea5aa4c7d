"""One thin query for each operator, over whole tables, with the columns of its contract."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dirloc.llm import common, compression_quality, language, mixing, nearest, packing, quality_rules, simhash, substrings, token_store, toxicity


def quality_rules_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(common.documents(spark, sf_dir)).withColumn("host_rate", F.round("host_rate", 6))


def toxicity_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.judge(common.documents(spark, sf_dir), common.labels(spark, sf_dir))


def compression_quality_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compression_quality.judge(common.documents(spark, sf_dir), common.labels(spark, sf_dir))


def language_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.judge(common.documents(spark, sf_dir))


def substrings_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.judge(common.documents(spark, sf_dir))


def packing_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(common.documents(spark, sf_dir))


def mixing_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.judge(common.documents(spark, sf_dir))


def nearest_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.search(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


def token_store_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_store.round_trip(common.documents(spark, sf_dir))


def simhash_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.judge(common.documents(spark, sf_dir))


QUERIES = {
    "op1_quality_rules": quality_rules_query,
    "op2_toxicity": toxicity_query,
    "op3_compression_quality": compression_quality_query,
    "op4_language": language_query,
    "op5_substrings": substrings_query,
    "op6_packing": packing_query,
    "op7_mixing": mixing_query,
    "op8_nearest": nearest_query,
    "op9_token_store": token_store_query,
    "op10_simhash": simhash_query,
}
