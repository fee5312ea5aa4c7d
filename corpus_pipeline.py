"""The stages that make training sequences of raw documents.

Each stage takes all that the one before kept. All but the last return the columns of documents; the last returns the
pieces that documents are packed in, with their ids and the row that each is of.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from dirloc.llm import common, mixing, packing, quality_rules, simhash, substrings
from dirloc.plans.lineage import stage


def good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_rules.keep_good(docs)


def different(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.keep_first(docs)


def unrepeated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return substrings.clean(docs)


def balanced(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, with_ids=True)


STAGES = [("quality_rules", good), ("simhash", different), ("substrings", unrepeated), ("mixing", balanced), ("packing", packed)]

#: SQL cannot express all stages; a test holds the rows against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every stage's result is written as Parquet in the shared folder and read again."""
    docs = common.documents(spark, sf_dir)
    for name, step in STAGES:
        docs = stage(step(spark, docs, sf_dir), name)
    return docs
