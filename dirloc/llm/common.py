"""What the text operators share: words, samples, Arrow batches."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Separators of words: space and U+0009 to U+000D. bytes.split() splits at just these.
SEPARATORS = r"[\x20\x09-\x0D]+"


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/labels.parquet")


def remainder(doc_id: str, modulus: int) -> Column:
    """crc32 of the id as text, modulo `modulus`."""
    return F.crc32(F.col(doc_id).cast("string")) % modulus


def words(text: Column) -> Column:
    """The words of a text, in order; a null text has none."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SEPARATORS, -1), "")


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, modulus: int, held: int, most: int) -> list[tuple[str, int]]:
    """At most `most` labelled training rows as (whole text, label), in a fixed random order.

    The rows with the least hashes of their ids are drawn, never those of the held-out remainder; `most` bounds the rows
    that are broadcast and those that reach the driver. Rows with a null text or label are left out; of repeated labels
    the larger counts; of rows that share an id those with the least hashes of their texts come first.
    """
    usable = labels.where(F.col(label).isin(0, 1) & (remainder("doc_id", modulus) != held)).groupBy(F.col("doc_id").alias("_id")).agg(F.max(F.col(label).cast("int")).alias("_y"))
    drawn = usable.orderBy(F.xxhash64("_id"), "_id").limit(most)
    texts = docs.where(F.col("text").isNotNull()).select(F.col("doc_id").alias("_id"), F.col("text").alias("_text"))
    met = texts.join(F.broadcast(drawn), "_id").select(F.xxhash64("_id").alias("_h"), F.xxhash64("_text").alias("_t"), "_text", "_y")
    got = met.orderBy("_h", "_t").limit(most).select("_text", "_y").toPandas()
    return list(zip(got["_text"], got["_y"].astype(int), strict=True))


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> np.ndarray:
    """Weights of a logistic regression by Newton's method; the last one is the intercept."""
    x = np.column_stack([x, np.ones(len(x))])
    w = np.zeros(x.shape[1])
    for _ in range(50):
        p = sigmoid(x @ w)
        step = np.linalg.solve((x * (p * (1 - p) + 1e-6)[:, None]).T @ x + ridge * np.eye(len(w)), x.T @ (p - y) + ridge * w)
        w -= np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return w


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -500, 500)))


def pieces(batches: Iterator[pa.RecordBatch], text: int, most_bytes: int = 4_000_000) -> Iterator[pa.RecordBatch]:
    """The batches, cut so that the texts of each come to about `most_bytes` or are one text."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False)
        start, held = 0, 0
        for i, n in enumerate(sizes):
            if held and held + n > most_bytes:
                yield batch.slice(start, i - start)
                start, held = i, 0
            held += int(n)
        yield batch.slice(start)


def utf8(column: pa.Array) -> list[bytes]:
    """The texts as bytes; null as empty."""
    return pc.fill_null(column.cast(pa.binary()), b"").to_pylist()
