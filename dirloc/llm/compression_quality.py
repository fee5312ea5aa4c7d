"""Quality by compression: a text that good documents help to compress more than bad ones do is good.

Two zstandard dictionaries are trained, on good and on bad labelled text. A text is compressed with each; the
difference of the two sizes, over the text's size and over the larger of the two, goes through a logistic curve
fitted to labelled texts that neither dictionary has seen.

Defined results: null and empty texts have difference 0 and so the curve's value there; very long texts are compressed
whole, one at a time; without both classes among the labelled rows every score is the share of label 1 (0.5 without
labels); texts that tie in size with both dictionaries have difference 0; repeated rows score alike, each with its row;
an empty table gives an empty result; only the id and the text are read, so further columns, whatever their names, do
not matter; ids are whole numbers (others fail in the cast); a null id is kept.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.llm import common

#: At most so many labelled rows are learned from, whole.
SAMPLE_ROWS = 8000
DICTIONARY_BYTES, LEVEL = 112_640, 3


@dataclass
class Model:
    good: bytes
    bad: bytes
    trained: bool
    weights: np.ndarray | None
    prior: float

    def compressors(self) -> list[zstandard.ZstdCompressor]:
        kind = zstandard.DICT_TYPE_FULLDICT if self.trained else zstandard.DICT_TYPE_RAWCONTENT
        return [zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(d, dict_type=kind), write_content_size=False, write_dict_id=False) for d in (self.good, self.bad)]


def features(text: bytes, good: zstandard.ZstdCompressor, bad: zstandard.ZstdCompressor) -> tuple[float, float]:
    g, b = len(good.compress(text)), len(bad.compress(text))
    return (b - g) / (len(text) + 1), (b - g) / max(g, b)


def _dictionaries(good: list[bytes], bad: list[bytes]) -> tuple[bytes, bytes, bool]:
    """Trained ones; where the texts are too few for training, their own bytes."""
    try:
        return *(zstandard.train_dictionary(DICTIONARY_BYTES, x).as_bytes() for x in (good, bad)), True
    except zstandard.ZstdError:
        return *(b"\n".join(x)[-DICTIONARY_BYTES:] for x in (good, bad)), False


def fit(rows: list[tuple[str, int]]) -> Model:
    """The first two thirds of the rows make the dictionaries, the rest the curve."""
    y = np.array([r[1] for r in rows], float)
    prior = float(y.mean()) if len(y) else 0.5
    first = rows[: 2 * len(rows) // 3]
    good, bad = ([t.encode() for t, label in first if label == k and t] for k in (1, 0))
    rest = rows[len(first) :]
    if not good or not bad or len({label for _, label in rest}) < 2:
        return Model(b"", b"", False, None, prior)
    model = Model(*_dictionaries(good, bad), None, prior)
    pair = model.compressors()
    x = np.array([features(t.encode(), *pair) for t, _ in rest])
    model.weights = common.logistic(x * 10, np.array([label for _, label in rest], float))
    return model


def score(docs: DataFrame, model: Model, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id and score of every document; texts are compressed whole."""
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        pair = m.compressors() if m.weights is not None else None
        for batch in common.pieces(batches, 1):
            if pair:
                x = np.array([features(t, *pair) for t in common.utf8(batch.column(1))])
                s = common.sigmoid(np.column_stack([x * 10, np.ones(len(x))]) @ m.weights)
            else:
                s = np.full(batch.num_rows, m.prior)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(s)], names=["doc_id", "score"])

    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, "doc_id long, score double")


def judge(docs: DataFrame, labels: DataFrame, *, modulus: int = 5, held: int = 0, threshold: float = 0.3, rows: int = SAMPLE_ROWS) -> DataFrame:
    """Learns from labelled rows outside the held-out remainder, scores all: doc_id, held_out, score, predicted."""
    model = fit(common.labelled_sample(docs, labels, "quality", modulus, held, rows))
    return score(docs, model).select("doc_id", (common.remainder("doc_id", modulus) == held).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
