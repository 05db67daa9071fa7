"""Quality by compression: zstandard dictionaries of good and of bad labelled text.

A text is cut into small blocks (whole, none left out), so that a block's size depends on the dictionary
and not on what the block itself repeats; each is compressed with either dictionary. The difference of the
two sizes over the text's length is the one measure of quality. A logistic calibration, fitted on labelled
documents that the dictionaries have not seen, turns it into a probability; as the measure is the surer the
longer a text is, the calibration's slope and intercept go with the logarithm of the length.

The model is fitted on a bounded sample of labelled documents (`per_class` of each class, half for the
dictionaries, half for the calibration); scoring is one narrow pass over all documents.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import arrow_pass, is_held_out, labelled_sample, utf8
from .logistic import Logistic, prior_weights

#: Labelled documents of each class that a model is fitted on.
PER_CLASS = 2000
BLOCK, DICTIONARY, LEVEL = 128, 32768, 3
THRESHOLD = 0.3


def blocks(text: bytes) -> list[bytes]:
    return [text[i : i + BLOCK] for i in range(0, len(text), BLOCK)] or [b""]


def dictionary(texts: list[bytes]) -> bytes:
    """A trained dictionary, or the texts' own tail where there are too few to train on."""
    parts = [b for t in texts for b in blocks(t) if b]
    try:
        return zstandard.train_dictionary(DICTIONARY, parts).as_bytes()
    except zstandard.ZstdError:
        return b"".join(parts)[-DICTIONARY:]


class CompressionModel:
    """Picklable: the two dictionaries and the calibration. Compressors are made where they are used."""

    def __init__(self, good: list[bytes], bad: list[bytes]):
        self.good, self.bad = dictionary(good), dictionary(bad)
        self.calibration, self.base = None, 0.5

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "made"}

    def _compressors(self):
        if "made" not in self.__dict__:
            self.made = [zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(d) if d else None) for d in (self.good, self.bad)]
        return self.made

    def difference(self, text: bytes) -> float:
        """How much smaller the text gets with the good dictionary than with the bad one, by its length."""
        good, bad = (sum(len(c.compress(b)) for b in blocks(text)) for c in self._compressors())
        return (bad - good) / (len(text) + 16)

    def features(self, texts: list[bytes]) -> np.ndarray:
        """The difference, the logarithm of the length and their product."""
        if not texts:
            return np.zeros((0, 3))
        d, n = np.array([self.difference(t) for t in texts]), np.log(np.array([len(t) + 16.0 for t in texts]))
        return np.c_[d, n, d * n]

    def score(self, texts: list[bytes]) -> np.ndarray:
        if self.calibration is None or not texts:
            return np.full(len(texts), self.base)
        return self.calibration(self.features(texts))


def fit(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> CompressionModel:
    """Learns from labelled documents that are not held out. Without both classes every score is the
    share of good ones (0.5 without any label)."""
    sample = [(text.encode("utf-8", "surrogatepass"), y) for _, text, y in labelled_sample(docs, labels, "quality", per_class)]
    by = {y: [t for t, k in sample if k == y] for y in (0, 1)}
    model = CompressionModel(by[1][::2], by[0][::2])
    n = {r[0]: r[1] for r in labels.where(F.col("quality").isin(0, 1) & ~is_held_out(F.col("doc_id"))).groupBy("quality").count().collect()}
    model.base = n.get(1, 0) / max(1, sum(n.values())) if n else 0.5
    rest = by[0][1::2] + by[1][1::2]
    if by[0][1::2] and by[1][1::2]:
        y = np.array([0.0] * len(by[0][1::2]) + [1.0] * len(by[1][1::2]))
        model.calibration = Logistic(model.features(rest), y, prior_weights(y, model.base))
    return model


def quality_scores(docs: DataFrame, model: CompressionModel) -> DataFrame:
    """docs with `score` (probability of label 1), a row for each row of docs. Null counts as an empty text;
    empty texts get a score like any other, from their length; equal texts, rows that repeat among them, get
    equal scores; an empty table gives an empty one. A column named score is replaced, others pass."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    frame = docs.drop("score")
    at = frame.columns.index("text")
    schema = T.StructType([*frame.schema.fields, T.StructField("score", T.DoubleType())])
    names = schema.fieldNames()

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([*batch.columns, pa.array(shared.value.score(utf8(batch.column(at))), pa.float64())], names)

    return arrow_pass(frame, run, schema)


def keep_good(docs: DataFrame, model: CompressionModel, threshold: float = THRESHOLD) -> DataFrame:
    """The documents with a score of at least `threshold`, in their own columns; a tie with it stays, and rows
    that repeat stay or go together. An empty table gives an empty one."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        return batch.filter(pa.array(shared.value.score(utf8(batch.column(at))) >= threshold))

    return arrow_pass(docs, run, docs.schema)
