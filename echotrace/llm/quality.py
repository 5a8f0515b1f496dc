"""Quality classifier (operator 5): random Fourier features over document statistics, ridge scores, isotonic calibration.

Document statistics are counted in numpy from whole texts. cos(Wx + b) with Gaussian W approximates a Gaussian kernel;
the ridge weights solve normal equations that every partition of the bounded training sample sums for itself, so the
driver adds up a fixed number of (D + 1) x (D + 1) matrices whatever the input. Pool-adjacent-violators turns ridge
scores into probabilities. Neither labels nor lang, source or doc_id enter a score.

Defined cases: null or empty text has the statistics of no words and gets a score; without any usable label every
score is 0.5 with predicted 1 by the rule score >= 0.5; repeated rows are scored each; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_mod, mix64, only, span_hashes, text_chunks, word_spans
from .rules import text_statistics
from .samples import labelled_sample

#: Bound of the training sample, in labelled documents.
MOST_LABELLED = 24_000
FEATURES = 320
BANDWIDTH = 3.0
RIDGE = 3.0
SEED = 11
#: Partitions that the training sample is summed in.
PARTS = 8

_CLASSES = {
    "upper": np.arange(65, 91), "lower": np.arange(97, 123), "digit": np.arange(48, 58), "blank": np.array([32, 9, 10, 13]),
    "bang": np.frombuffer(b"!?", np.uint8), "bar": np.frombuffer(b"|", np.uint8), "stop": np.frombuffer(b".,;:", np.uint8),
    "sign": np.frombuffer(b"#*$%&<>{}[]()=+_@~^/\\", np.uint8), "quote": np.frombuffer(b"'\"`", np.uint8), "high": np.arange(128, 256),
}
_CLASS_OF = np.full(256, len(_CLASSES), np.int64)
for _i, _members in enumerate(_CLASSES.values()):
    _CLASS_OF[_members] = _i


def document_features(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One row of statistics a text."""
    n = len(offsets) - 1
    size = np.diff(offsets)
    count = text_statistics(data, offsets)
    words = np.maximum(count["n_words"], 1)
    row_of = np.repeat(np.arange(n), size)
    kinds = len(_CLASSES) + 1
    shares = np.bincount(row_of * kinds + _CLASS_OF[data], minlength=n * kinds).reshape(n, kinds) / np.maximum(size, 1)[:, None]
    s, e, row = word_spans(data, offsets)
    key = mix64(span_hashes(data, s, e, 1) ^ mix64(row, 7))
    values, first, times = np.unique(key, return_index=True, return_counts=True)
    distinct = np.bincount(row[first], minlength=n)
    most = np.zeros(n)
    np.maximum.at(most, row[first], times)
    short = np.bincount(row, weights=(e - s) <= 3, minlength=n)
    squares = np.bincount(row, weights=(e - s).astype(float) ** 2, minlength=n)
    total = np.bincount(row, weights=(e - s).astype(float), minlength=n)
    mean = total / words
    lines = np.bincount(row_of, weights=data == 10, minlength=n) + 1
    initial_upper = np.bincount(row, weights=(data[s] >= 65) & (data[s] <= 90), minlength=n) if len(s) else np.zeros(n)
    return np.column_stack([
        np.log1p(count["n_words"]), mean, np.sqrt(np.maximum(squares / words - mean**2, 0)), np.sqrt(shares),
        count["n_symbols"] / words, count["n_dup_lines"] / lines, count["n_repeat_words"] / words, distinct / words,
        most / words, short / words, np.log1p(words / lines), initial_upper / words,
    ])


@dataclass
class Model:
    mean: np.ndarray
    spread: np.ndarray
    weights: np.ndarray
    knots: np.ndarray
    levels: np.ndarray

    def score(self, x: np.ndarray) -> np.ndarray:
        if not len(self.knots):
            return np.full(len(x), 0.5)
        return np.clip(np.interp(fourier(x, self.mean, self.spread) @ self.weights, self.knots, self.levels), 0, 1)


def fourier(x: np.ndarray, mean: np.ndarray, spread: np.ndarray) -> np.ndarray:
    """Random Fourier features of standardised statistics, with a constant; the draw depends on SEED alone."""
    draw = np.random.default_rng(SEED)
    w = draw.normal(size=(x.shape[1], FEATURES)) / (BANDWIDTH * np.sqrt(x.shape[1]) / 2)
    z = np.clip((x - mean) / spread, -6, 6) @ w + draw.uniform(0, 2 * np.pi, FEATURES)
    return np.column_stack([np.cos(z) * np.sqrt(2 / FEATURES), np.ones(len(x))])


def isotonic(scores: np.ndarray, labels: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators; returns the mean score and the mean label of every block, both rising. Equal scores are
    one entry, so that they get one level."""
    values, which, count = np.unique(scores, return_inverse=True, return_counts=True)
    blocks: list[list[float]] = []
    for s, y, n in zip(values.tolist(), np.bincount(which, labels).tolist(), count.tolist(), strict=True):
        blocks.append([y, float(n), s * n])
        while len(blocks) > 1 and blocks[-2][0] / blocks[-2][1] >= blocks[-1][0] / blocks[-1][1]:
            last = blocks.pop()
            blocks[-1] = [a + b for a, b in zip(blocks[-1], last, strict=True)]
    table = np.array(blocks)
    return table[:, 2] / table[:, 1], table[:, 0] / table[:, 1]


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", modulus: int = 3, held_out: int = 1, most: int = MOST_LABELLED) -> Model:
    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, offsets, data in text_chunks(batches):
            x = document_features(data, offsets)
            yield pa.RecordBatch.from_arrays([pa.array(list(x), pa.list_(pa.float64())), rows.column(rows.schema.get_field_index("label")).cast(pa.float64())], names=["x", "y"])

    sample = labelled_sample(docs, labels, label, modulus, held_out, most).mapInArrow(measure, "x array<double>, y double").repartition(PARTS).persist()
    try:
        width = len(document_features(np.zeros(0, np.uint8), np.zeros(2, np.int64))[0])
        sums = sample.select(F.posexplode("x").alias("i", "v")).groupBy("i").agg(F.avg("v").alias("m"), F.stddev_pop("v").alias("s")).collect()
        if not sums:
            return Model(np.zeros(width), np.ones(width), np.zeros(FEATURES + 1), np.zeros(0), np.zeros(0))
        mean, spread = np.zeros(width), np.ones(width)
        for r in sums:
            mean[r["i"]], spread[r["i"]] = r["m"], max(r["s"], 1e-3)

        def normal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            a, b = np.zeros((FEATURES + 1, FEATURES + 1)), np.zeros(FEATURES + 1)
            for batch in batches:
                if batch.num_rows:
                    z = fourier(np.vstack(batch.column(0).to_numpy(zero_copy_only=False)), mean, spread)
                    a += z.T @ z
                    b += z.T @ batch.column(1).to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array([a.tobytes()]), pa.array([b.tobytes()])], names=["a", "b"])

        parts = sample.mapInArrow(normal, "a binary, b binary").collect()
        a = sum(np.frombuffer(r["a"]).reshape(FEATURES + 1, FEATURES + 1) for r in parts)
        b = sum(np.frombuffer(r["b"]) for r in parts)
        weights = np.linalg.solve(a + RIDGE * np.diag([1.0] * FEATURES + [1e-6]), b)

        def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if batch.num_rows:
                    z = fourier(np.vstack(batch.column(0).to_numpy(zero_copy_only=False)), mean, spread)
                    yield pa.RecordBatch.from_arrays([pa.array(z @ weights), batch.column(1)], names=["s", "y"])

        pairs = sample.mapInArrow(predict, "s double, y double").collect()
    finally:
        sample.unpersist()
    knots, levels = isotonic(np.array([r["s"] for r in pairs]), np.array([r["y"] for r in pairs]))
    return Model(mean, spread, weights, knots, levels)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id and score of every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, offsets, data in text_chunks(batches):
            yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(model.score(document_features(data, offsets)))], names=["doc_id", "score"])

    return only(docs, "doc_id", "text").mapInArrow(run, "doc_id long, score double")


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    scored = score(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    return scored.select("doc_id", (crc_mod("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
