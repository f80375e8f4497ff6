"""Quality classifier: naive Bayes support vectors over hashed n-gram indicators."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import CACHES, crc_of_id, release_memory, released

#: Features; labelled documents that the model is fitted on at most; folds that are held out of it; kept from this score.
BITS, SAMPLE, FOLDS, KEEP_FROM = 20, 5000, 5, 0.3
CACHED = 100_000


class Codes(dict):
    """Word -> 64-bit code, for at most CACHED words."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        code = xxhash.xxh3_64_intdigest(word)
        if len(self) < CACHED:
            self[word] = code
        return code


_codes, _ends = Codes(), Codes()
CACHES += [_codes, _ends]
_MULTIPLY = np.uint64(0x9E3779B97F4A7C15)


def features(text: str | None) -> np.ndarray:
    """Sorted numbers of the n-grams that the text has: words, pairs of words, the last three bytes of words, and one
    for each tenth of all pairs that repeat a word."""
    words = (text or "").encode().lower().split()
    if not words:
        return np.zeros(0, dtype=np.uint32)
    one = np.fromiter(map(_codes.__getitem__, words), np.uint64, len(words))
    ends = {w[-3:] for w in set(words)}
    end = np.fromiter(map(_ends.__getitem__, ends), np.uint64, len(ends)) ^ np.uint64(0x5851F42D4C957F2D)
    tenths = int(np.ceil(10 * np.mean(one[:-1] == one[1:]))) if len(one) > 1 else 0
    twice = np.fromiter((_ends[b"twice %d" % k] for k in range(1, tenths + 1)), np.uint64, tenths)
    grams = np.concatenate([one, (one[:-1] * _MULTIPLY + one[1:]) * _MULTIPLY, end, twice])
    return np.unique((grams >> np.uint64(64 - BITS)).astype(np.uint32))


@dataclass
class Model:
    weights: np.ndarray  # float32, of each n-gram: the hinge-loss weight times the log-count ratio
    bias: float
    slope: float
    shift: float

    def margin(self, found: np.ndarray) -> float:
        return self.bias + (float(self.weights[found].sum()) / np.sqrt(len(found)) if len(found) else 0.0)

    def score(self, text: str | None) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.slope * self.margin(features(text)) + self.shift, -30, 30))))


def log_count_ratios(rows: list[np.ndarray], y: np.ndarray, smoothing: float = 1.0) -> np.ndarray:
    """log of the share of an n-gram among positives over its share among negatives."""
    counts = [np.full(1 << BITS, smoothing) for _ in range(2)]
    for row, label in zip(rows, y, strict=True):
        counts[int(label > 0)][row] += 1
    return (np.log(counts[1] / counts[1].sum()) - np.log(counts[0] / counts[0].sum())).astype(np.float32)


def fit_hinge(rows: list[np.ndarray], scale: np.ndarray, y: np.ndarray, cost: float = 1.0, epochs: int = 12) -> tuple[np.ndarray, float]:
    """min |w|^2 / 2 + cost * sum of hinge losses by dual coordinate descent: one variable in [0, cost] for each row,
    minimised in turn in an order drawn anew for each pass. The bias is the weight of a feature that is always 1."""
    rng = np.random.default_rng(17)
    values = [scale[r] / np.sqrt(max(len(r), 1)) for r in rows]
    w, bias, dual = np.zeros(len(scale), dtype=np.float64), 0.0, np.zeros(len(rows))
    square = np.asarray([float(v @ v) + 1 for v in values])
    # the rarer label weighs more
    share = np.where(y > 0, (y > 0).mean(), (y < 0).mean())
    most = cost * 0.5 / share
    for _ in range(epochs):
        moved = 0.0
        for i in rng.permutation(len(rows)):
            slack = y[i] * (float(w[rows[i]] @ values[i]) + bias) - 1
            new = min(max(dual[i] - slack / square[i], 0.0), most[i])
            step = (new - dual[i]) * y[i]
            if step:
                w[rows[i]] += step * values[i]
                bias += step
                moved = max(moved, abs(step))
                dual[i] = new
        if moved < 1e-3:
            break
    return (w * scale).astype(np.float32), bias


def calibrated(margin: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and shift of the logistic curve that turns margins into chances, by Newton steps."""
    t = np.where(y > 0, (np.sum(y > 0) + 1) / (np.sum(y > 0) + 2), 1 / (np.sum(y < 0) + 2))
    a, b = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * margin + b, -30, 30)))
        g = np.array([np.sum((p - t) * margin), np.sum(p - t)]) + np.array([1e-3 * a, 0])
        v = p * (1 - p)
        h = np.array([[np.sum(v * margin * margin) + 1e-3, np.sum(v * margin)], [np.sum(v * margin), np.sum(v) + 1e-6]])
        step = np.linalg.solve(h, g)
        a, b = a - step[0], b - step[1]
        if np.abs(step).max() < 1e-8:
            break
    return max(a, 1e-3), b


def fit(rows: list[np.ndarray], labels: np.ndarray) -> Model:
    """Every fifth row is left out of a first fit and sets the logistic curve; the weights come from all rows."""
    y = np.where(labels > 0, 1.0, -1.0)
    if not len(y) or abs(y.sum()) == len(y):  # nothing to tell apart: all like the one label, and kept if there is none
        return Model(np.zeros(1 << BITS, np.float32), 0.0, 1.0, 4.0 if not len(y) or y[0] > 0 else -4.0)

    def trained(part: np.ndarray) -> tuple[np.ndarray, float]:
        own = [rows[i] for i in part]
        return fit_hinge(own, log_count_ratios(own, y[part]), y[part])

    out = np.arange(len(y)) % 5 == 0
    slope, shift = 4.0, 0.0
    if np.unique(y[~out]).size == 2 and np.unique(y[out]).size == 2:
        first = Model(*trained(np.flatnonzero(~out)), 1.0, 0.0)
        slope, shift = calibrated(np.asarray([first.margin(rows[i]) for i in np.flatnonzero(out)]), y[out])
    return Model(*trained(np.arange(len(y))), slope, shift)


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, folds: int = FOLDS) -> Model:
    """Fits on at most `sample` labelled documents outside the held-out fold, those with the least hashes of doc_id.

    The sample is joined by broadcast, as `sample` bounds it; only n-gram numbers come to the driver."""
    usable = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isNotNull() & (crc_of_id(F.col("doc_id")) % folds != 0))
    chosen = usable.groupBy("doc_id").agg(F.max("quality").alias("_label")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)

    def numbers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch["doc_id"], batch["_label"], pa.array([features(t).tobytes() for t in batch["text"].to_pylist()], pa.binary())], ["doc_id", "label", "found"])

    joined = docs.select(F.col("doc_id").cast("long"), "text").join(F.broadcast(chosen.select(F.col("doc_id").cast("long"), F.col("_label").cast("int"))), "doc_id").select("doc_id", "_label", "text")
    rows = sorted(joined.mapInArrow(released(numbers), "doc_id long, label int, found binary").collect())
    model = fit([np.frombuffer(r["found"], np.uint32) for r in rows], np.asarray([r["label"] for r in rows]))
    del rows
    release_memory()
    return model


def scored(docs: DataFrame, model: Model, name: str = "score") -> DataFrame:
    """docs with a score from 0 to 1 for each whole text; null and empty texts get what the bias says."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def score(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in batches:
            yield pd.Series([sent.value.score(t) for t in texts], dtype="float64")
        release_memory()

    return docs.withColumn(name, score(F.col("text")))


def classify(docs: DataFrame, labels: DataFrame, keep_from: float = KEEP_FROM, folds: int = FOLDS) -> DataFrame:
    """docs with held_out, score and predicted. Text is a score's only input. A null doc_id is never held out, nor is it
    learnt from; repeated rows score alike; without labels, or with one label only, all rows get that label."""
    out = scored(docs, train(docs, labels, folds=folds))
    held = F.coalesce(crc_of_id(F.col("doc_id")) % folds == 0, F.lit(False))
    return out.withColumn("held_out", held).withColumn("predicted", (F.col("score") >= keep_from).cast("int"))
