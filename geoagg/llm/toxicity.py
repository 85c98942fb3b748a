"""Toxicity by FTRL-proximal logistic regression over hashed n-grams and skip-grams.

Features are the distinct hashed words, word pairs and pairs with a gap of a document.
Training keeps one accumulated gradient and one squared sum per coordinate, so every
coordinate has its own rate, and the L1 term leaves most weights exactly zero: what is
broadcast for scoring is at most 2**bits weights, whatever the corpus size. It runs on
a bounded sample of labelled rows, taken by a hash of the id; scoring covers every row.
The rates and the L1 term are chosen by cross-validation within a part of those rows, so
nothing is learned from the held-out fold.

Defined results: null and empty texts have only the intercept and still get a score;
labels other than 0 and 1 are ignored, several labels of a document count as their
maximum; without training rows of both kinds every score is the share of label 1 seen
(0 if none); repeated rows are scored each; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.llm.common import Scratch, id_text, table
from geoagg.llm.text import LOWER, NOT_ALNUM, U, mix, row_slices, slices, word_hashes

BITS = 20
#: Most labelled rows used for fitting; a documented bound, scoring has none.
TRAIN_ROWS = 24_000
EPOCHS = 4
#: Most training rows by which the settings are chosen, and the folds of that choice.
CHOICE_ROWS, FOLDS = 6_000, 2


def pairs_of(data: np.ndarray, offsets: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """(document, feature) of every word, word pair and skip pair, repeats included."""
    h, before = word_hashes(LOWER[data], offsets, NOT_ALNUM)
    doc = np.repeat(np.arange(offsets.size - 1), np.diff(before))
    features, owners = [h], [doc]
    for gap, salt in ((1, 0x51), (2, 0x52)):
        if h.size > gap:
            same = doc[gap:] == doc[:-gap]
            features.append(mix(h[:-gap] * U(3) + h[gap:] + U(salt))[same])
            owners.append(doc[gap:][same])
    return np.concatenate(owners), (np.concatenate(features) >> U(64 - bits)).astype(np.int64)


def _featurise(bits: int) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            toxic = batch.column(2)
            for row, data, offsets in row_slices(batch):
                ids = batch.column(0).slice(row, offsets.size - 1)
                doc, feature = pairs_of(data, offsets, bits)
                both = np.unique((doc << bits) | feature)
                doc, feature = both >> bits, (both & ((1 << bits) - 1)).astype(np.int32)
                cuts = np.searchsorted(doc, np.arange(offsets.size))
                sets = [feature[a:b].tobytes() for a, b in zip(cuts, cuts[1:], strict=False)]
                yield pa.RecordBatch.from_arrays([ids, toxic.slice(row, offsets.size - 1), pa.array(sets, pa.binary())], ["doc_id", "toxic", "features"])

    return run


@dataclass(frozen=True)
class Rates:
    """Settings of FTRL: learning rate, its offset, and the two penalties."""

    alpha: float = 1.0
    beta: float = 1.0
    l1: float = 4.0
    l2: float = 1.0


#: Settings tried by cross-validation within the training rows.
GRID = tuple(Rates(alpha, l1=l1) for alpha in (0.5, 1.0) for l1 in (4.0, 8.0, 16.0))


def fit_ftrl(rows: list[tuple[int, np.ndarray]], bits: int, rates: Rates = Rates(), epochs: int = EPOCHS) -> tuple[np.ndarray, float]:  # noqa: B008
    """Weights and intercept; rows: (label, distinct features)."""
    alpha, beta, l1, l2 = rates.alpha, rates.beta, rates.l1, rates.l2
    z, n = np.zeros(1 << bits), np.zeros(1 << bits)
    share = np.mean([y for y, _ in rows]) if rows else 0.0
    if not 0 < share < 1:
        return z, 30.0 if share else -30.0
    bias_z, bias_n = 0.0, 0.0
    start = float(np.log(share / (1 - share)))
    for _ in range(epochs):
        for label, x in rows:
            zx, nx = z[x], n[x]
            root = np.sqrt(nx)
            w = np.where(np.abs(zx) <= l1, 0.0, -(zx - np.sign(zx) * l1) / ((beta + root) / alpha + l2))
            bias = start - bias_z / ((beta + np.sqrt(bias_n)) / alpha)
            g = 1 / (1 + np.exp(-np.clip(w.sum() + bias, -30, 30))) - label
            new = nx + g * g
            z[x] = zx + g - (np.sqrt(new) - root) / alpha * w
            n[x] = new
            bias_z += g - (np.sqrt(bias_n + g * g) - np.sqrt(bias_n)) / alpha * (bias - start)
            bias_n += g * g
    w = np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((beta + np.sqrt(n)) / alpha + l2))
    return w, float(start - bias_z / ((beta + np.sqrt(bias_n)) / alpha))


def _rows(batches: Iterator[pa.RecordBatch]) -> list[tuple[int, np.ndarray]]:
    return [(y, np.frombuffer(x, np.int32)) for b in batches for y, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)]


def log_loss(rows: list[tuple[int, np.ndarray]], w: np.ndarray, bias: float) -> float:
    """Summed over rows."""
    margin = np.array([(1 - 2 * y) * (w[x].sum() + bias) for y, x in rows])
    return float(np.logaddexp(0, margin).sum())


def in_order(sets: DataFrame) -> DataFrame:
    """All training rows in one task and one order; the bound on their number is that of the task."""
    return sets.coalesce(1).sortWithinPartitions(F.xxhash64("doc_id"), "doc_id").select("toxic", "features")


def _validate(bits: int, folds: int) -> Callable:
    """(setting, loss) of every setting, fitted without each fold in turn and measured on it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = _rows(batches)
        loss = [0.0] * len(GRID)
        for fold in range(folds):
            train, test = [r for k, r in enumerate(rows) if k % folds != fold], rows[fold::folds]
            for setting, rates in enumerate(GRID if train and test else ()):
                loss[setting] += log_loss(test, *fit_ftrl(train, bits, rates))
        yield pa.RecordBatch.from_arrays([pa.array(range(len(GRID)), pa.int32()), pa.array(loss)], ["setting", "loss"])

    return run


def choose(sets: DataFrame, bits: int, rows: int = CHOICE_ROWS, folds: int = FOLDS) -> Rates:
    """The settings with the least loss in cross-validation on about so many training rows, in one task.

    sets has only rows outside the held-out fold, so nothing is learned from that.
    """
    share = min(1.0, rows / max(1, sets.count()))
    some = sets.where(F.pmod(F.xxhash64("doc_id", F.lit("choice")), F.lit(1 << 20)) < int(share * (1 << 20)))
    found = in_order(some).mapInArrow(_validate(bits, folds), "setting int, loss double").collect()
    best = min(found, key=lambda r: (r.loss, r.setting), default=None)
    return GRID[best.setting] if best else Rates()


def _train(bits: int, rates: Rates) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, bias = fit_ftrl(_rows(batches), bits, rates)
        at = np.flatnonzero(w)
        yield pa.RecordBatch.from_arrays([pa.array([*at.tolist(), -1], pa.int32()), pa.array([*w[at].tolist(), bias])], ["feature", "weight"])

    return run


def _score(weights, bits: int) -> Callable:  # noqa: ANN001
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, bias = weights.value
        for batch in batches:
            for ids, data, offsets in slices(batch):
                doc, feature = pairs_of(data, offsets, bits)
                live = np.flatnonzero(w[feature])
                both = np.unique((doc[live] << bits) | feature[live])
                total = np.bincount(both >> bits, w[both & ((1 << bits) - 1)], minlength=len(ids)) + bias
                yield pa.RecordBatch.from_arrays([ids, pa.array(1 / (1 + np.exp(-np.clip(total, -30, 30))))], ["doc_id", "score"])

    return run


def remainder(key: Column) -> Column:
    return F.crc32(key.cast("string").cast("binary")) % 4


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", target: str = "toxic", bits: int = BITS, rows: int = TRAIN_ROWS) -> tuple[np.ndarray, float]:
    """Weights and intercept from at most so many labelled rows of docs outside the held-out fold."""
    own = labels.where(F.col(target).isin(0, 1) & (remainder(F.col(key)) != 2)).groupBy(F.col(key).cast("long").alias("doc_id")).agg(F.max(target).cast("int").alias("toxic"))
    spread = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20))
    total = own.count()
    if total > rows:  # keeps within the bound to a few standard deviations
        own = own.where(spread < int((rows - 4 * rows**0.5) / total * (1 << 20)))
    joined = id_text(docs, key, text).withColumnRenamed(key, "doc_id").join(F.broadcast(own), "doc_id").select("doc_id", "text", "toxic")
    sets = Scratch(docs.sparkSession, "toxicity").keep(joined.mapInArrow(_featurise(bits), "doc_id long, toxic int, features binary"), "train")
    rates = choose(sets, bits)
    found = in_order(sets).mapInArrow(_train(bits, rates), "feature int, weight double").collect()
    w = np.zeros(1 << bits)
    for r in found:
        if r.feature >= 0:
            w[r.feature] = r.weight
    return w, next((r.weight for r in found if r.feature < 0), -30.0)


def toxicity_scores(docs: DataFrame, model: tuple[np.ndarray, float], key: str = "doc_id", text: str = "text", bits: int = BITS) -> DataFrame:
    """doc_id, score of every row of docs."""
    weights = docs.sparkSession.sparkContext.broadcast(model)
    return id_text(docs, key, text).withColumnRenamed(key, "doc_id").mapInArrow(_score(weights, bits), "doc_id long, score double")


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = toxicity_scores(docs, fit(docs, table(spark, sf_dir, "labels")))
    return out.select("doc_id", F.coalesce(remainder(F.col("doc_id")) == 2, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))
