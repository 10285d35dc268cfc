"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic texts are the positives; all other text is unlabelled, a mixture that holds toxic texts too, in the share
of the class prior. The risk of a classifier is the positives' risk times the prior, plus the unlabelled texts' risk as
negatives, less the part of it that the positives among them make; where that difference falls below zero the step
goes the other way, which keeps a flexible model from overfitting. The model is linear over hashed words.

Fitted on a bounded sample (``positives`` and ``unlabelled`` rows, drawn by the id's hash over all documents); every row
is scored over its whole text. Defined results: a null text or one without known words scores the intercept; without any
positive row the intercept is -30 and all scores are below 1e-12.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from abbrjoin.llm import kernels as K
from abbrjoin.llm.decontaminate import SPLITS

BITS = 20


def word_features(data: np.ndarray, offsets: np.ndarray, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """(row, hashed word) of every word of the rows, words lower-cased."""
    rows, found = [], []
    for a, b in K.chunks(offsets):
        own = K.LOWER[data[offsets[a] : offsets[b]]]
        start, end, before = K.words(own, offsets[a : b + 1] - offsets[a], SPLITS)
        found.append((K.span_hash(K.prefix_hash(own), start, end) >> np.uint64(64 - bits)).astype(np.int64))
        rows.append(np.repeat(np.arange(a, b), np.diff(before)))
    if not rows:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate(rows), np.concatenate(found)


@dataclass
class Model:
    weights: np.ndarray  # of the hashed words, 2^bits
    intercept: float
    prior: float


def _sample_features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        row, word = word_features(*K.text_buffer(batch.column("text")))
        key = np.unique((row << 32) | word)
        cut = np.searchsorted(key >> 32, np.arange(batch.num_rows + 1))
        words = (key & 0xFFFFFFFF).astype(np.int32)
        yield pa.RecordBatch.from_arrays([batch.column("positive"), pa.array([words[a:b].tobytes() for a, b in zip(cut[:-1], cut[1:], strict=True)], pa.binary())], names=["positive", "words"])


def _sums(values: np.ndarray, cut: np.ndarray) -> np.ndarray:
    total = np.concatenate(([0.0], np.cumsum(values)))
    return total[cut[1:]] - total[cut[:-1]]


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def train(positive: list[np.ndarray], unlabelled: list[np.ndarray], prior: float, bits: int = BITS, steps: int = 400, rate: float = 0.05, decay: float = 5e-5, least: int = 5, clear: float = 5.0, floor: float = 0.0) -> Model:
    """Adam on the non-negative risk with the logistic loss.

    Only words that set the positives apart have a weight: in ``least`` of them or more, whatever share of all positives
    that is, and more frequent there than in unlabelled texts by ``clear`` standard errors. Words of a few texts would let
    a sample of some hundred positives be learnt by heart.
    """
    rows = positive + unlabelled
    if not positive or not unlabelled:
        return Model(np.zeros(1 << bits, np.float32), -30.0, prior)
    here, there = (np.bincount(np.concatenate([np.zeros(0, np.int64), *x]).astype(np.int64), minlength=1 << bits) for x in (positive, unlabelled))
    rate_p, rate_u = here / len(positive), there / len(unlabelled)
    pooled = (here + there) / len(rows)
    error = np.sqrt(np.maximum(pooled * (1 - pooled), 1e-12) * (1 / len(positive) + 1 / len(unlabelled)))
    use = np.flatnonzero((here >= least) & (rate_p - rate_u >= clear * error))
    at = np.full(1 << bits, -1)
    at[use] = np.arange(len(use))
    own = [x[x >= 0] for x in (at[r] for r in rows)]
    cut = np.concatenate(([0], np.cumsum([len(x) for x in own])))
    flat = np.concatenate(own)
    n_pos, n_un = len(positive), len(unlabelled)
    is_pos = np.arange(len(rows)) < n_pos
    w, b = np.zeros(len(use)), np.log(prior / (1 - prior))
    m, v = np.zeros(len(use) + 1), np.zeros(len(use) + 1)
    length = np.diff(cut)
    for t in range(1, steps + 1):
        p = _sigmoid(_sums(w[flat], cut) + b)
        # Logistic loss: of a positive -log p, of a negative -log(1 - p).
        loss_negative = -np.log1p(-np.minimum(p, 1 - 1e-12))
        rest = loss_negative[~is_pos].mean() - prior * loss_negative[is_pos].mean()
        as_negative = np.where(is_pos, -prior / n_pos, 1 / n_un) * p
        slope = as_negative + np.where(is_pos, prior / n_pos, 0) * (p - 1) if rest >= floor else -as_negative
        grad = np.append(np.bincount(flat, weights=np.repeat(slope, length), minlength=len(use)) + decay * w, slope.sum())
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        move = rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        w, b = w - move[:-1], b - move[-1]
    out = np.zeros(1 << bits, np.float32)
    out[use] = w
    return Model(out, float(b), prior)


def fit(docs: DataFrame, labels: DataFrame, train_rows: Column | None = None, label: str = "toxic", positives: int = 4000, unlabelled: int = 8000, prior: float | None = None) -> Model:
    """train_rows: which rows may teach. prior: the share of toxic texts; by default their share among the labelled rows that may teach."""
    K.bound_batches(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(f"`{label}`").cast("int").alias("label")).filter("label in (0, 1)").dropDuplicates(["doc_id"])
    if train_rows is not None:
        rows, known = rows.filter(train_rows), known.filter(train_rows)
    order = F.xxhash64("doc_id")
    if prior is None:
        got = known.agg(F.avg("label").alias("share")).first()
        prior = float(np.clip(got.share if got.share is not None else 0.1, 0.005, 0.9))
    toxic = known.filter("label = 1").orderBy(order, "doc_id").limit(positives).select("doc_id", F.lit(1).alias("positive"))
    # Unlabelled: all ids that may teach, whatever their label, as the mixture that the risk assumes.
    others = rows.select("doc_id").orderBy(order, "doc_id").limit(unlabelled).select("doc_id", F.lit(0).alias("positive"))
    chosen = F.broadcast(toxic.unionByName(others))  # at most positives + unlabelled rows
    got = rows.join(chosen, "doc_id").select("positive", "text").mapInArrow(_sample_features, "positive int, words binary").collect()
    pos = [np.frombuffer(r.words, np.int32) for r in got if r.positive]
    un = [np.frombuffer(r.words, np.int32) for r in got if not r.positive]
    return train(pos, un, prior)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, score (0 to 1, higher: more likely toxic)."""
    held = docs.sparkSession.sparkContext.broadcast((model.weights, model.intercept))  # 4 MB, whatever the data

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights, intercept = held.value
        for batch in batches:
            data, offsets = K.text_buffer(batch.column("text"))
            total = np.zeros(batch.num_rows)
            for a, b in K.chunks(offsets):
                row, word = word_features(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
                weighed = weights[word] != 0
                key = np.unique((row[weighed] << 32) | word[weighed])
                total[a:b] = np.bincount(key >> 32, weights=weights[key & 0xFFFFFFFF], minlength=b - a)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(_sigmoid(total + intercept))], names=["doc_id", "score"])

    return K.clean_ids(docs, "doc_id", "text").mapInArrow(over, "doc_id long, score double")
