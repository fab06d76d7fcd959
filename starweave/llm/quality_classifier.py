"""Quality classifier: supervised subword embeddings.

Hashed word and character n-gram vectors, and those of three repetition features (a word equal to the one
before, a word pair or 4-word run seen before), are averaged per document and given to a softmax; vectors and softmax are learned together by stochastic gradient descent in numpy, on a bounded sample of labelled
documents (``Settings.rows``). As the output is linear in the mean vector, scoring needs one number per
feature, and every document is scored whole.

Null and empty texts get the score of the bias alone; without labels every score is 0.5. Equal texts get
equal scores, rows aren't merged, further columns aren't read.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starweave.llm.subwords import ECHOES, distinct_words, echoes, grams, in_slices, labelled_sample, sample_features
from starweave.llm.text import fold_of, groups_of, id_and_text, keep_rows, runs, texts_of
from starweave.plans.scratch import ship


@dataclass(frozen=True)
class Settings:
    """``rows`` bounds the labelled documents that are learned from."""

    rows: int = 3000
    folds: int = 5
    sizes: tuple[int, ...] = (3, 4, 5)
    buckets: int = 1 << 16
    width: int = 8
    epochs: int = 6
    rate: float = 0.5
    seed: int = 11
    threshold: float = 0.3


@dataclass(frozen=True)
class Model:
    """What scoring needs of the embedding: the class margin of each feature's vector, and the bias margin."""

    margin: np.ndarray
    bias: float


def train(labels: np.ndarray, ids: list[np.ndarray], counts: list[np.ndarray], s: Settings) -> Model:
    """Plain SGD, one document a step, with a linearly falling rate."""
    rng = np.random.default_rng(s.seed)
    vectors = (rng.random((s.buckets + ECHOES, s.width)) - 0.5) / s.width
    output, bias = np.zeros((2, s.width)), np.zeros(2)
    steps, done = s.epochs * len(labels), 0
    for _ in range(s.epochs):
        for i in rng.permutation(len(labels)):
            rate = s.rate * (1 - done / max(steps, 1))
            done += 1
            if not len(ids[i]):
                continue
            share = (counts[i] / counts[i].sum())[:, None]
            hidden = (vectors[ids[i]] * share).sum(axis=0)
            logits = output @ hidden + bias
            error = np.exp(logits - logits.max())
            error /= error.sum()
            error[labels[i]] -= 1
            back = output.T @ error
            output -= rate * np.outer(error, hidden)
            bias -= 0.1 * rate * error
            vectors[ids[i]] -= rate * len(ids[i]) ** 0.5 * share * back
    return Model((vectors @ (output[1] - output[0])).astype(np.float32), float(bias[1] - bias[0]))


def score_texts(texts: list[str], model: Model, s: Settings) -> np.ndarray:
    words, index, counts = distinct_words(texts)
    of_word, size = np.zeros(len(words)), np.zeros(len(words), np.int64)
    for i, j in in_slices(words):
        ids, size[i:j] = grams(words[i:j], s.sizes, s.buckets)
        start, end = runs(size[i:j])
        upto = np.concatenate(([0.0], np.cumsum(model.margin[ids], dtype=np.float64)))
        of_word[i:j] = upto[end] - upto[start]
    total, many = of_word[index], size[index]
    a, b = runs(counts)
    upto, seen = np.concatenate(([0.0], np.cumsum(total))), np.concatenate(([0], np.cumsum(many)))
    echo = echoes(index, counts)
    margin = (upto[b] - upto[a] + echo @ model.margin[s.buckets :].astype(np.float64)) / np.maximum(seen[b] - seen[a] + echo.sum(axis=1), 1) + model.bias
    return 1.0 / (1.0 + np.exp(-np.clip(margin, -500, 500)))


def fit(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> Model:
    known, ids, counts = sample_features(labelled_sample(docs, labels, "quality", s.rows, s.folds), s.sizes, s.buckets)
    return train((known > 0).astype(np.int64), ids, counts, s)


def apply(docs: DataFrame, model: Model, s: Settings = Settings()) -> DataFrame:
    """One row per document: doc_id, held_out, score, predicted. A narrow map; the model is s.buckets floats."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def rows(batches):
        for batch in batches:
            texts = texts_of(batch.column(1))
            for a, b in groups_of(texts, 4_000_000):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(np.round(score_texts(texts[a:b], shared.value, s), 9))], names=["doc_id", "score"])

    scored = id_and_text(docs).mapInArrow(rows, "doc_id long, score double")
    return scored.select("doc_id", (fold_of(F.col("doc_id"), s.folds) == 0).alias("held_out"), "score", (F.col("score") >= s.threshold).cast("int").alias("predicted"))


def quality_scores(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> DataFrame:
    return apply(docs, fit(docs, labels, s), s)


def keep_good(docs: DataFrame, model: Model, s: Settings = Settings()) -> DataFrame:
    """The documents scored at ``s.threshold`` or more, all columns as they are."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    return keep_rows(docs, lambda texts: np.round(score_texts(texts, shared.value, s), 9) >= s.threshold, 4_000_000)
