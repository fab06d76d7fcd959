"""Toxicity: a linear classifier over character n-grams whose features are scaled by naive Bayes
log-count ratios, trained on labelled text.

Features ignore case and are present or absent in a document, so one insult counts alike in short and long texts. The
features that tell the classes apart best (``Settings.features`` of them) are kept, scaled by their log
ratio of smoothed document counts, and weighed by logistic regression in numpy on a bounded sample of
labelled documents (``Settings.rows``). Every document is scored whole.

Null and empty texts get the score of the bias alone; without labels of both classes every score is 0.
Equal texts get equal scores, rows aren't merged, further columns aren't read.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starweave.llm.subwords import distinct_words, document_features, expand, grams, in_slices, labelled_sample
from starweave.llm.text import fold_of, groups_of, id_and_text, runs, texts_of
from starweave.plans.scratch import ship


@dataclass(frozen=True)
class Settings:
    rows: int = 6000
    folds: int = 5
    sizes: tuple[int, ...] = (3, 4, 5, 6, 7)
    buckets: int = 1 << 20
    features: int = 4096
    smooth: float = 1.0
    epochs: int = 60
    rate: float = 0.5
    penalty: float = 1e-4
    threshold: float = 0.5


@dataclass(frozen=True)
class Model:
    """``slot`` maps a bucket to a kept feature or -1; ``weight`` is the learned weight times the log ratio."""

    slot: np.ndarray
    weight: np.ndarray
    bias: float


def log_ratio(pos, neg, n_pos: int, n_neg: int, smooth: float):
    """Naive Bayes log-count ratio of a feature found in ``pos`` and ``neg`` documents of the two classes."""
    return np.log((pos + smooth) / (n_pos + 2 * smooth)) - np.log((neg + smooth) / (n_neg + 2 * smooth))


def train(labels: np.ndarray, slots: list[np.ndarray], scale: np.ndarray, s: Settings) -> tuple[np.ndarray, float]:
    """Logistic regression on scaled presence: full-batch descent with momentum. Weights times scale, and bias."""
    pos = labels == 1
    x = np.zeros((len(labels), len(scale)), np.float32)
    for i, found in enumerate(slots):
        x[i, found] = 1
    x *= scale.astype(np.float32)
    weight, bias, speed = np.zeros(len(scale)), float(np.log(pos.sum() / (~pos).sum())), np.zeros(len(scale))
    step = s.rate / max(float(np.mean((x * x).sum(axis=1))), 1e-9)
    target = pos.astype(np.float64)
    share = np.where(pos, 0.5 * len(labels) / pos.sum(), 0.5 * len(labels) / (~pos).sum()) ** 0.5
    for _ in range(s.epochs):
        p = 1 / (1 + np.exp(-np.clip(x @ weight + bias, -50, 50)))
        error = (p - target) * share
        speed = 0.9 * speed - step * 8 * (x.T @ error / len(labels) + s.penalty * weight)
        weight += speed
        bias -= 0.5 * error.mean()
    return weight * scale, bias


def present(text: str, s: Settings) -> np.ndarray:
    ids, _ = document_features(text, s.sizes, s.buckets, True)
    return ids[ids < s.buckets].astype(np.int64)


def score_texts(texts: list[str], model: Model, s: Settings) -> np.ndarray:
    words, index, counts = distinct_words([t.lower() for t in texts])
    some, slots = np.zeros(len(words), np.int64), [np.zeros(0, np.int64)]
    for i, j in in_slices(words):
        ids, size = grams(words[i:j], s.sizes, s.buckets)
        kept = model.slot[ids]
        some[i:j] = np.bincount(np.repeat(np.arange(j - i), size)[kept >= 0], minlength=j - i)
        slots.append(kept[kept >= 0].astype(np.int64))
    kept = np.concatenate(slots)
    doc = np.repeat(np.arange(len(texts)), counts)
    hit = some[index] > 0
    pair = np.unique(doc[hit] * max(len(words), 1) + index[hit])
    of_doc, word = pair // max(len(words), 1), pair % max(len(words), 1)
    start, _ = runs(some)
    found = np.unique(np.repeat(of_doc, some[word]) * len(model.weight) + kept[expand(word, start, some)])
    margin = np.bincount(found // len(model.weight), model.weight[found % len(model.weight)], minlength=len(texts)) + model.bias
    return 1.0 / (1.0 + np.exp(-np.clip(margin, -500, 500)))


def fit(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> Model:
    """Features are counted and chosen in Spark; the driver gets the chosen ones and, per sampled document,
    which of them it has."""
    ship(docs.sparkSession)
    sample = labelled_sample(docs, labels, "toxic", s.rows, s.folds).select((F.col("label") > 0).alias("label"), "text")
    n_pos, n_neg = sample.agg(F.count_if("label"), F.count_if(~F.col("label"))).first()
    if not n_pos or not n_neg:
        return Model(np.full(s.buckets, -1, np.int32), np.zeros(1), -50.0)

    def counted(batches):
        for batch in batches:
            seen = [present(t, s) for t in texts_of(batch.column(1))]
            label = batch.column(0).to_numpy(zero_copy_only=False)
            of = [np.concatenate([x for x, y in zip(seen, label) if y == side] or [np.zeros(0, np.int64)]) for side in (True, False)]
            ids = np.unique(np.concatenate(of))
            tally = [np.bincount(np.searchsorted(ids, x), minlength=len(ids)) for x in of]
            yield pa.RecordBatch.from_arrays([pa.array(ids), *[pa.array(t.astype(np.int64)) for t in tally]], names=["bucket", "pos", "neg"])

    found = sample.mapInArrow(counted, "bucket long, pos long, neg long").groupBy("bucket").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))
    pooled = (F.col("pos") + F.col("neg") + s.smooth) / F.lit(n_pos + n_neg + 2 * s.smooth)
    strength = F.abs(F.col("pos") / n_pos - F.col("neg") / n_neg) / F.sqrt(pooled * F.greatest(1 - pooled, F.lit(1e-9)))
    best = found.orderBy(strength.desc(), "bucket").limit(s.features).toArrow().sort_by("bucket")
    kept = best.column("bucket").to_numpy()
    scale = log_ratio(best.column("pos").to_numpy(), best.column("neg").to_numpy(), n_pos, n_neg, s.smooth)
    slot = np.full(s.buckets, -1, np.int32)
    slot[kept] = np.arange(len(kept))
    shared = docs.sparkSession.sparkContext.broadcast(slot)

    def slots(batches):
        for batch in batches:
            hit = [shared.value[present(t, s)] for t in texts_of(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([h[h >= 0].tobytes() for h in hit], pa.binary())], names=["label", "slots"])

    got = sample.mapInArrow(slots, "label boolean, slots binary").toArrow().sort_by([("label", "ascending"), ("slots", "ascending")])
    weight, bias = train(np.array(got.column("label").to_pylist(), np.int64), [np.frombuffer(x.as_py(), np.int32) for x in got.column("slots")], scale, s)
    return Model(slot, weight, bias)


def apply(docs: DataFrame, model: Model, s: Settings = Settings()) -> DataFrame:
    """One row per document: doc_id, held_out, score, predicted. A narrow map; the model's size is fixed by ``s``."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def rows(batches):
        for batch in batches:
            texts = texts_of(batch.column(1))
            for a, b in groups_of(texts, 4_000_000):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(np.round(score_texts(texts[a:b], shared.value, s), 9))], names=["doc_id", "score"])

    scored = id_and_text(docs).mapInArrow(rows, "doc_id long, score double")
    return scored.select("doc_id", (fold_of(F.col("doc_id"), s.folds) == 0).alias("held_out"), "score", (F.col("score") >= s.threshold).cast("int").alias("predicted"))


def toxicity_scores(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> DataFrame:
    return apply(docs, fit(docs, labels, s), s)
