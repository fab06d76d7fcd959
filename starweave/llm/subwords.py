"""Hashed word and character n-gram features of whole texts, computed for many words at once in numpy."""

from __future__ import annotations

from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starweave.llm.quality_rules import _BACK, _BASE, _powers, scramble
from starweave.llm.text import find_words, fold_of, id_and_text, runs, texts_of
from starweave.plans.scratch import materialize, ship

#: Features of repetition that stand beside the hashed ones.
ECHOES = 3
SAMPLE_SCHEMA = "doc_id long, label int, features binary, counts binary"


def distinct_words(texts: list[str]) -> tuple[list[str], np.ndarray, np.ndarray]:
    """The distinct words of the texts, the index of each running word, and the words per text."""
    words = [find_words(t) for t in texts]
    counts = np.fromiter(map(len, words), np.int64, len(words))
    flat = list(chain.from_iterable(words))
    seen = np.fromiter(map(hash, flat), np.int64, len(flat))
    _, first, index = np.unique(seen, return_index=True, return_inverse=True)
    return [flat[i] for i in first.tolist()], index, counts


def grams(words: list[str], sizes: tuple[int, ...], buckets: int, whole: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Feature ids of each word, lying one word after another, and how many each word has.

    Features are the UTF-8 byte n-grams of ``<word>`` for each size, and the word itself.
    """
    coded = [f"<{w}>".encode("utf-8", "surrogatepass") for w in words]
    size = np.fromiter(map(len, coded), np.int64, len(coded))
    start, end = runs(size)
    raw = np.frombuffer(b"".join(coded), np.uint8)
    n = len(raw)
    prefix = np.zeros(n + 1, np.uint64)
    np.cumsum(scramble(raw.astype(np.uint64) + np.uint64(1)) * _powers(n, _BASE)[:n], out=prefix[1:])
    back = _powers(n, _BACK)
    owner = np.repeat(np.arange(len(words)), size)
    ids, owners = [], []
    for k in sizes:
        at = np.flatnonzero(np.arange(n) + k <= end[owner]) if n else np.zeros(0, np.int64)
        ids.append(scramble((prefix[at + k] - prefix[at]) * back[at] + np.uint64(k)))
        owners.append(owner[at])
    if whole and len(words):
        ids.append(scramble((prefix[end] - prefix[start]) * back[start]))
        owners.append(np.arange(len(words)))
    if not ids:
        return np.zeros(0, np.int64), np.zeros(len(words), np.int64)
    all_ids, all_owners = np.concatenate(ids), np.concatenate(owners)
    order = np.argsort(all_owners, kind="stable")
    return (all_ids[order] % np.uint64(buckets)).astype(np.int64), np.bincount(all_owners, minlength=len(words)).astype(np.int64)


def in_slices(words: list[str], size: int = 16_000):
    """Positions to take a long list of words by, so that their features never lie in memory all at once."""
    for a in range(0, len(words), size):
        yield a, min(a + size, len(words))


def expand(index: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Positions of all members of the runs named by ``index``, run after run."""
    n = size[index]
    ends = np.cumsum(n)
    total = int(ends[-1]) if len(ends) else 0
    return np.arange(total) - np.repeat(ends - n, n) + np.repeat(start[index], n)


def echoes(index: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Per text: words equal to the one before, word pairs seen before in the text, 4-word runs seen before."""
    doc = np.repeat(np.arange(len(counts)), counts)
    out = np.zeros((len(counts), ECHOES), np.int64)
    word = scramble(index.astype(np.uint64) + np.uint64(1))
    same = doc[1:] == doc[:-1]
    np.add.at(out[:, 0], doc[1:][same & (index[1:] == index[:-1])], 1)
    for k, n in ((1, 2), (2, 4)):
        if len(word) < n:
            break
        key = doc[: len(doc) - n + 1].astype(np.uint64)
        for j in range(n):
            key = scramble(key * np.uint64(_BASE) + word[j : len(word) - n + 1 + j])
        whole = doc[: len(doc) - n + 1] == doc[n - 1 :]
        _, first = np.unique(key, return_index=True)
        again = whole.copy()
        again[first] = False
        np.add.at(out[:, k], doc[: len(doc) - n + 1][again], 1)
    return out


def document_features(text: str, sizes: tuple[int, ...], buckets: int, fold_case: bool) -> tuple[np.ndarray, np.ndarray]:
    """Distinct feature ids of one whole text and their counts; the echoes have the ids from ``buckets`` on."""
    words, index, counts = distinct_words([text.lower() if fold_case else text])
    ids, size = grams(words, sizes, buckets)
    times = np.bincount(index, minlength=len(words)).astype(np.int64)
    found, at = np.unique(ids, return_inverse=True)
    total = np.bincount(at, np.repeat(times, size), minlength=len(found))
    echo = echoes(index, counts)[0]
    heard = np.flatnonzero(echo)
    return np.concatenate((found, buckets + heard)).astype(np.uint32), np.concatenate((total, echo[heard])).astype(np.uint32)


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, rows: int, folds: int) -> DataFrame:
    """At most ``rows`` labelled documents outside fold 0, one row per id, written once: (doc_id, label, text).

    The ids picked are those of least hash, so reruns agree; ``rows`` bounds what is broadcast and kept.
    """
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("label")).dropna()
    known = known.filter(fold_of(F.col("doc_id"), folds) != 0).groupBy("doc_id").agg(F.max("label").alias("label"))
    picked = materialize(known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows), "labelled")
    texts = id_and_text(docs).join(F.broadcast(picked), "doc_id")
    return materialize(texts.groupBy("doc_id").agg(F.max("label").alias("label"), F.coalesce(F.min("text"), F.lit("")).alias("text")), "labelled-texts")


def sample_features(sample: DataFrame, sizes: tuple[int, ...], buckets: int):
    """The features of a bounded sample, on the driver, by ascending id: labels, ids, counts."""
    ship(sample.sparkSession)

    def featurize(batches):
        for batch in batches:
            found = [document_features(t, sizes, buckets, False) for t in texts_of(batch.column(2))]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([a.tobytes() for a, _ in found], pa.binary()), pa.array([c.tobytes() for _, c in found], pa.binary())],
                                             names=["doc_id", "label", "features", "counts"])

    got = sample.select("doc_id", "label", "text").mapInArrow(featurize, SAMPLE_SCHEMA).toArrow().sort_by("doc_id")
    decode = lambda col: [np.frombuffer(x.as_py(), np.uint32) for x in col]
    return np.array(got.column("label").to_pylist(), np.int64), decode(got.column("features")), decode(got.column("counts"))
