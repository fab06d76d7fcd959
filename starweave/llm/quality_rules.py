"""Quality rules: repetition coverage by rolling hashes of several n-gram lengths, in numpy.

A document is rejected when it is short, when many of its words lie in repeated 8-word windows, or when
symbols, shouting, repeated lines or repeated n-grams make up too much of it. Words that are found twice
are counted at every place, the first included. Null and empty texts have no words and are rejected as
short; long texts are read whole; equal texts get equal rows; further columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from starweave.llm.text import find_words, groups_of, id_and_text, keep_rows, runs, texts_of
from starweave.plans.scratch import ship

# Fixed values of the contract.
SYMBOLS = "#*$%&|<>"
WHITE = " \t\n\x0b\x0c\r"

_BASE = 0x9E3779B97F4A7C15
_BACK = pow(_BASE, -1, 1 << 64)
_MASK = (1 << 64) - 1


@dataclass(frozen=True)
class Limits:
    """Largest shares a kept document may have; n-gram shares are of the characters in words."""

    min_words: int = 20
    repeat_window: int = 8
    repeat_percent: int = 30
    symbols_per_word: float = 0.25
    shouted_words: float = 0.5
    dup_line_share: float = 0.5
    dup_line_chars: float = 0.5
    top: tuple[tuple[int, float], ...] = ((2, 0.33), (3, 0.4), (4, 0.5))
    dup: tuple[tuple[int, float], ...] = ((5, 0.6), (10, 0.5))


SCHEMA = ("doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, "
          "dup_line_chars double, shouted double, top_2 double, top_3 double, top_4 double, dup_5 double, dup_10 double, reasons string")


def _powers(n: int, base: int) -> np.ndarray:
    out = np.full(n + 1, base, np.uint64)
    out[0] = 1
    return np.cumprod(out, dtype=np.uint64)


def scramble(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Rolled:
    """Rolling hashes of all windows of any length over the words of several documents at once."""

    def __init__(self, words: list[list[str]]):
        self.counts = np.fromiter(map(len, words), np.int64, len(words))
        self.start, self.end = runs(self.counts)
        flat = list(chain.from_iterable(words))
        ids = scramble(np.fromiter(map(hash, flat), np.int64, len(flat)).view(np.uint64))
        self.n = len(flat)
        self.prefix = np.zeros(self.n + 1, np.uint64)
        np.cumsum(ids * _powers(self.n, _BASE)[: self.n], out=self.prefix[1:])
        self.back = _powers(self.n, _BACK)
        self.doc = np.repeat(np.arange(len(words)), self.counts)
        chars = np.fromiter(map(len, flat), np.int64, self.n)
        self.chars = np.concatenate(([0], np.cumsum(chars)))
        self.doc_chars = self.chars[self.end] - self.chars[self.start]

    def repeated(self, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Starts of the n-word windows found twice or more in their document, their count, per-window order ids."""
        at = np.flatnonzero(np.arange(self.n) + n <= self.end[self.doc]) if self.n else np.zeros(0, np.int64)
        if not len(at):
            return at, at, at
        rolled = (self.prefix[at + n] - self.prefix[at]) * self.back[at]
        key = scramble(rolled ^ scramble(self.doc[at].astype(np.uint64) + np.uint64(n)))
        order = np.argsort(key)
        key = key[order]
        first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
        size = np.diff(np.concatenate((first, [len(key)])))
        many = np.repeat(size, size)
        keep = many > 1
        return at[order][keep], many[keep], np.repeat(first, size)[keep]

    def covered(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Per document: words, and characters, that lie in a repeated n-word window."""
        at, _, _ = self.repeated(n)
        edge = np.zeros(self.n + 1, np.int64)
        edge[at] += 1  # each start is there once
        edge[at + n] -= 1
        inside = np.cumsum(edge[: self.n]) > 0
        words = np.concatenate(([0], np.cumsum(inside)))
        chars = np.concatenate(([0], np.cumsum(np.where(inside, np.diff(self.chars), 0))))
        return words[self.end] - words[self.start], chars[self.end] - chars[self.start]

    def top(self, n: int) -> np.ndarray:
        """Per document: characters in all places of the repeated n-gram that takes most of them."""
        at, many, _ = self.repeated(n)
        best = np.zeros(len(self.counts), np.int64)
        if len(at):
            np.maximum.at(best, self.doc[at], many * (self.chars[at + n] - self.chars[at]))
        return best


def line_counts(text: str) -> tuple[int, int, int, int]:
    """Lines with a word, those equal to an earlier one, and the characters of both."""
    lines = [x for x in text.split("\n") if x.strip(WHITE)]
    once = set(lines)
    chars = sum(map(len, lines))
    return len(lines), len(lines) - len(once), chars, chars - sum(map(len, once))


def measure(texts: list[str], lim: Limits) -> dict[str, np.ndarray]:
    words = [find_words(t) for t in texts]
    rolled = Rolled(words)
    lines = np.array([line_counts(t) for t in texts], np.int64).reshape(len(texts), 4)
    m: dict[str, np.ndarray] = {"n_words": rolled.counts, "word_chars": rolled.doc_chars}
    m["n_symbols"] = np.array([sum(map(t.count, SYMBOLS)) for t in texts], np.int64)
    m["n_dup_lines"] = lines[:, 1]
    m["n_repeat_words"], _ = rolled.covered(lim.repeat_window)
    m["base_failed"] = (m["n_words"] < lim.min_words) | (100 * m["n_repeat_words"] > lim.repeat_percent * m["n_words"])
    some, chars = np.maximum(m["n_words"], 1), np.maximum(m["word_chars"], 1)
    m["dup_line_chars"] = lines[:, 3] / np.maximum(lines[:, 2], 1)
    m["shouted"] = np.array([sum(w.isupper() and len(w) > 3 for w in ws) for ws in words], np.int64) / some
    why = {"short": m["n_words"] < lim.min_words, "repeated words": m["base_failed"] & (m["n_words"] >= lim.min_words), "symbols": m["n_symbols"] > lim.symbols_per_word * some,
           "shouting": m["shouted"] > lim.shouted_words, "repeated lines": (m["n_dup_lines"] > lim.dup_line_share * np.maximum(lines[:, 0], 1)) | (m["dup_line_chars"] > lim.dup_line_chars)}
    for n, most in lim.top:
        m[f"top_{n}"] = rolled.top(n) / chars
        why[f"top {n}-gram"] = m[f"top_{n}"] > most
    for n, most in lim.dup:
        m[f"dup_{n}"] = rolled.covered(n)[1] / chars
        why[f"repeated {n}-grams"] = m[f"dup_{n}"] > most
    bad = np.array(list(why.values()))
    m["kept"] = ~bad.any(axis=0)
    names = list(why)
    m["reasons"] = np.array([", ".join(names[k] for k in np.flatnonzero(b)) or None for b in bad.T], object)
    return m


def quality_rules(docs: DataFrame, limits: Limits = Limits()) -> DataFrame:
    """One row per document with its measures, the verdict, and the rules it broke. No shuffle; bounded memory."""
    ship(docs.sparkSession)
    names = [x.split()[0] for x in SCHEMA.split(", ")]
    kinds = {"long": pa.int64(), "double": pa.float64(), "boolean": pa.bool_(), "string": pa.string()}
    types = [kinds[x.split()[1]] for x in SCHEMA.split(", ")]

    def rows(batches):
        for batch in batches:
            texts = texts_of(batch.column(1))
            for a, b in groups_of(texts, 2_000_000):
                m = measure(texts[a:b], limits)
                cols = [batch.column(0).slice(a, b - a), *[pa.array(m[n], k) for n, k in zip(names[1:], types[1:])]]
                yield pa.RecordBatch.from_arrays(cols, names=names)

    return id_and_text(docs).mapInArrow(rows, SCHEMA)


def keep_good(docs: DataFrame, limits: Limits = Limits()) -> DataFrame:
    """The documents that break no rule, all columns as they are."""
    return keep_rows(docs, lambda texts: measure(texts, limits)["kept"])
