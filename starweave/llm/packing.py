"""Packing documents into fixed windows by minimum bin slack.

A document is cut into full windows and one remainder. Only the remainders need packing, and only their
lengths matter, so the plan is made from the histogram of remainder lengths, of at most window - 1 rows
whatever the input: a bitset subset-sum over the lengths left finds the multiset that, with the longest
one left, fills a window closest to capacity; walking the bitsets back gives how many of each length; the
same filling is then used as often as the counts allow. Documents are matched to the plan by their rank
among those of equal length, which is counted per file split, so no length is gathered in one task.

Null and empty texts hold the end id alone. Equal texts and repeated rows are packed each for itself. An
empty table gives no rows. Very long texts are cut into many windows. Further columns aren't read.
"""

from __future__ import annotations

import re
import zlib
from array import array
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from starweave.llm.text import groups_of, id_and_text, texts_of, worker_cache
from starweave.plans.scratch import materialize, ship

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


@dataclass(frozen=True)
class Settings:
    vocabulary: str = ""
    window: int = 2048
    end_id: int = 1
    cache: int = 800_000


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    from starweave import _tokenizer_assets

    return _tokenizer_assets.path(name)


# Texts of these characters alone are cut into the tokenizer's own units here: runs of letters, single digits,
# runs of the rest, and the contractions. For them white space, lower case and composition are the same in any library.
_PLAIN = re.compile(r"[ \t\n\r!-~À-ÖØ-öø-ÿ]*").fullmatch
_UNITS = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^ \t\n\ra-z0-9ß-öø-ÿ]+").findall


class _Generations(dict):
    """A bounded memo. When half the limit is reached the entries become the old generation, and those that are
    asked for again come back, so common entries stay."""

    def __init__(self, limit: int):
        self.limit, self.old = limit, {}

    def __missing__(self, key: str) -> bytes:
        found = self.old.get(key)
        if found is None:
            found = self.make(key)
        self[key] = found
        return found

    def trim(self) -> None:
        """Called between groups of texts."""
        if len(self) > self.limit // 2:
            self.old = dict(self)
            self.clear()


def byte_letters() -> dict[int, str]:
    """Byte-level tokenizers write each byte as a letter: printable ones as themselves, the rest from U+0100 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


class _Units(_Generations):
    """Ids of a unit, asked of the tokenizer's model; a plain unit needs none of the steps before it."""

    def __init__(self, machine, limit: int):
        super().__init__(limit)
        self.tokenize, self.letters = machine.model.tokenize, byte_letters()

    def make(self, unit: str) -> bytes:
        found = self.tokenize(unit.encode().decode("latin-1").translate(self.letters))
        return array("I", [t.id for t in found]).tobytes()


class WordCache(_Generations):
    """Ids of texts, from those of their units or, where a text isn't plain or may hold a special token, of
    its words. A word's ids don't depend on what surrounds it: the tokenizer drops white space and merges only
    within what lies between; it has no token that holds a space."""

    def __init__(self, path: str, limit: int):
        from tokenizers import Tokenizer

        super().__init__(limit)
        self.machine = Tokenizer.from_file(path)
        self.units = _Units(self.machine, limit)

    def make(self, word: str) -> bytes:
        return array("I", self.machine.encode(word, add_special_tokens=False).ids).tobytes()

    def encode(self, text: str) -> bytes:
        """The ids of a text as little-endian unsigned 32-bit integers."""
        if _PLAIN(text) and "<|" not in text:
            return b"".join(map(self.units.__getitem__, _UNITS(text.lower())))
        return b"".join(map(self.__getitem__, text.replace("\n", " ").split(" ")))

    def trim(self) -> None:
        super().trim()
        self.units.trim()


def cut(docs: DataFrame, s: Settings) -> DataFrame:
    """One row per piece: full windows from the start, then the remainder."""
    ship(docs.sparkSession)

    def rows(batches):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        cache = worker_cache(f"packing {s}", lambda: WordCache(s.vocabulary, s.cache))
        end, width = np.uint32(s.end_id).astype("<u4").tobytes(), 4 * s.window
        for batch in batches:
            texts = texts_of(batch.column(1))
            for a, b in groups_of(texts, 4_000_000):
                out: list[list] = [[], [], [], [], []]
                for doc, text in zip(batch.column(0).slice(a, b - a).to_pylist(), texts[a:b]):
                    ids = cache.encode(text) + end
                    for start in range(0, len(ids), width):
                        piece = ids[start : start + width]
                        for col, x in zip(out, (doc, start // 4, len(piece) // 4, zlib.crc32(piece), len(ids) // 4)):
                            col.append(x)
                cache.trim()
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], names=[x.split()[0] for x in PIECES.split(", ")])

    return id_and_text(docs).mapInArrow(rows, PIECES)


def fill(left: dict[int, int], room: int) -> dict[int, int]:
    """The multiset of lengths of ``left`` whose sum is the largest within ``room``.

    Bit b of a bitset tells whether b can be reached. Each length is added in portions of 1, 2, 4, ... pieces,
    so any number up to what is left is possible; the kept bitsets are walked back for the counts.
    """
    inside = (1 << (room + 1)) - 1
    reach, steps = 1, []
    for length in sorted(left, reverse=True):
        most = min(left[length], room // length)
        portion = 1
        while most > 0:
            n = min(portion, most)
            grown = (reach | reach << (length * n)) & inside
            if grown != reach:
                steps.append((reach, length, n))
                reach = grown
            most -= n
            portion *= 2
        if reach >> room & 1:
            break
    at, found = reach.bit_length() - 1, {}
    for before, length, n in reversed(steps):
        if not before >> at & 1:
            at -= length * n
            found[length] = found.get(length, 0) + n
    return found


def plan(histogram: dict[int, int], window: int) -> list[tuple[dict[int, int], int]]:
    """Fillings and how often each is used, until every piece of ``histogram`` has its place."""
    left = {k: v for k, v in histogram.items() if v > 0}
    out = []
    while left:
        longest = max(left)
        rest = {k: v - (k == longest) for k, v in left.items() if v - (k == longest) > 0}
        filling = fill(rest, window - longest)
        filling[longest] = filling.get(longest, 0) + 1
        times = min(left[k] // n for k, n in filling.items())
        out.append((filling, times))
        for k, n in filling.items():
            left[k] -= n * times
            if not left[k]:
                del left[k]
    return out


SEGMENTS = "length long, first_rank long, last_rank long, per_window long, first_sequence long, first_offset long"


def segments(fillings: list[tuple[dict[int, int], int]]) -> list[tuple[int, ...]]:
    """Rows of SEGMENTS: which ranks among the pieces of a length go to which windows, and where in them."""
    used: dict[int, int] = {}
    out, sequence = [], 0
    for filling, times in fillings:
        offset = 0
        for length in sorted(filling, reverse=True):
            n, first = filling[length], used.get(length, 0)
            out.append((length, first, first + n * times - 1, n, sequence, offset))
            used[length] = first + n * times
            offset += n * length
        sequence += times
    return out


def pack(docs: DataFrame, s: Settings = Settings()) -> DataFrame:
    """One row per piece: PIECES, sequence_id, offset.

    Texts are read and tokenized once; everything after runs over the narrow table of pieces. The histogram
    that reaches the driver and the segments that are broadcast are bounded by the window's length.
    """
    if not s.vocabulary:
        s = Settings(vocabulary_path(), s.window, s.end_id, s.cache)
    spark = docs.sparkSession
    pieces = materialize(cut(docs, s).withColumn("_split", F.spark_partition_id()).withColumn("_row", F.monotonically_increasing_id()), "pieces")
    per_split = materialize(pieces.groupBy("length", "_split").agg(F.count("*").alias("n")), "piece-counts")
    histogram = {r["length"]: r["n"] for r in per_split.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    rows = segments(plan(histogram, s.window))
    before = F.sum("n").over(W.partitionBy("length").orderBy("_split").rowsBetween(W.unboundedPreceding, -1))
    base = per_split.select("length", "_split", F.coalesce(before, F.lit(0)).alias("_base"))
    ranked = pieces.withColumn("_in_split", F.row_number().over(W.partitionBy("length", "_split").orderBy("_row")) - 1)
    ranked = ranked.join(base, ["length", "_split"]).withColumn("rank", F.col("_base") + F.col("_in_split"))
    where = F.broadcast(spark.createDataFrame(rows, SEGMENTS).withColumnRenamed("length", "_length"))
    placed = ranked.join(where, (F.col("length") == F.col("_length")) & F.col("rank").between(F.col("first_rank"), F.col("last_rank")))
    nth = F.col("rank") - F.col("first_rank")
    return placed.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", (F.col("first_sequence") + F.floor(nth / F.col("per_window"))).cast("long").alias("sequence_id"),
                         (F.col("first_offset") + (nth % F.col("per_window")) * F.col("length")).cast("long").alias("offset"))
