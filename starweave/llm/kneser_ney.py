"""Language-model scoring: an interpolated modified Kneser-Ney model of any order from 2 (``Settings.order``).

Runs of ``order`` tokens are counted in Spark: each task sums its own and deals them out as packed arrays. A run's home
shard is named by its inner tokens, so that all runs of its context meet there, and all runs that end alike, whose
number of different first tokens is the count of the run one shorter. So one exchange serves two orders. Where the
inner tokens are hot (each has a 1 / (2 shards) of a sample of the tokens or more) the context names the shard, and
where the context is hot the run itself; what then meets in parts is summed in the next, smaller exchange. Hot
words steer the dealing only; every count is of all training texts, nothing is pruned, and the model grows with the
corpus.

Counts end in sorted hash arrays, a file per table and shard in the shared folder (empty ones too; a missing one is an
error), which the scoring tasks map into memory, so no worker holds the model. A table has a directory by the leading
bits of its keys, 32 further bits of each, and counts of one byte with a list of the larger ones, of 64 bits.

Tokens are the words of the text in lower case (A-Z) and one end; they are known by 48 bits of XXH64 (two of V
types meet by chance about V^2 / 2^49 times). Null and empty texts are a single end token. Equal texts get
equal scores, repeated rows count as often as they are there, a null id is held out, further columns aren't
read. Without training texts all tokens are unknown and have probability 1 / (V + 1) = 1.
"""

from __future__ import annotations

import mmap
import os
import uuid
from dataclasses import dataclass, field
from urllib.parse import urlparse

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starweave.llm.quality_rules import scramble
from starweave.llm.text import fold_of, groups_of, id_and_text, texts_of
from starweave.plans.scratch import drop, materialize, new_dir, ship

_BITS48 = np.uint64((1 << 48) - 1)
#: The token at the end of a text, and what stands before its first: the hashes of one line end and of two, which are no words.
END, START = np.uint64(0x7706CEE4572B), np.uint64(0x39CD3C85958C)
PACKED = "bucket int, kind string, data binary"
SCORES = "doc_id long, n_tokens long, n_known long, base_score double, score double"


@dataclass(frozen=True)
class Settings:
    """A shard is made for each ``shard_bytes`` of input; one text in ``sampled`` tells hot words."""

    order: int = 2
    folds: int = 10
    base_add: float = 0.1
    chunk_chars: int = 14_000_000
    shard_bytes: int = 16 << 20
    sampled: int = 64


@dataclass(frozen=True)
class Model:
    """Where the shards are, and the few numbers that concern all of them."""

    folder: str
    shards: int
    tokens: int
    types: int
    #: Per order from 1: the discounts; of order 1 also its total and what its discounts leave.
    discounts: tuple[tuple[float, float, float], ...]
    total: int
    rest: float
    hot: np.ndarray = field(repr=False)


def order_of(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The positions that sort 64-bit keys, equal ones as they come, and the sorted keys.

    Values sort many times faster than positions, so leading bits are sorted with the position below them; the few
    keys that differ further down only are put right afterwards.
    """
    n = len(keys)
    keys = keys.astype(np.uint64, copy=False)
    low, lead = np.uint64(max(n - 1, 0).bit_length()), np.uint64(64 - int(keys.max(initial=0)).bit_length())
    if int(lead) == 64:
        return np.arange(n), keys
    value = (keys << lead) >> low << low
    value |= np.arange(n, dtype=np.uint64)
    value.sort()
    by = (value & np.uint64((1 << int(low)) - 1)).astype(np.int64)
    got = keys[by]
    value >>= low
    new = value[1:] != value[:-1]
    wrong = np.flatnonzero(~new & (got[1:] != got[:-1]))
    if len(wrong):
        group = np.concatenate(([0], np.cumsum(new)))
        held = np.zeros(group[-1] + 1, bool)
        held[group[wrong]] = True
        at = np.flatnonzero(held[group])
        by[at] = by[at][np.argsort(got[at], kind="stable")]
        got = keys[by]
    return by, got


def starts(ordered: np.ndarray) -> np.ndarray:
    """Is each of the sorted keys the first of its kind?"""
    return np.concatenate(([True], ordered[1:] != ordered[:-1])) if len(ordered) else np.zeros(0, bool)


def numbered(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct keys, ascending, a position of each (the first), and each key's number among them."""
    by, ordered = order_of(keys)
    new = starts(ordered)
    number = np.empty(len(keys), np.int64)
    number[by] = np.cumsum(new) - 1
    return ordered[new], by[new], number


def words_of(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of the distinct words, the number of each word of all texts among them, and words per text."""
    from xxhash import xxh64_intdigest

    lower = pa.array([t.encode("utf-8", "surrogatepass").lower() for t in texts], pa.large_binary())  # of bytes: A-Z only
    lines = pc.ascii_split_whitespace(pa.Array.from_buffers(pa.large_string(), len(lower), lower.buffers()))  # the six white-space bytes only
    words = lines.flatten()
    real = pc.binary_length(words).to_numpy() > 0  # white space at either end of a text leaves an empty word
    counts = np.add.reduceat(real, lines.offsets.to_numpy()[:-1], dtype=np.int64)
    words = words.filter(pa.array(real)).dictionary_encode()
    kinds = words.dictionary
    edge = np.append(0, np.cumsum(pc.binary_length(kinds).to_numpy())).tolist()
    held = kinds.buffers()[2].to_pybytes() if len(kinds) else b""
    hashes = np.fromiter((xxh64_intdigest(held[a:b]) for a, b in zip(edge, edge[1:])), np.uint64, len(kinds))
    return hashes & _BITS48, words.indices.to_numpy(), counts


def coded(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of the distinct tokens, ascending, the number of each token of all texts among them, and tokens per text."""
    if not texts:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    hashes, words, counts = zip(*[words_of(texts[a:b]) for a, b in groups_of(texts, 2_000_000)])
    base, counts = np.cumsum([0, *map(len, hashes)]), np.concatenate(counts) + 1
    types, _, number = numbered(np.concatenate([*hashes, [END]]))
    token = np.full(counts.sum(), number[-1])
    inside = np.ones(len(token), bool)
    inside[np.cumsum(counts) - 1] = False
    token[inside] = number[np.concatenate([w + b for w, b in zip(words, base)])]
    return types, token, counts


def token_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Token hashes of all texts, each token's predecessor, and tokens per text."""
    types, token, counts = coded(texts)
    word = types[token]
    return word, shifted(word, counts, START), counts


def shifted(values: np.ndarray, counts: np.ndarray, start) -> np.ndarray:
    """The value of the token before each, ``start`` at the first of a text."""
    out = np.empty_like(values)
    out[1:] = values[:-1]
    out[np.cumsum(counts) - counts] = start
    return out


def pair_key(before: np.ndarray, word: np.ndarray) -> np.ndarray:
    return scramble(before * np.uint64(0x9E3779B97F4A7C15) ^ scramble(word))


def history(word: np.ndarray, counts: np.ndarray, n: int, start=START) -> list[np.ndarray]:
    """Each token, its predecessor, the one before that, to ``n`` columns; the start mark stands before a text."""
    out = [word]
    while len(out) < n:
        out.append(shifted(out[-1], counts, start))
    return out


def run_key(tokens: list[np.ndarray]) -> np.ndarray:
    """Hash of a run of tokens, given from the last to the first; its values are spread evenly."""
    key = tokens[0] if len(tokens) > 1 else scramble(tokens[0])
    for t in tokens[1:]:
        key = pair_key(t, key)
    return key


def exchanged(k: int, order: int) -> bool:
    """Are runs of k tokens dealt out as such, or do they come from those of k + 1 that are together?"""
    return (order - k) % 2 == 0


def all_hot(tokens: list[np.ndarray], hot: np.ndarray, n: int) -> np.ndarray:
    """Are all tokens hot, run by run? True for no tokens."""
    out = np.ones(n, bool)
    for t in tokens:
        out &= hot[np.minimum(np.searchsorted(hot, t), len(hot) - 1)] == t if len(hot) else False
    return out


def home(tokens: list[np.ndarray], order: int, hot: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The key that names the shard of each run (tokens from the last to the first), and whether its context is hot."""
    k, n = len(tokens), len(tokens[0])
    inner = tokens[1:-1] if k > 2 and exchanged(k, order) else tokens[1:]
    context_hot = all_hot(tokens[1:], hot, n)
    key = run_key(inner or tokens)
    if inner and len(hot):
        some = np.flatnonzero(all_hot(inner, hot, n))
        key[some] = run_key([t[some] for t in tokens[1:]])
        some = np.flatnonzero(context_hot)
        key[some] = run_key([t[some] for t in tokens])
    return key, context_hot


def own_shard(key: np.ndarray, shards: int) -> np.ndarray:
    return (scramble(key) % np.uint64(shards)).astype(np.int64)


def summed(keys: np.ndarray, *values: np.ndarray) -> tuple[np.ndarray, ...]:
    """Distinct keys, ascending, and the sums of each value over them."""
    by, keys = order_of(keys)
    at = np.flatnonzero(starts(keys))
    return keys[at], *[np.add.reduceat(v[by], at) if len(at) else v[:0] for v in values]


def summed_runs(tokens: list[np.ndarray], n: np.ndarray) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
    """Keys, tokens and counts of the distinct runs, by key."""
    by, key = order_of(run_key(tokens))
    at = np.flatnonzero(starts(key))
    return key[at], [t[by[at]] for t in tokens], np.add.reduceat(n[by], at) if len(at) else n[:0]


def packing_order(index: list[np.ndarray]) -> list[np.ndarray]:
    """Columns of runs as they are packed: the inner tokens, then the first, then the last."""
    return [*index[-2:0:-1], index[-1], *index[: len(index) > 1]]


def mixed(columns: list[np.ndarray], bits: int) -> np.ndarray:
    """One whole number of several, the first column in its leading bits."""
    out = columns[0].astype(np.uint64)
    for c in columns[1:]:
        out <<= np.uint64(bits)
        out |= c.astype(np.uint64)
    return out


def counted_runs(index: list[np.ndarray], kinds: int) -> tuple[list[np.ndarray], np.ndarray]:
    """The distinct runs of token numbers below ``kinds``, in packing order, and how often each is there."""
    columns, bits = packing_order(index), max(1, (kinds - 1).bit_length())
    if bits * len(columns) <= 64:
        key = mixed(columns, bits)
        key.sort()
        at = np.flatnonzero(starts(key))
        key, n = key[at], np.diff(np.append(at, len(key)))
        one = np.uint64((1 << bits) - 1)
        columns = [(key >> np.uint64(bits * i) & one).astype(np.int64) for i in reversed(range(len(columns)))]
    else:
        by = np.lexsort(columns[::-1])
        columns = [c[by] for c in columns]
        at = np.flatnonzero(np.any([starts(c) for c in columns], axis=0))
        n = np.diff(np.append(at, len(by)))
        columns = [c[at] for c in columns]
    return [columns[-1], *columns[:-2][::-1], *columns[-2:-1]], n


def pack(*columns: np.ndarray) -> bytes:
    """Whole numbers from 0 on, compressed: mostly ascending columns by their steps, and each column byte by byte."""
    heads, planes = [], []
    for c in columns:
        c = c.astype(np.uint64)
        width = (int(c.max()).bit_length() + 7) // 8 if len(c) else 0
        step = width > 1 and np.count_nonzero(c[1:] >= c[:-1]) > 0.6 * len(c)
        if step:  # a step down is one up past the width's end
            c = np.diff(c, prepend=np.uint64(0))
            c &= np.uint64((1 << 8 * width) - 1)
        heads += [len(c), width, int(step)]
        planes.append(np.ascontiguousarray(c.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes())
    raw = b"".join(planes)
    head = np.array([len(columns), len(raw), *heads], "<u8").tobytes()
    return head + (pa.compress(raw, codec="zstd", asbytes=True) if raw else b"")


def unpack(data: bytes) -> list[np.ndarray]:
    many, size = np.frombuffer(data[:16], "<u8").tolist()
    heads = np.frombuffer(data[16 : 16 + 24 * many], "<u8").reshape(-1, 3).tolist()
    raw = np.frombuffer(pa.decompress(data[16 + 24 * many :], decompressed_size=size, codec="zstd", asbytes=True) if size else b"", np.uint8)
    out, at = [], 0
    for n, width, step in heads:
        whole = np.zeros((n, 8), np.uint8)
        whole[:, :width] = raw[at : at + n * width].reshape(width, n).T
        at += n * width
        c = whole.view("<u8").ravel()
        out.append(np.cumsum(c, dtype=np.uint64) & np.uint64((1 << 8 * width) - 1) if step else c)
    return out


def pack_runs(tokens: list[np.ndarray], n: np.ndarray) -> bytes:
    """Runs with the dictionary of their tokens, in the order of their inner ones."""
    types, _, index = numbered(np.concatenate(tokens))
    index, bits = list(index.reshape(len(tokens), -1)), max(1, (len(types) - 1).bit_length())
    columns = packing_order(index)
    by = order_of(mixed(columns, bits))[0] if bits * len(columns) <= 64 else np.lexsort(columns[::-1])
    return pack(types, *[c[by] for c in [*index[1:], index[0]]], n[by])


def pack_numbered(types: np.ndarray, index: list[np.ndarray], n: np.ndarray) -> bytes:
    """As ``pack_runs``, of runs of numbers of ``types`` that are in packing order."""
    held = np.concatenate([*index[1:], index[0]])
    if len(types) <= 8 * len(held):
        used = np.zeros(len(types), bool)
        used[held] = True
        held = (np.cumsum(used) - 1)[held]
    else:
        used, held = np.unique(held, return_inverse=True)
    return pack(types[used], *held.reshape(len(index), -1), n)


def unpack_runs(parts: list[bytes], k: int) -> tuple[list[np.ndarray], np.ndarray]:
    """The k token columns, from the last to the first, and the counts of all parts."""
    tokens, counts = [[np.zeros(0, np.uint64)] for _ in range(k)], [np.zeros(0, np.int64)]
    for data in parts:
        types, *index, n = unpack(data)
        for i, col in zip([*range(1, k), 0], index):
            tokens[i].append(types[col.astype(np.int64)])
        counts.append(n.astype(np.int64))
    return [np.concatenate(t) for t in tokens], np.concatenate(counts)


def unpack_sums(parts: list[bytes], columns: int) -> tuple[np.ndarray, ...]:
    """Keys and sums of packed (key, values) tables."""
    held = [unpack(data) for data in parts] or [[np.zeros(0, np.uint64)] * (columns + 1)]
    keys, *values = (np.concatenate(x) for x in zip(*held))
    return summed(keys, *[v.astype(np.int64) for v in values])


def by_shard(shard: np.ndarray, shards: int):
    """Yield (shard, positions) of the shards that have any, positions ascending."""
    order = np.argsort(shard.astype(np.uint16), kind="stable") if shards <= 1 << 16 else order_of(shard)[0]  # 16 bits: a radix sort
    edge = np.concatenate(([0], np.cumsum(np.bincount(shard, minlength=shards))))
    for b in range(shards):
        if edge[b] < edge[b + 1]:
            yield b, order[edge[b] : edge[b + 1]]


def write_table(path: str, key: np.ndarray, *values: np.ndarray) -> None:
    """A file of ascending 64-bit keys that are spread evenly, and a count or several of each. It appears whole or not
    at all, so a repeated task does no harm."""
    n = len(key)
    d = max(0, (n >> 4).bit_length() - 1)
    offsets = np.searchsorted(key >> np.uint64(64 - d), np.arange(1 << d, dtype=np.uint64)) if d else np.zeros(1, np.int64)
    large = [np.flatnonzero(v >= 255) for v in values]
    part = f"{path}.{uuid.uuid4().hex}.part"
    with open(part, "wb") as f:
        f.write(np.array([n, d, *map(len, large)], "<u8").tobytes())
        for x, v in zip(large, values):
            f.write(x.astype("<u8").tobytes() + v[x].astype("<u8").tobytes())
        f.write(np.concatenate((offsets, [n])).astype("<u4").tobytes())
        f.write(((key << np.uint64(d)) >> np.uint64(32)).astype("<u4").tobytes())
        for v in values:
            f.write(np.minimum(v, 255).astype(np.uint8).tobytes())
    os.replace(part, path)


class Table:
    """A file of ``write_table`` with ``columns`` counts, mapped into memory."""

    def __init__(self, path: str, columns: int):
        with open(path, "rb") as f:
            self.raw, self.at = np.frombuffer(mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ), np.uint8), 0
        self.n, self.d, *large = self._take(2 + columns, "<u8").tolist()
        self.large = [(self._take(k, "<u8"), self._take(k, "<u8")) for k in large]
        self.offsets, self.rest = self._take((1 << self.d) + 1, "<u4"), self._take(self.n, "<u4")
        self.small = [self._take(self.n, np.uint8) for _ in large]

    def _take(self, n: int, kind) -> np.ndarray:
        size = n * np.dtype(kind).itemsize
        self.at += size
        return self.raw[self.at - size : self.at].view(kind)

    def find(self, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positions of the keys, and whether each is there: bisection within the directory's bucket."""
        if not self.n:
            return np.zeros(len(key), np.int64), np.zeros(len(key), bool)
        bucket = (key >> np.uint64(64 - self.d)).astype(np.int64) if self.d else np.zeros(len(key), np.int64)
        at, end = self.offsets[bucket].astype(np.int64), self.offsets[bucket + 1].astype(np.int64)
        rest = ((key << np.uint64(self.d)) >> np.uint64(32)).astype(np.uint32)
        step = 1 << int((end - at).max(initial=0)).bit_length() >> 1
        while step:  # all before ``at`` are less
            past = at + (step - 1)
            less = self.rest.take(past, mode="clip") < rest
            less &= past < end
            at += less * step
            step >>= 1
        return at, (at < end) & (self.rest.take(at, mode="clip") == rest)

    def count(self, column: int, at: np.ndarray) -> np.ndarray:
        out = self.small[column][at].astype(np.int64)
        places, values = self.large[column]
        big = np.flatnonzero(out == 255)
        out[big] = values[np.searchsorted(places, at[big])]
        return out


def _rows(found: list[tuple[int, str, bytes]]) -> pa.RecordBatch:
    b, k, d = zip(*found)
    return pa.RecordBatch.from_arrays([pa.array(b, pa.int32()), pa.array(k), pa.array(d, pa.binary())], names=["bucket", "kind", "data"])


def _by_bucket(batches) -> dict[int, dict[str, list[bytes]]]:
    held: dict[int, dict[str, list[bytes]]] = {}
    for batch in batches:
        for b, k, d in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist()):
            held.setdefault(b, {}).setdefault(k, []).append(d)
    return held


def _classes(counts: np.ndarray) -> list[int]:
    return [int((counts == k).sum()) for k in (1, 2, 3, 4)]


def mounted(folder: str) -> str:
    """The shared folder as a path that workers can map; only a mounted one will do."""
    where = urlparse(folder)
    if where.scheme not in ("", "file"):
        raise ValueError(f"the model's arrays are mapped into memory from spark.checkpoint.dir, which must be a mounted folder, not {folder}")
    return where.path


def discounts_of(n: list[int]) -> tuple[float, float, float]:
    """Modified Kneser-Ney discounts from the numbers of items seen once to four times; plain values where one is none."""
    n1, n2, n3, n4 = n
    if not (n1 and n2 and n3):
        return 0.5, 1.0, 1.5
    y = n1 / (n1 + 2 * n2)
    raw = 1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3
    return tuple(min(max(d, 0.0), float(k + 1)) for k, d in enumerate(raw))  # type: ignore[return-value]


def hot_words(texts: DataFrame, shards: int, s: Settings) -> np.ndarray:
    """Tokens that are at least a 1 / (2 shards) of those of a sample of the texts, ascending; at most 2 shards of them."""

    def count(batches):
        for batch in batches:
            word, _, _ = token_hashes(texts_of(batch.column(0)))
            word, n = np.unique(word, return_counts=True)
            often = n >= n.sum() / (2 * shards)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate((word[often].view(np.int64), [-1]))), pa.array(np.concatenate((n[often], [n.sum()])))], names=["word", "n"])

    some = texts.filter(F.pmod(F.xxhash64("text"), F.lit(s.sampled)) == 0)
    found = materialize(some.mapInArrow(count, "word long, n long").groupBy("word").agg(F.sum("n").alias("n")), "hot")
    total = found.filter("word = -1").first()
    return np.sort(np.array([r["word"] for r in found.filter((F.col("word") >= 0) & (F.col("n") >= total["n"] / (2 * shards))).collect()], np.uint64)) if total else np.zeros(0, np.uint64)


def train(texts: DataFrame, folder: str, s: Settings = Settings()) -> Model:
    """Count the (text) rows and write the model's shards below ``folder``: one job, an exchange of packed arrays per order."""
    spark, order = texts.sparkSession, s.order
    ship(spark)
    split = spark._jsparkSession.sessionState().conf().filesMaxPartitionBytes()
    shards = 1 << max(4, (texts.rdd.getNumPartitions() * max(1, split // s.shard_bytes) - 1).bit_length())
    path = mounted(folder)
    os.makedirs(path, exist_ok=True)
    hot = hot_words(texts, shards, s)
    shared = spark.sparkContext.broadcast(hot)

    def dealt(tokens, n):
        key, _ = home(tokens, order, shared.value)
        return [(b, f"run{len(tokens)}", pack_runs([t[at] for t in tokens], n[at])) for b, at in by_shard(own_shard(key, shards), shards)]

    def by_key(kind, key, *values):
        return [(b, kind, pack(key[at], *[v[at] for v in values])) for b, at in by_shard(own_shard(key, shards), shards)]

    def count(batches):
        for batch in batches:
            held = texts_of(batch.column(0))
            for a, b in groups_of(held, s.chunk_chars):
                types, token, counts = coded(held[a:b])
                kinds, seen = np.append(types, START), np.bincount(token, minlength=len(types))
                index, n = counted_runs(history(token, counts, order, len(types)), len(kinds))
                for bucket, at in by_shard(own_shard(home([kinds[c] for c in index], order, shared.value)[0], shards), shards):
                    yield _rows([(bucket, f"run{order}", pack_numbered(kinds, [c[at] for c in index], n[at]))])
                for bucket, at in by_shard(own_shard(scramble(types), shards), shards):
                    yield _rows([(bucket, "seen", pack(types[at], seen[at]))])

    def finish(shard, kind, tokens, key, n, totals):
        """Write the counts of whole runs and what concerns their contexts; rows of the contexts that are hot."""
        k = len(tokens)
        write_table(f"{path}/{kind}{k}-{shard}", key, n)
        totals[k - 1] += [len(n), n.sum(), 0, *_classes(n), (n >= 3).sum()]
        if k == 1:
            return []
        by, context = order_of(run_key(tokens[1:]))
        at = np.flatnonzero(starts(context))
        context, one, n = context[at], by[at], n[by]
        own = ~all_hot([t[one] for t in tokens[1:]], shared.value, len(at))
        values = [np.add.reduceat(v, at) if len(at) else v for v in (n, *[(n == j).astype(np.int64) for j in (1, 2)], (n >= 3).astype(np.int64))]
        lone = own & (values[0] == 1)
        if kind == "run":
            write_table(f"{path}/lone{k}-{shard}", context[lone])
            write_table(f"{path}/context{k}-{shard}", context[own & ~lone], *[v[own & ~lone] for v in values])
        return by_key(f"context{k}", context[~own], *[v[~own] for v in values])

    def merge(k):
        """Finish the runs of k tokens and, if they were dealt as such, those of k - 1 that are whole; deal out the rest."""

        def rows(batches):
            for shard, kinds in _by_bucket(batches).items():
                out = [(shard, "seed", b""), *[(shard, "totals", d) for d in kinds.get("totals", [])]]
                totals = np.zeros((order + 1, 8), np.int64)
                if k == order:
                    types, seen = unpack_sums(kinds.get("seen", []), 1)
                    write_table(f"{path}/seen1-{shard}", *summed(scramble(types), seen))
                    totals[order, :2] = len(types), seen.sum()
                else:
                    write_table(f"{path}/hotcontext{k + 1}-{shard}", *unpack_sums(kinds.get(f"context{k + 1}", []), 4))
                key, tokens, n = summed_runs(*unpack_runs(kinds.get(f"run{k}", []), k))
                out += finish(shard, "run" if exchanged(k, order) else "hotrun", tokens, key, n, totals)
                shorter = [(tokens[:-1], np.ones(len(n), np.int64))] if k > 1 else []
                if k > 1 and exchanged(k, order):
                    key, tokens, n = summed_runs(*shorter.pop())
                    parts = all_hot(tokens[1:], shared.value, len(n))
                    out += dealt([t[parts] for t in tokens], n[parts])
                    tokens, key, n = [t[~parts] for t in tokens], key[~parts], n[~parts]
                    out += finish(shard, "run", tokens, key, n, totals)
                    shorter += [(tokens[:-1], np.ones(len(n), np.int64))] if k > 2 else []
                for tokens, n in [*shorter, *[unpack_runs(kinds[f"run{j}"], j) for j in range(1, k) if f"run{j}" in kinds]]:
                    _, tokens, n = summed_runs(tokens, n)
                    out += dealt(tokens, n)
                yield _rows([*out, (shard, "totals", totals.tobytes())])

        return rows

    def last(batches):
        for batch in merge(1)(batches):
            held = [np.frombuffer(d, "<i8") for kind, d in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()) if kind == "totals"]
            yield pa.RecordBatch.from_arrays([pa.array([sum(held).tolist()], pa.list_(pa.int64()))], names=["totals"])

    seeds = spark.range(shards).select(F.col("id").cast("int").alias("bucket"), F.lit("seed").alias("kind"), F.lit(b"").alias("data"))
    moved = texts.mapInArrow(count, PACKED).unionByName(seeds).repartitionById(shards, F.col("bucket"))
    for k in range(order, 1, -1):
        moved = moved.mapInArrow(merge(k), PACKED).repartitionById(shards, F.col("bucket"))
    row = moved.mapInArrow(last, "totals array<long>").agg(*[F.sum(F.get("totals", F.lit(i))) for i in range(8 * (order + 1))]).first()
    of = [list(row[8 * k : 8 * k + 8]) for k in range(order + 1)]
    discounts = tuple(discounts_of(x[3:7]) for x in of[:order])
    (_, total, _, one, two, *_, many), d = of[0], discounts[0]
    rest = (d[0] * one + d[1] * two + d[2] * many) / total if total else 1.0
    return Model(path, shards, of[order][1], of[order][0], discounts, total, rest, hot)


def look_up(m: Model, kind: str, keys: np.ndarray, shard: np.ndarray, columns: int = 1) -> tuple[np.ndarray, list[np.ndarray]]:
    """Whether a table has each key, and its counts there (else 0)."""
    there, out = np.zeros(len(keys), bool), [np.zeros(len(keys), np.int64) for _ in range(columns)]
    for b, rows in by_shard(shard, m.shards):
        table = Table(f"{m.folder}/{kind}-{b}", columns)
        at, hit = table.find(keys[rows])
        there[rows] = hit
        for k, o in enumerate(out):
            o[rows[hit]] = table.count(k, at[hit])
    return there, out


def run_counts(m: Model, tokens: list[np.ndarray], key: np.ndarray) -> np.ndarray:
    """Counts of runs with the given keys."""
    name = len(tokens)
    where, hot = home(tokens, len(m.discounts), m.hot)
    shard, out = own_shard(where, m.shards), np.zeros(len(key), np.int64)
    apart = hot & (not exchanged(name, len(m.discounts)))
    for kind, mine in ((f"run{name}", np.flatnonzero(~apart)), (f"hotrun{name}", np.flatnonzero(apart))):
        if len(mine):
            out[mine] = look_up(m, kind, key[mine], shard[mine])[1][0]
    return out


def context_counts(m: Model, tokens: list[np.ndarray]) -> list[np.ndarray]:
    """Of the contexts (tokens, without the last of the run): runs seen, and kinds of runs seen once, twice, more often."""
    k, key = len(tokens) + 1, run_key(tokens)
    where, hot = home([tokens[0], *tokens], len(m.discounts), m.hot)
    shard, out = own_shard(np.where(hot, key, where), m.shards), [np.zeros(len(key), np.int64) for _ in range(4)]
    for kind, mine in ((f"context{k}", np.flatnonzero(~hot)), (f"hotcontext{k}", np.flatnonzero(hot))):
        if len(mine):
            for o, v in zip(out, look_up(m, kind, key[mine], shard[mine], 4)[1]):
                o[mine] = v
    mine = np.flatnonzero(~hot & (out[0] == 0))
    if len(mine):
        lone, _ = look_up(m, f"lone{k}", key[mine], shard[mine], 0)
        out[0][mine[lone]] = out[1][mine[lone]] = 1
    return out


def discounted(count: np.ndarray, d: tuple[float, float, float]) -> np.ndarray:
    return np.maximum(count - np.array([0.0, *d])[np.minimum(count, 3)], 0.0)


def score_texts(texts: list[str], m: Model, add: float) -> tuple[np.ndarray, ...]:
    """Per text: tokens, known tokens, base score, model score."""
    types, token, counts = coded(texts)
    doc = np.repeat(np.arange(len(texts)), counts)
    key = scramble(types)
    _, (seen,) = look_up(m, "seen1", key, own_shard(key, m.shards))
    p = (discounted(run_counts(m, [types], key), m.discounts[0]) / max(m.total, 1) + m.rest / (m.types + 1))[token]
    tokens = history(types[token], counts, len(m.discounts))
    key, runs, number = tokens[0], [types], token  # of the runs one shorter: keys, the distinct ones, which one ends at a token
    for k, d in enumerate(m.discounts[1:], 2):
        times, one, two, more = context_counts(m, [np.append(t, START) for t in runs])
        at = shifted(number, counts, len(runs[0]))
        rest = np.where(times > 0, (d[0] * one + d[1] * two + d[2] * more) / np.maximum(times, 1), 1.0)
        key = pair_key(tokens[k - 1], key)
        kinds, first, number = numbered(key)
        runs = [t[first] for t in tokens[:k]]
        n = run_counts(m, runs, kinds)
        p = discounted(n, d)[number] / np.maximum(times, 1)[at] + rest[at] * p
    base = np.log10((seen + add) / (m.tokens + add * (m.types + 1)))[token]
    size = len(texts)
    return counts, np.bincount(doc, (seen > 0)[token], size).astype(np.int64), np.bincount(doc, base, size), np.bincount(doc, np.log10(p), size)


def score(docs: DataFrame, m: Model, s: Settings = Settings()) -> DataFrame:
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(m)

    def rows(batches):
        for batch in batches:
            texts = texts_of(batch.column(1))
            for a, b in groups_of(texts, 6_000_000):
                got = score_texts(texts[a:b], shared.value, s.base_add)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), *[pa.array(x) for x in got]], names=[x.split()[0] for x in SCORES.split(", ")])

    return id_and_text(docs).mapInArrow(rows, SCORES)


def model_scores(docs: DataFrame, s: Settings = Settings()) -> DataFrame:
    """One row per document: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, perplexity.

    The model is trained on all folds but 0 and removed once the scores are written.
    """
    spark: SparkSession = docs.sparkSession
    rows = id_and_text(docs)
    folder = new_dir(spark, "ngrams")
    model = train(rows.filter(fold_of(F.col("doc_id"), s.folds) != 0).select("text"), folder, s)
    scored = score(rows, model, s).withColumn("train_tokens", F.lit(model.tokens).cast("long"))
    scored = scored.withColumn("held_out", fold_of(F.col("doc_id"), s.folds) == 0).withColumn("perplexity", F.pow(F.lit(10.0), -F.col("score") / F.col("n_tokens")))
    scored = materialize(scored, "scores")
    drop(spark, folder)
    return scored.select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity")
