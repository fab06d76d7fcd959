"""SimHash near-duplicates: 64-bit fingerprints of word shingles, linked by sharded BK-trees, grouped by
the library's connected components.

Two fingerprints that differ in at most r bits agree on at least t of r + t equal blocks, whichever they
are. So each distinct fingerprint goes to one shard per choice of t blocks, a shard is a BK-tree, and no
pair within the radius is missed. t grows with the number of fingerprints so that shards stay small.
Trees travel with their queries rather than by broadcast, as no bound on their size holds at any scale. A shard
over ``Settings.shard_rows`` is dealt out over pairs of its pieces. A task returns a spanning forest of
the links it has found, never the pairs, so groups of thousands of copies cost their number, not its square.
A search holds a bounded number of (query, node) pairs, whatever the trees' shape.

Texts without words (null, empty, white space) have fingerprint zero and are linked like any other; texts
of under four words have one shingle. Equal texts share a fingerprint and count once in the search. A null
doc_id is fingerprinted and linked, but never names a component (null if there is no other id).
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from starweave.llm.bktree import Forest
from starweave.llm.text import groups_of, join_bounded, texts_of, worker_cache
from starweave.operators.edges import canonical_edges
from starweave.operators.local_cc import union
from starweave.plans.methods import partition_aware
from starweave.plans.scratch import materialize, ship


@dataclass(frozen=True)
class Settings:
    shingle: int = 4
    radius: int = 4
    seed: int = 42
    mean_shard: int = 64
    shard_rows: int = 8192
    task_rows: int = 400_000
    local_edges: int = 200_000


def fingerprints_of(texts: list[str], s: Settings) -> np.ndarray:
    """One unsigned 64-bit fingerprint per text. A bit is 1 if it is set in over half of the shingles' hashes."""
    from xxhash import xxh64_intdigest

    ones = np.zeros((len(texts), 64), np.int64)
    many = np.zeros(len(texts), np.int64)
    hashes: list[int] = []
    owners: list[tuple[int, int]] = []

    def count() -> None:
        if hashes:
            bits = np.unpackbits(np.array(hashes, "<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            size = np.array([n for _, n in owners])
            at = np.cumsum(size) - size
            np.add.at(ones, [i for i, _ in owners], np.add.reduceat(bits, at, axis=0, dtype=np.int32))
            hashes.clear()
            owners.clear()

    for i, text in enumerate(texts):
        words = text.encode("utf-8", "surrogatepass").lower().split()  # of bytes: A-Z and the six white-space bytes only
        if not words:
            continue
        line = b" ".join(words)
        size = np.fromiter(map(len, words), np.int64, len(words))
        end = (np.cumsum(size + 1) - 1).tolist()
        k = min(s.shingle, len(words))
        start = [0, *[e + 1 for e in end[: len(words) - k]]]
        many[i] = len(start)
        for a in range(0, len(start), 100_000):
            part = [xxh64_intdigest(line[x:y], s.seed) for x, y in zip(start[a : a + 100_000], end[k - 1 + a : k - 1 + a + 100_000])]
            hashes.extend(part)
            owners.append((i, len(part)))
            if len(hashes) >= 200_000:
                count()
    count()
    return np.packbits(2 * ones > many[:, None], axis=1, bitorder="little").view("<u8").ravel()


def fingerprints(docs: DataFrame, s: Settings = Settings()) -> DataFrame:
    """(doc_id, fp, row): the fingerprint as a signed long, and a hash of the whole row. A narrow map over the scan."""
    ship(docs.sparkSession)
    rows_of = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), row_key(docs))

    def rows(batches):
        worker_cache("simhash")
        for batch in batches:
            texts = texts_of(batch.column(1))
            for a, b in groups_of(texts, 4_000_000):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(fingerprints_of(texts[a:b], s).view(np.int64)), batch.column(2).slice(a, b - a)], names=["doc_id", "fp", "row"])

    return rows_of.mapInArrow(rows, "doc_id long, fp long, row long")


def row_key(docs: DataFrame) -> Column:
    return F.xxhash64(*[F.col(c).cast("string") for c in ("doc_id", "text") if c in docs.columns]).alias("row")


def block_masks(n: int, s: Settings) -> list[int]:
    """Signed masks, one per choice of t of radius + t blocks; t is the least that leaves ``mean_shard`` in a shard."""
    for t in range(1, 5):
        blocks = s.radius + t
        edge = [round(64 * i / blocks) for i in range(blocks + 1)]
        bits = [((1 << edge[i + 1]) - 1) ^ ((1 << edge[i]) - 1) for i in range(blocks)]
        if t == 4 or n / 2 ** (64 * t / blocks) <= s.mean_shard:
            masks = [sum(bits[i] for i in chosen) for chosen in combinations(range(blocks), t)]
            assert len(masks) == comb(blocks, t)
            return [m - (1 << 64) if m >> 63 else m for m in masks]
    raise AssertionError


def shard_links(shard: np.ndarray, value: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the links within each shard, by BK-tree search: two arrays of values."""
    order = np.lexsort((value, shard))
    shard, value = shard[order], value[order]
    forest = Forest(shard, value)
    label = np.arange(len(value))
    for q, p in forest.search(np.arange(len(value)), radius):
        other = q != p
        if other.any():
            label = union(label, q[other], p[other])
    linked = label != np.arange(len(value))
    return value[linked], value[label[linked]]


def sharded(fps: DataFrame, n: int, s: Settings, group: tuple[str, ...] = ()) -> DataFrame:
    """(shard, columns of ``fps``): each fingerprint ``fp`` once per choice of blocks, so that any two within the radius
    (and of equal ``group`` columns) share a shard; rows of a shard are in one task. There are ``n`` rows of each group."""
    masks = block_masks(n, s)
    keyed = fps.select(*fps.columns, F.posexplode(F.array(*[F.col("fp").bitwiseAND(F.lit(m)) for m in masks])).alias("_m", "_block"))
    names = [*group, "_m", "_block"]
    big = keyed.groupBy(*names).agg(F.count("*").alias("_rows")).filter(F.col("_rows") > s.shard_rows)
    big = materialize(big, "big-shards")
    pieces = F.ceil(F.coalesce(F.col("_rows"), F.lit(1)) / s.shard_rows).cast("int")
    split = keyed.join(big, names, "left").withColumn("_k", pieces).withColumn("_a", F.pmod(F.xxhash64("fp", F.lit(7)), F.col("_k")).cast("int"))
    pairs = split.withColumn("_b", F.explode(F.sequence(F.lit(0), F.col("_k") - 1)))
    shard = F.xxhash64(*names, F.least("_a", "_b"), F.greatest("_a", "_b"))
    tasks = max(int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-n * len(masks) // s.task_rows))
    return pairs.select(shard.alias("shard"), *fps.columns).repartition(tasks, "shard")


def links(fps: DataFrame, n: int, s: Settings = Settings()) -> DataFrame:
    """Links (src, dst) between distinct fingerprints whose closure is that of all pairs within the radius.

    ``fps`` (fp) has ``n`` distinct rows. Each is sent to C(r + t, t) shards; the shuffle is 12 bytes a row.
    """
    ship(fps.sparkSession)
    radius = s.radius

    def found(batches):
        held = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches if b.num_rows]
        if held:
            shard, value = (np.concatenate(x) for x in zip(*held))
            src, dst = shard_links(shard, value.view(np.uint64), radius)
            both = np.unique(np.stack((src.view(np.int64), dst.view(np.int64))), axis=1) if len(src) else np.zeros((2, 0), np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(both[0]), pa.array(both[1])], names=["src", "dst"])

    return sharded(fps.select("fp"), n, s).mapInArrow(found, "src long, dst long")


def components(fps: DataFrame, n: int, s: Settings = Settings()) -> DataFrame:
    """(fp, root) for fingerprints with a link; by the library's partition-aware method."""
    edges = canonical_edges(materialize(links(fps, n, s), "links"))
    return partition_aware(edges, filtering=True, tau=s.local_edges).labels.select(F.col("node").alias("fp"), F.col("component").alias("root"))


def grouped(docs: DataFrame, s: Settings = Settings()) -> tuple[DataFrame, DataFrame]:
    """Rows (doc_id, fp, row), and per distinct fp its component: (fp, root, component_id). ``docs`` is read once."""
    prints = materialize(fingerprints(docs, s), "fingerprints")
    distinct = materialize(prints.groupBy("fp").agg(F.min("doc_id").alias("least")), "distinct")
    n = distinct.count()
    rooted = distinct.join(components(distinct.select("fp"), n, s), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    rooted = materialize(rooted, "rooted")
    return prints, rooted.join(rooted.groupBy("root").agg(F.min("least").alias("component_id")), "root").select("fp", "root", "component_id")


def near_duplicates(docs: DataFrame, s: Settings = Settings()) -> DataFrame:
    """One row per document: doc_id, fingerprint (16 hexadecimal digits), component_id."""
    prints, named = grouped(docs, s)
    return prints.join(named, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def least_rows(docs: DataFrame, rooted: DataFrame) -> DataFrame:
    """One row of ``docs`` per root, with its columns: that of least id, null ids last, and of least row hash where ids
    are equal. ``rooted`` (doc_id, row, root) has a row for each of ``docs``.

    What goes is named by (doc_id, row); rows that stay are never shuffled while these names are few enough to
    be broadcast. Only rows that are there more than once are gathered.
    """
    rank = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")
    best = rooted.groupBy("root").agg(F.min(rank).alias("best"))
    named = rooted.groupBy("root", "doc_id", "row").agg(F.count("*").alias("n")).join(best, "root")
    stays = F.col("doc_id").eqNullSafe(F.col("best.doc_id")) & (F.col("row") == F.col("best.row"))
    odd = materialize(named.filter(~stays | (F.col("n") > 1)).select(F.col("doc_id").cast("long").alias("_id"), F.col("row").alias("_row"), stays.alias("again")), "not-single")
    n_odd = odd.count()
    keyed = docs.withColumns({"_id": F.col("doc_id").cast("long"), "_row": row_key(docs)})
    once = join_bounded(keyed, odd, ["_id", "_row"], "left_anti", n_odd)
    again = join_bounded(keyed, odd.filter("again").select("_id", "_row"), ["_id", "_row"], "left_semi", n_odd).dropDuplicates(["_id", "_row"])
    return once.unionByName(again).select(*docs.columns)


def one_of_each(docs: DataFrame, s: Settings = Settings()) -> DataFrame:
    """One document of each component, with the columns of ``docs``: that of least id, null ids last, and of
    least row hash where ids are equal."""
    prints, named = grouped(docs, s)
    return least_rows(docs, prints.join(named.select("fp", "root"), "fp").select("doc_id", "row", "root"))
