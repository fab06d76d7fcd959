"""Near-duplicates by SimHash search with an exact check: one document stays of each component of the pairs whose sets
of word shingles have at least ``Settings.likeness`` of their union in common.

A fingerprint of 5-word shingles differs in 10 bits at a likeness of 0.8 (2 L / (1 + L) is the cosine), too many for a
BK-tree to leave anything out. A changed word touches five shingles but is one word, so documents get
``Settings.prints`` fingerprints of their distinct words instead, with independent hashes, and candidates are pairs with one of
them within the radius, found as in ``simhash`` (shards by agreeing blocks, BK-trees). They must also be of like
size and within ``Settings.wide`` bits in one fingerprint of their shingles. Every candidate is then checked on the sets themselves
before it links; equal sets are one item (two of n different sets share an item by a chance of n^2 / 2^65).

Candidates only say who may be alike with whom: their components are clusters, and a shard in which points have many
neighbours links its points without naming pairs. A cluster of a bounded number of shingles is checked in one task, which counts
what its items have in common by their shingles. A larger one is first cut up without a loss: of two sets that are alike, each
holds one of the other's shingles among its first fifth in any one order of all shingles, so items that share none of these, or
differ in over ``Settings.far`` of four more fingerprints' 256 bits where they share one (alike ones by a chance of 1e-9 at
most), fall apart. The order is by how many items have a shingle, counted over all items for ranges of hashes, so what few have comes
first. A group that is still large is dealt into pieces, each with the same few hubs; what this hasn't joined to the group's largest
part is then held against every item of the group.
So a text moves a bounded number of times, a pair is never a row unless it's a link, and nothing is dropped for a group's size.

Words are runs of anything but ASCII white space, A-Z in lower case. A text of fewer words than a shingle has one
shingle; texts without words are equal.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starweave.llm import simhash
from starweave.llm.bktree import Forest
from starweave.llm.quality_rules import scramble
from starweave.llm.simhash import least_rows, row_key, sharded
from starweave.llm.subwords import expand
from starweave.llm.text import groups_of, join_bounded, runs, texts_of, worker_cache
from starweave.operators.edges import canonical_edges
from starweave.operators.local_cc import union
from starweave.plans.methods import partition_aware
from starweave.plans.scratch import materialize, ship


@dataclass(frozen=True)
class Settings:
    """``likeness`` is a fraction: numerator and denominator. A shard is dense if its points have over ``dense`` neighbours
    on average. A group of over ``cell`` shingles is dealt into pieces of about that many, each with about ``hubs`` items of the whole.
    Items that share one of ``crowd`` items' shingles are linked unseen. Shingles of large clusters are counted in at most 2 to the
    ``ranges`` ranges of hashes."""

    shingle: int = 5
    likeness: tuple[int, int] = (4, 5)
    prints: int = 8
    wide: int = 24
    seed: int = 42
    dense: int = 16
    hubs: int = 64
    cell: int = 800_000
    far: int = 88
    ranges: int = 20
    crowd: int = 512
    chars: int = 1_000_000
    local_edges: int = 200_000
    search: simhash.Settings = field(default_factory=simhash.Settings)


def words_of(text: str) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").lower().split()  # of bytes: A-Z and the six white-space bytes only


def shingle_sets(texts: list[str], s: Settings) -> list[np.ndarray]:
    """Per text the distinct hashes of its shingles, ascending."""
    from xxhash import xxh64_intdigest

    out = []
    for text in texts:
        words = words_of(text)
        k = min(s.shingle, len(words))
        out.append(np.unique(np.array([xxh64_intdigest(b" ".join(words[i : i + k]), s.seed) for i in range(len(words) - k + 1)] if words else [], np.uint64)))
    return out


def majority(sets: list[np.ndarray], seed: int) -> np.ndarray:
    """The SimHash of each set: a bit is 1 if it is set in over half of the members' hashes."""
    out = np.zeros(len(sets), np.uint64)
    full = [i for i, x in enumerate(sets) if len(x)]
    held = np.array([len(sets[i]) for i in full], np.int64)
    for a, b in groups_of_sizes(held, 200_000):
        hashes = scramble(np.concatenate([sets[i] for i in full[a:b]]) + np.uint64(seed * 0x9E3779B97F4A7C15 & (1 << 64) - 1))
        bits = np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones = np.add.reduceat(bits, runs(held[a:b])[0], axis=0, dtype=np.int32)
        out[full[a:b]] = np.packbits(2 * ones > held[a:b, None], axis=1, bitorder="little").view("<u8").ravel()
    return out


def groups_of_sizes(sizes: np.ndarray, most: int):
    """Cut into runs of about ``most`` members (one set at least): (start, stop)."""
    start, held = 0, 0
    for i, n in enumerate(sizes.tolist()):
        held += n
        if held >= most:
            yield start, i + 1
            start, held = i + 1, 0
    if start < len(sizes):
        yield start, len(sizes)


def word_sets(texts: list[str], s: Settings) -> list[np.ndarray]:
    from xxhash import xxh64_intdigest

    return [np.array([xxh64_intdigest(w, s.seed) for w in set(words_of(t))], np.uint64) for t in texts]


SKETCH = "doc_id long, row long, item long, n int, whole long, prints array<long>"


def sketches(docs: DataFrame, s: Settings) -> DataFrame:
    """SKETCH: a hash of the whole row, one of the set, its size and fingerprint, and the fingerprints of the words. A narrow map."""
    from xxhash import xxh64_intdigest

    ship(docs.sparkSession)

    def rows(batches):
        worker_cache("shingles")
        for batch in batches:
            texts = texts_of(batch.column(1))
            for a, b in groups_of(texts, s.chars):
                sets, words = shingle_sets(texts[a:b], s), word_sets(texts[a:b], s)
                item = np.array([xxh64_intdigest(x.tobytes(), s.seed) for x in sets], np.uint64).view(np.int64)
                prints = np.stack([majority(words, m + 1) for m in range(s.prints)], axis=1).view(np.int64)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(b - a + 1) * s.prints, pa.int32()), pa.array(prints.ravel()))
                size = pa.array(np.array([len(x) for x in sets], np.int32))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), batch.column(2).slice(a, b - a), pa.array(item), size, pa.array(majority(sets, 0).view(np.int64)), lists],
                                                 names=[x.split()[0] for x in SKETCH.split(", ")])

    columns = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), row_key(docs))
    return columns.mapInArrow(rows, SKETCH)


def _like_size(x: np.ndarray, y: np.ndarray, s: Settings) -> np.ndarray:
    up, down = s.likeness
    return down * np.minimum(x, y) >= up * np.maximum(x, y)


def shard_candidates(shard: np.ndarray, value: np.ndarray, item: np.ndarray, whole: np.ndarray, n: np.ndarray, s: Settings) -> np.ndarray:
    """Pairs of items whose closure is that of the candidates of all shards, the points of a dense shard being one group."""
    by = np.lexsort((item, value, shard))
    shard, value, item, whole, n = (x[by] for x in (shard, value, item, whole, n))
    known, at = np.unique(item, return_inverse=True)
    label = np.arange(len(known))
    new = np.concatenate(([True], (shard[1:] != shard[:-1]) | (value[1:] != value[:-1])))
    first = np.flatnonzero(new)
    many = np.diff(np.concatenate((first, [len(shard)])))
    forest = Forest(shard[first], value[first])
    tree_first = np.flatnonzero(np.concatenate(([True], forest.tree[1:] != forest.tree[:-1])))
    tree_size = np.diff(np.concatenate((tree_first, [len(first)])))
    # A shard's neighbours are estimated from at most 32 of its values; both ways below are exact.
    asked = np.concatenate([np.unique(np.linspace(a, a + k - 1, min(k, 32)).astype(np.int64)) for a, k in zip(tree_first, tree_size)])
    seen = np.zeros(len(first), np.int64)
    for q, p in forest.search(asked, s.search.radius):
        np.add.at(seen, q, many[p])
    weight = many[asked]
    of = forest.tree[asked]
    dense = np.bincount(of, weight * seen[asked], len(tree_first)) > s.dense * np.bincount(of, weight, len(tree_first))
    # Points of one value are neighbours too, also where none of these values was among those asked.
    dense |= np.bincount(forest.tree, many.astype(float) ** 2, len(tree_first)) > s.dense * np.bincount(forest.tree, many, len(tree_first))
    for q, p in forest.search(np.flatnonzero(~dense[forest.tree]), s.search.radius):
        q, p = q[p <= q], p[p <= q]
        times = many[q] * many[p]
        for a, b in groups_of_sizes(times, 2_000_000):
            left = np.repeat(np.arange(a, b), times[a:b])
            step = np.arange(len(left)) - np.repeat(np.cumsum(times[a:b]) - times[a:b], times[a:b])
            x, y = first[q[left]] + step // many[p[left]], first[p[left]] + step % many[p[left]]
            ok = (np.bitwise_count(whole[x] ^ whole[y]) <= s.wide) & _like_size(n[x], n[y], s)
            label = union(label, at[x[ok]], at[y[ok]])
    tree = np.repeat(forest.tree, many)
    points = np.flatnonzero(dense[tree])
    label = union(label, at[points], at[first[tree_first[tree[points]]]])
    linked = label != np.arange(len(known))
    return np.stack((known[label[linked]], known[linked]))


def candidates(items: DataFrame, n_items: int, s: Settings) -> DataFrame:
    """(a, b): links whose components hold every candidate pair."""
    ship(items.sparkSession)

    def found(batches):
        held = [[c.to_numpy(zero_copy_only=False) for c in b.columns] for b in batches if b.num_rows]
        if held:
            shard, value, item, whole, n = (np.concatenate(x) for x in zip(*held))
            yield pa.RecordBatch.from_arrays([*map(pa.array, shard_candidates(shard, value.view(np.uint64), item, whole.view(np.uint64), n, s))], names=["a", "b"])

    keyed = items.select(F.posexplode("prints").alias("print", "fp"), "item", "whole", "n")
    return sharded(keyed, n_items, s.search, ("print",)).select("shard", "fp", "item", "whole", "n").mapInArrow(found, "a long, b long").distinct()


def group_links(item: np.ndarray, sets: list[np.ndarray], part: np.ndarray, asked: np.ndarray, s: Settings) -> tuple[np.ndarray, np.ndarray]:
    """Links whose closure, with that of ``part``, is that of the alike pairs with an ``asked`` item. Each item that is asked
    counts what it shares with all others, by the list of items of each of its shingles; where all are, those
    that have come to be in the largest part needn't."""
    size = np.array([len(x) for x in sets], np.int64)
    _, token = np.unique(np.concatenate(sets), return_inverse=True)
    start, end = runs(size)
    owners = np.repeat(np.arange(len(sets)), size)[np.argsort(token, kind="stable")]
    listed = np.bincount(token)
    first = runs(listed)[0]
    _, one, part = np.unique(part, return_index=True, return_inverse=True)
    label = one[part]
    up, down = s.likeness
    left, every = asked.copy(), bool(asked.all())
    a, b = [], []

    def outside() -> np.ndarray:
        held = np.bincount(label, minlength=len(label))
        return np.flatnonzero(left & (label != held.argmax())) if every or held.max() == len(label) else np.flatnonzero(left)

    while len(todo := outside()[:32]):
        for x in todo.tolist():
            left[x] = False
            with_x = owners[expand(token[start[x] : end[x]], first, listed)]
            if 4 * len(with_x) < len(sets):
                shares, shared = np.unique(with_x, return_counts=True)
            else:
                shared = np.bincount(with_x, minlength=len(sets))
                shares = np.flatnonzero(shared)
                shared = shared[shares]
            near = shares[(shared * (up + down) >= up * (size[shares] + size[x])) & (label[shares] != label[x])]
            if len(near):
                label = union(label, np.full(len(near), x), near)
                a.append(np.full(len(near), item[x]))
                b.append(item[near])
                break
    return (np.concatenate(a), np.concatenate(b)) if a else (item[:0], item[:0])


GROUP = ("group", "i", "j")


def checked(rows: DataFrame, tasks: int, s: Settings) -> DataFrame:
    """Links (a, b) between the items of each group of rows (GROUP, item, part, asked, text), as by ``group_links``. A task holds one
    group at a time; texts move, not sets."""
    ship(rows.sparkSession)

    def found(held):
        item, part, asked, texts = (sum(x, []) for x in zip(*held))
        item, asked = np.array(item, np.int64), np.array(asked, bool)
        by = np.lexsort((~asked, item))
        by = by[np.concatenate(([True], item[by][1:] != item[by][:-1]))]
        a, b = group_links(item[by], shingle_sets([texts[i] for i in by], s), np.array(part, np.int64)[by], asked[by], s) if len(by) > 1 else (item[:0], item[:0])
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], names=["a", "b"])

    def links_of(batches):
        worker_cache("shingles")
        now, held = None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.stack([batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in range(3)], axis=1)
            cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1).tolist(), batch.num_rows]
            for x, y in zip(cuts, cuts[1:]):
                if held and tuple(keys[x]) != now:
                    yield found(held)
                    held = []
                now = tuple(keys[x])
                cut = batch.slice(x, y - x)
                held.append([cut.column(3).to_pylist(), cut.column(4).to_pylist(), cut.column(5).to_pylist(), texts_of(cut.column(6))])
        if held:
            yield found(held)

    dealt = rows.select(*GROUP, "item", "part", "asked", "text").repartition(tasks, *GROUP).sortWithinPartitions(*GROUP)
    return dealt.mapInArrow(links_of, "a long, b long").distinct()


PARTS = 16


def heavy_tokens(texts: DataFrame, total: int, s: Settings) -> tuple[np.ndarray, np.ndarray]:
    """Ranges of shingles by their first hash, ascending, and how many shingles of all the items' sets are in each. ``total`` only
    decides how many ranges there are.

    Every text is counted. A task returns its counts in ``PARTS`` compressed pieces, which are added up by piece; the driver gets
    one number a range."""
    ship(texts.sparkSession)
    bits = max(4, min(s.ranges, int(total).bit_length()))
    size = (1 << bits) // PARTS

    def counted(batches):
        worker_cache("shingles")
        held = np.zeros(1 << bits, np.int64)
        for batch in batches:
            every = texts_of(batch.column(0))
            for a, b in groups_of(every, s.chars):
                held += np.bincount((np.concatenate(shingle_sets(every[a:b], s)) >> np.uint64(64 - bits)).astype(np.int64), minlength=len(held))
        pieces = [zlib.compress(held[i * size : (i + 1) * size].tobytes(), 1) for i in range(PARTS)] if held.any() else []
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(pieces), dtype=np.int32)), pa.array(pieces, pa.binary())], names=["piece", "many"])

    def added(batches):
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for piece, many in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                held[piece] = held.get(piece, 0) + np.frombuffer(zlib.decompress(many), np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([zlib.compress(x.tobytes(), 1) for x in held.values()], pa.binary())], names=["piece", "many"])

    pieces = texts.select("text").mapInArrow(counted, "piece int, many binary").repartition(PARTS, "piece")
    many = np.zeros(1 << bits, np.int64)
    for piece, held in pieces.mapInArrow(added, "piece int, many binary").collect():
        many[piece * size : (piece + 1) * size] = np.frombuffer(zlib.decompress(held), np.int64)
    return ranges_of(bits), many


def ranges_of(bits: int) -> np.ndarray:
    return np.arange(1 << bits, dtype=np.uint64) << np.uint64(64 - bits)


def prefix_of(x: np.ndarray, heavy: tuple[np.ndarray, np.ndarray], s: Settings) -> np.ndarray:
    """The first shingles of a set in one order of all: by how many are in their range, then by hash. Two sets that are
    alike share one of these whatever the order, as at most ``len(x) - ceil(likeness * len(x))`` of a set's members are missing
    from the other."""
    first, many = heavy
    up, down = s.likeness
    k = min(len(x), len(x) - -(-up * len(x) // down) + 1)
    if not len(first):
        return x[:k]
    times = many[np.maximum(np.searchsorted(first, x, "right") - 1, 0)]
    return x[np.lexsort((x, times))[:k]]


def token_links(token: np.ndarray, item: np.ndarray, n: np.ndarray, prints: np.ndarray, s: Settings) -> np.ndarray:
    """Pairs of items whose closure is that of all that share a token, are of like size and near in the bits of ``prints`` (a row an
    item). Items of a token that more than ``crowd`` share are all linked; a token whose items are linked already is passed over."""
    by = np.lexsort((item, token))
    token, item, n, prints = token[by], item[by], n[by], prints[by]
    known, at = np.unique(item, return_inverse=True)
    label = np.arange(len(known))
    first = np.flatnonzero(np.concatenate(([True], token[1:] != token[:-1])))
    many = np.diff(np.concatenate((first, [len(token)])))
    for a, k in zip(first[many > s.crowd], many[many > s.crowd]):
        label = union(label, at[a : a + k], np.full(k, at[a]))
    pick = (many > 1) & (many <= s.crowd)
    first, many = first[pick], many[pick]
    for a, b in groups_of_sizes(many * many, 2_000_000):
        of = label[at[expand(np.arange(a, b), first, many)]]
        starts = runs(many[a:b])[0]
        apart = a + np.flatnonzero(np.minimum.reduceat(of, starts) != np.maximum.reduceat(of, starts))
        held, begin = many[apart], first[apart]
        times = held * held
        step = np.arange(int(times.sum())) - np.repeat(np.cumsum(times) - times, times)
        wide, begin = np.repeat(held, times), np.repeat(begin, times)
        x, y = begin + step // wide, begin + step % wide
        x, y = x[x < y], y[x < y]
        ok = (label[at[x]] != label[at[y]]) & _like_size(n[x], n[y], s)
        x, y = x[ok], y[ok]
        ok = np.bitwise_count(prints[x] ^ prints[y]).sum(axis=1, dtype=np.int64) <= s.far
        label = union(label, at[x[ok]], at[y[ok]])
    linked = label != np.arange(len(known))
    return np.stack((known[label[linked]], known[linked]))


def prefix_links(texts: DataFrame, many: bytes, total: int, s: Settings) -> DataFrame:
    """Links (a, b) whose components hold every alike pair of (item, text) rows with ``total`` shingles. ``many`` are the numbers of
    ``heavy_tokens``, compressed, as every task gets them."""
    seeds = (101, 102, 103, 104)
    names = ["token", "item", "n", *[f"print{i}" for i in seeds]]

    def rows(batches):
        worker_cache("shingles")
        held = np.frombuffer(zlib.decompress(many), np.int64)
        heavy = ranges_of(len(held).bit_length() - 1), held
        for batch in batches:
            every = texts_of(batch.column(1))
            for a, b in groups_of(every, s.chars):
                sets = shingle_sets(every[a:b], s)
                kept = [prefix_of(x, heavy, s) for x in sets]
                times = np.array([len(x) for x in kept], np.int64)
                of = [batch.column(0).to_numpy()[a:b], np.array([len(x) for x in sets], np.int32), *[majority(sets, i).view(np.int64) for i in seeds]]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(kept).view(np.int64)), *[pa.array(np.repeat(x, times)) for x in of]], names=names)

    def found(batches):
        held = [[c.to_numpy() for c in b.columns] for b in batches if b.num_rows]
        if held:
            token, item, n, *prints = (np.concatenate(x) for x in zip(*held))
            held.clear()
            yield pa.RecordBatch.from_arrays([*map(pa.array, token_links(token, item, n, np.stack(prints, axis=1).view(np.uint64), s))], names=["a", "b"])

    ship(texts.sparkSession)
    tasks = max(int(texts.sparkSession.conf.get("spark.sql.shuffle.partitions")), total // 4_000_000)
    schema = ", ".join(f"{name} {'int' if name == 'n' else 'long'}" for name in names)
    dealt = texts.select("item", "text").mapInArrow(rows, schema).repartition(tasks, "token")
    return dealt.mapInArrow(found, "a long, b long").distinct()


def components_of(links: DataFrame, s: Settings) -> DataFrame:
    """(item, component) of links (a, b)."""
    return partition_aware(canonical_edges(links, "a", "b"), filtering=True, tau=s.local_edges).labels.withColumnRenamed("node", "item")


def links(docs: DataFrame, prints: DataFrame, s: Settings = Settings()) -> DataFrame:
    """Links (a, b) between items whose closure is that of all candidate pairs that are alike."""
    items = prints.groupBy("item").agg(F.min(F.struct("doc_id", "row")).alias("of"), *[F.first(c).alias(c) for c in ("n", "whole", "prints")])
    items = materialize(items, "items")
    clusters = components_of(materialize(candidates(items, items.count(), s), "candidates"), s).withColumnRenamed("component", "group")
    named = items.select("item", F.col("of.doc_id").alias("_id"), F.col("of.row").alias("_row"), F.greatest("n", F.lit(1)).cast("long").alias("n"))
    named = materialize(named.join(clusters, "item"), "named")
    texts = docs.select(F.col("doc_id").cast("long").alias("_id"), row_key(docs).alias("_row"), F.col("text").cast("string").alias("text"))
    texts = join_bounded(texts, named.select("_id", "_row", "item"), ["_id", "_row"], "inner", named.count())
    texts = materialize(texts.select("item", "text").dropDuplicates(["item"]), "texts")
    return group_all(named.select("item", "group", "n"), texts, s)


def group_all(clusters: DataFrame, texts: DataFrame, s: Settings) -> DataFrame:
    """Links (a, b) whose closure is that of the alike pairs within each of the clusters (item, group, n)."""
    parts = int(texts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    n_items = clusters.count()

    def sized(groups: DataFrame) -> DataFrame:
        return groups.groupBy("group").agg(F.sum("n").alias("_n"), F.count("*").alias("_items"))

    large = materialize(sized(clusters).filter(F.col("_n") > s.cell), "large")
    n_large, n_inside, total = large.agg(F.count("*"), *[F.coalesce(F.sum(c), F.lit(0)) for c in ("_items", "_n")]).first()
    groups = clusters
    if n_large:
        inside = materialize(join_bounded(clusters, large, ["group"], "left_semi", n_large).select("item", "n"), "inside")
        many = zlib.compress(heavy_tokens(texts, total, s)[1].tobytes(), 1)  # of small clusters too: the order may be any, and this needs no join
        cut = components_of(materialize(prefix_links(join_bounded(texts, inside.select("item"), ["item"], "left_semi", n_inside), many, total, s), "prefix-links"), s)
        cut = inside.join(cut.withColumnRenamed("component", "group"), "item").select("item", "group", "n")
        groups = materialize(join_bounded(clusters, large, ["group"], "left_anti", n_large).unionByName(cut), "groups")
    large = sized(groups).filter(F.col("_n") > s.cell)
    large = materialize(large.withColumn("k", F.ceil(F.col("_n") / s.cell).cast("int")), "pieces")
    n_large, pieces = large.agg(F.count("*"), F.coalesce(F.sum("k"), F.lit(0))).first()
    dealt = join_bounded(groups, large, ["group"], "left", n_large).withColumn("k", F.coalesce("k", F.lit(1)))
    hub = (F.col("k") > 1) & (F.pmod(F.xxhash64("item", F.lit(11)), F.ceil(F.col("_items") / s.hubs)) == 0)
    own = F.array(F.pmod(F.xxhash64("item"), F.col("k")).cast("int"))
    dealt = dealt.withColumn("i", F.explode(F.when(hub, F.sequence(F.lit(0), F.col("k") - 1)).otherwise(own)))
    dealt = dealt.select("group", "i", F.lit(0).alias("j"), "item", F.col("item").alias("part"), F.lit(True).alias("asked"))
    dealt = join_bounded(texts, dealt, ["item"], "inner", n_items + 2 * s.hubs * pieces)
    first = materialize(checked(dealt, max(parts, min(pieces, 10_000)), s), "alike")
    if not n_large:
        return first
    # What is outside the largest part of a group in pieces, against every item of the group.
    known = join_bounded(groups, large.select("group"), ["group"], "inner", n_large).join(components_of(first, s), "item", "left")
    known = materialize(known.select("item", "group", "n", F.coalesce("component", "item").alias("part")), "known")
    held = known.groupBy("group", "part").agg(F.sum("n").alias("_n"))
    held = held.groupBy("group").agg(F.max(F.struct("_n", "part")).alias("most"), F.sum("_n").alias("_n")).withColumn("_m", F.col("_n") - F.col("most._n")).filter("_m > 0")
    cells = held.select("group", F.col("most.part").alias("most"), F.ceil(F.col("_m") / s.cell).cast("int").alias("of_asked"), F.ceil(F.col("_n") / s.cell).cast("int").alias("of_all"))
    cells = materialize(cells, "cells")
    n_open, n_cells, most = cells.agg(F.count("*"), *[F.coalesce(x, F.lit(0)) for x in (F.sum(F.col("of_asked") * F.col("of_all")), F.max(F.col("of_asked") + F.col("of_all")))]).first()
    if not n_open:
        return first
    known = join_bounded(known, cells, ["group"], "inner", n_open)
    every = lambda k: F.explode(F.sequence(F.lit(0), F.col(k) - 1))
    one_of = lambda k: F.pmod(F.xxhash64("item"), F.col(k)).cast("int")
    asked = known.filter("part <> most").withColumn("i", one_of("of_asked")).withColumn("j", every("of_all")).withColumn("asked", F.lit(True))
    others = known.withColumn("j", one_of("of_all")).withColumn("i", every("of_asked")).withColumn("asked", F.lit(False))
    dealt = asked.unionByName(others).select(*GROUP, "item", "part", "asked")
    return first.unionByName(materialize(checked(join_bounded(texts, dealt, ["item"], "inner", n_items * most), max(parts, min(n_cells, 10_000)), s), "alike"))


def one_of_each(docs: DataFrame, s: Settings = Settings()) -> DataFrame:
    """One document of each component, with the columns of ``docs``: that of least id, null ids last, and of
    least row hash where ids are equal."""
    prints = materialize(sketches(docs, s), "sketches")
    named = components_of(materialize(links(docs, prints, s), "links"), s)
    rooted = prints.select("doc_id", "row", "item").join(named, "item", "left")
    return least_rows(docs, rooted.select("doc_id", "row", F.coalesce("component", "item").alias("root")))
