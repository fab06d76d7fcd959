"""The pipeline's near-duplicates: likeness of 5-word shingles, against all pairs."""
import random
from itertools import combinations

import corpus_pipeline
import numpy as np
import pytest
from test_llm import SPACE, lower, odd_rows

from starweave.llm import bktree, shingles, simhash


def brute_kept(rows):
    """Least id of each component of all pairs with a 5-word likeness of 0.8 or more."""
    sets = {}
    for i, text in rows:
        w = SPACE.findall(lower(text or ""))
        sets[i] = frozenset(tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4)))
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in combinations(sorted(sets), 2):
        if len(sets[a] & sets[b]) * 5 >= 4 * len(sets[a] | sets[b]):
            x, y = sorted((find(a), find(b)))
            root[y] = x
    return sorted({find(i) for i in sets})


def near_copies():
    rng = random.Random(3)
    rows = []
    for base in range(12):
        words = [f"w{rng.randrange(5000)}" for _ in range(150)]
        for changed in (0, 1, 2, 3, 4, 6, 9):
            copy = list(words)
            for at in rng.sample(range(150), changed):
                copy[at] = f"x{rng.randrange(10**6)}"
            rows.append((len(rows), " ".join(copy), "en", "web", 0))
    hub = [f"h{i}" for i in range(200)]
    for i in range(60):  # a chain of near copies whose ends aren't alike
        hub[i * 3] = f"c{i}"
        rows.append((len(rows), " ".join(hub), "en", "web", 0))
    rows += [(len(rows) + i, t, "en", "web", 0) for i, t in enumerate(("a b", "A  b", "", None, "a b c d e f"))]
    return rows


COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


def test_near_copies_against_all_pairs(spark, sf_dir):
    for df in (spark.createDataFrame(near_copies(), COLUMNS), spark.read.parquet(f"{sf_dir}/documents.parquet")):
        want = brute_kept([(r["doc_id"], r["text"]) for r in df.collect()])
        assert sorted(r["doc_id"] for r in corpus_pipeline.near_dedup(spark, df, sf_dir).collect()) == want


@pytest.mark.parametrize("options", [{"dense": 0, "hubs": 1, "cell": 1000}, {"dense": 0, "hubs": 3}, {"search": simhash.Settings(shard_rows=10)}])
def test_dense_and_large_shards_lose_nothing(spark, options):
    """Every shard taken for a dense one, with links to one point only and cells of a few documents; shards cut in pieces."""
    rows = near_copies()
    got = shingles.one_of_each(spark.createDataFrame(rows, COLUMNS), shingles.Settings(**options))
    assert sorted(r["doc_id"] for r in got.collect()) == brute_kept([r[:2] for r in rows])


def test_odd_rows_repeats_and_empty_tables(spark):
    docs = spark.createDataFrame(odd_rows(), "lang string, doc_id long, text string, source string, n_chars long, score double, size long, h long, h2 long")
    kept = shingles.one_of_each(docs)
    assert kept.columns == docs.columns
    rows = kept.collect()
    assert len(rows) == len({tuple(r) for r in rows}) and {tuple(r) for r in rows} <= set(odd_rows())
    assert sorted(r["doc_id"] for r in rows) == brute_kept([(r[1], r[2]) for r in odd_rows() if r[1] is not None])
    assert shingles.one_of_each(docs.limit(0)).count() == 0


def test_search_of_dense_trees_is_bounded():
    """Three shards of thousands of points that are all within the radius: no level holds more than the frontier."""
    rng = np.random.default_rng(1)
    value = np.unique(sum(np.uint64(1) << rng.integers(0, 64, 4000, np.uint64) for _ in range(2)).astype(np.uint64))
    shard = np.repeat(np.arange(3), len(value))
    forest = bktree.Forest(shard, np.tile(value, 3))
    found = 0
    for q, p in forest.search(np.arange(len(shard)), 4):
        assert len(q) <= 2 * bktree.FRONTIER
        found += len(q)
    assert found == 3 * int((np.bitwise_count(value[:, None] ^ value[None]) <= 4).sum())


def shuffled(spark):
    """Bytes of shuffles that the session has written."""
    known = spark.sparkContext._jsc.sc().statusStore().executorList(True)
    return sum(known.apply(i).totalShuffleWrite() for i in range(known.size()))


def test_texts_of_the_same_words_move_a_bounded_number_of_times(spark):
    """400 texts of the same 300 words in other orders, one cluster of 12 cells, and among them three families of near copies."""
    rng = random.Random(5)
    words = [f"{rng.randrange(10**5)}" for _ in range(300)]
    texts = [" ".join(rng.sample(words, 300)) for _ in range(400)]
    for i in range(3):
        for at in range(20):
            one = texts[i].split()
            one[10 * at] = f"x{at}"
            texts.append(" ".join(one))
    docs = spark.createDataFrame([(i, t, "en", "web", 0) for i, t in enumerate(texts)], COLUMNS)
    before = shuffled(spark)
    got = sorted(r["doc_id"] for r in shingles.one_of_each(docs, shingles.Settings(dense=0, cell=10_000)).collect())
    moved = shuffled(spark) - before
    assert got == list(range(400))
    assert moved < 8 * sum(map(len, texts))


def test_one_fingerprint_among_many_others():
    """A shard of 3000 scattered fingerprints, one of which 2500 items have: they are one group, not three million pairs."""
    rng = np.random.default_rng(2)
    value = np.concatenate((rng.integers(0, 2**63, 3000).astype(np.uint64), np.full(2500, 2**62, np.uint64)))
    item = np.arange(len(value))
    links = shingles.shard_candidates(np.zeros(len(value), np.int64), value, item, value, np.full(len(value), 100), shingles.Settings())
    assert sum(map(np.size, links)) < 2 * len(value) and set(item[3000:]) <= set(np.unique(links))


def test_large_groups_are_as_all_pairs():
    """Links of groups against all pairs: every item asked, and those outside a part against all."""
    rng = random.Random(9)
    texts = [t for _, t, *_ in near_copies()[:84]]
    rng.shuffle(texts)
    s = shingles.Settings()
    sets = shingles.shingle_sets(texts, s)
    pairs = [(a, b) for a, b in combinations(range(84), 2) if 5 * len(np.intersect1d(sets[a], sets[b])) >= 4 * len(np.union1d(sets[a], sets[b]))]
    ids = np.arange(84)
    component = lambda links, part: shingles.union(part.copy(), *np.array(links, np.int64).reshape(-1, 2).T)
    got = shingles.group_links(ids, sets, ids, np.ones(84, bool), s)
    assert np.array_equal(component(list(zip(*got)), ids), component(pairs, ids))
    asked = ids >= 30
    part = component([p for p in pairs if p[1] < 30], ids)
    got = shingles.group_links(ids, sets, part, asked, s)
    assert np.array_equal(component(list(zip(*got)), part), component(pairs, ids))
    prefixes = [set(shingles.prefix_of(x, (np.unique(np.concatenate(sets[:9])), np.arange(len(np.unique(np.concatenate(sets[:9]))))), s).tolist()) for x in sets]
    assert pairs and all(prefixes[a] & prefixes[b] for a, b in pairs)


def test_prefixes_of_alike_sets_meet_whatever_differs():
    """Two sets of 400 that differ in nothing but their 32 least hashes: the cut of a large cluster must not lose the pair."""
    s = shingles.Settings()
    none = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    x, y = np.arange(1000, 1400, dtype=np.uint64), np.concatenate((np.arange(32), np.arange(1032, 1400))).astype(np.uint64)
    assert 5 * len(np.intersect1d(x, y)) >= 4 * len(np.union1d(x, y))
    for heavy in (none, (np.array([0, 1032], np.uint64), np.array([1, 2]))):
        assert len(np.intersect1d(shingles.prefix_of(x, heavy, s), shingles.prefix_of(y, heavy, s)))


def test_shingles_are_counted_over_all_texts(spark):
    """Also those that one text has, and all that two million would be a sample of."""
    texts = [t for _, t, *_ in near_copies()]
    s = shingles.Settings()
    sets = shingles.shingle_sets([t or "" for t in texts], s)
    first, many = shingles.heavy_tokens(spark.createDataFrame(list(enumerate(texts)), "item long, text string").repartition(5), 2_000_000, s)
    assert many.sum() == sum(map(len, sets))
    every = np.concatenate(sets)
    assert np.array_equal(many, np.bincount(np.searchsorted(first, every, "right") - 1, minlength=len(first)))


def test_tokens_link_what_is_alike_and_little_else():
    """Families of near copies with many shared tokens, one common token, against all pairs."""
    rng = random.Random(4)
    s = shingles.Settings(crowd=100)
    sets = []
    for _ in range(60):
        words = [rng.getrandbits(64) for _ in range(rng.choice((4, 5, 30, 400)))]
        sets += [np.unique(np.array([w if rng.random() > 0.02 else rng.getrandbits(64) for w in words], np.uint64)) for _ in range(12)]
    prints = np.stack([shingles.majority(sets, i) for i in (101, 102, 103, 104)], axis=1)
    none = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    kept = [shingles.prefix_of(x, none, s) for x in sets]
    times = [len(x) for x in kept]
    of = np.repeat(np.arange(len(sets)), times)
    got = shingles.token_links(np.concatenate(kept), of, np.array([len(x) for x in sets])[of], prints[of], s)
    label = shingles.union(np.arange(len(sets)), *got)
    assert all(label[a] == label[b] for a, b in combinations(range(len(sets)), 2) if 5 * len(np.intersect1d(sets[a], sets[b])) >= 4 * len(np.union1d(sets[a], sets[b])))
    assert all(a // 12 == b // 12 for a, b in got.T.tolist())
