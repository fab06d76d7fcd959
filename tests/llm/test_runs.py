"""What the language model counts and looks up its runs with: sorted values, numbered tokens, shards."""
import re
from collections import Counter

import numpy as np
import pytest
from xxhash import xxh64_intdigest

from starweave.llm import kneser_ney


def test_scoring_sorts_values_not_positions(spark, sf_dir, tmp_path, monkeypatch):
    """Sorting the positions of 64-bit keys took most of the time; only 16-bit ones are sorted so, and keys that clash."""
    texts = spark.read.parquet(f"{sf_dir}/documents.parquet").select("text")
    model = kneser_ney.train(texts, str(tmp_path / "m"), kneser_ney.Settings(order=3))
    plain, moved = {name: getattr(np, name) for name in ("argsort", "unique", "lexsort")}, []

    def watched(name):
        def sort(x, *args, **kwargs):
            if np.asarray(x).dtype.itemsize > 2:
                moved.append(np.size(x))
            return plain[name](x, *args, **kwargs)

        return sort

    for name in plain:
        monkeypatch.setattr(np, name, watched(name))
    tokens, *_ = kneser_ney.score_texts([r[0] or "" for r in texts.collect()], model, 0.1)
    assert tokens.sum() > 50_000 and sum(moved) < tokens.sum() / 100


def test_order_of_keys():
    rng = np.random.default_rng(3)
    few = rng.integers(0, 1 << 64, 50, np.uint64)
    for n in (0, 1, 2, 3, 1000, 70_000):
        near = (rng.integers(0, 5, n).astype(np.uint64) << np.uint64(61)) + rng.integers(0, 9, n).astype(np.uint64)  # alike but for the last bits
        for keys in (rng.integers(0, 1 << 64, n, np.uint64), few[rng.integers(0, 50, n)], near, rng.integers(0, 7, n), np.zeros(n, np.uint64), np.full(n, (1 << 64) - 1, np.uint64)):
            want = np.argsort(keys, kind="stable")
            by, ordered = kneser_ney.order_of(keys)
            assert by.tolist() == want.tolist() and ordered.tolist() == keys[want].tolist()
            kinds, first, number = kneser_ney.numbered(keys)
            assert kinds.tolist() == sorted(set(keys.tolist())) and (kinds[number] == keys).all() and (keys[first] == kinds).all()


def test_coded_tokens():
    odd = ["", " ", "\n", "a", " A b\t\x0b c\x1cd\x85 É é　x ", "\ud800 q \ud800", "".join(map(chr, range(300))), "w " * 9, "a\x00 \x00"]
    rng = np.random.default_rng(4)
    odd += ["".join(map(chr, rng.choice([*range(128), 0xC0, 0x130, 0x2028, 0x1F600], 200))) for _ in range(200)]
    odd += ["long " * 500_000, "b"]
    for texts in (odd, odd[:1], ["", ""], []):
        types, token, counts = kneser_ney.coded(texts)
        hashed = lambda w: xxh64_intdigest(w.encode("utf-8", "surrogatepass")) & ((1 << 48) - 1)
        words = [[*re.findall(r"[^\x20\x09-\x0D]+", t.translate({c: c + 32 for c in range(65, 91)})), "\n"] for t in texts]
        assert types[token].tolist() == [hashed(w) for t in words for w in t]
        assert counts.tolist() == [len(t) for t in words] and types.tolist() == sorted({hashed(w) for t in words for w in t})
    assert (kneser_ney.END, kneser_ney.START) == (hashed("\n"), hashed("\n\n"))


@pytest.mark.parametrize("k", [1, 2, 3, 5])
def test_counted_and_packed_runs(k):
    rng = np.random.default_rng(k)
    for kinds, n in ((1, 1), (3, 500), (40, 20_000), (1 << 22, 3000)):  # the last doesn't fit one number of 64 bits from k = 3 on
        index = [rng.integers(0, kinds, n) % (kinds if i % 2 else max(1, kinds // 2)) for i in range(k)]
        index = [np.concatenate((x, x[: n // 2])) for x in index]
        got, times = kneser_ney.counted_runs(index, kinds)
        want = Counter(zip(*(x.tolist() for x in index)))
        assert dict(zip(zip(*(x.tolist() for x in got)), times.tolist(), strict=True)) == want and len(times) == len(want)
        types = np.sort(rng.choice(1 << 48, kinds, replace=False) if kinds < 100 else np.arange(kinds) * 7).astype(np.uint64)
        for some in (slice(None), slice(0, None, 3)):
            tokens, back = kneser_ney.unpack_runs([kneser_ney.pack_numbered(types, [x[some] for x in got], times[some])], k)
            assert all((t == types[x[some]]).all() for t, x in zip(tokens, got)) and (back == times[some]).all()
            assert k == 1 or kneser_ney.pack_runs(tokens, back) == kneser_ney.pack_numbered(types, [x[some] for x in got], times[some])


def test_shards_beyond_16_bits():
    rng = np.random.default_rng(5)
    for shards in (1, 16, 1 << 16, (1 << 16) + 5):
        shard = rng.integers(0, shards, 500)
        found = list(kneser_ney.by_shard(shard, shards))
        assert [b for b, _ in found] == sorted(set(shard.tolist()))
        assert all(at.tolist() == np.flatnonzero(shard == b).tolist() for b, at in found)
    assert not list(kneser_ney.by_shard(np.zeros(0, np.int64), 4))
