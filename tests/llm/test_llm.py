"""The text operators against brute force, and on nulls, empty and long texts, ties, repeats, empty tables, odd columns."""
import hashlib
import os
import random
import re
import zlib
from collections import Counter, defaultdict
from math import log10

import numpy as np
import pytest
import xxhash
from conftest import rows_of, sql_rows

from starweave.llm import bktree, kneser_ney, licenses, mixing, packing, quality_classifier, quality_rules, quotations, registry, simhash, spotsigs, subwords, toxicity
from starweave.operators.local_cc import union

SPACE = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "lang string, doc_id long, text string, source string, n_chars long, score double, size long, h long, h2 long"
LONG = " ".join(f"wörd{i % 997} the {i % 31}" for i in range(30_000))


def lower(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)


def odd_rows():
    r = random.Random(3)
    words = ["the", "of", "Alpha", "béta", "gamma,", "delta.", "and", "x1", "ß", "idiot"]
    texts = [" ".join(r.choice(words) for _ in range(r.randrange(0, 60))) for _ in range(24)]
    texts += [None, "", "   \n\t ", "one", LONG, texts[0], texts[0], "# $ % & * | < >" * 5, "under the MIT License. Apache-License, version 2.0 CC-BY-NC", "a b c d e f g h " * 8]
    rows = [("en", i, t, ("s", "t", None)[i % 3], 1, 0.5, 7, 8, 9) for i, t in enumerate(texts)]
    return rows + [rows[0], rows[0], ("en", None, texts[1], "s", 1, 0.5, 7, 8, 9)]


@pytest.fixture(scope="module")
def odd(spark):
    """Every awkward case at once: extra columns have names that the operators use themselves."""
    return spark.createDataFrame(odd_rows(), DOCS).repartition(3).cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(i, i % 2, (i + 1) % 2, "x") for i in range(30)] + [(None, 1, 0, "y"), (3, None, 0, "z")], "doc_id long, quality int, toxic int, text string")


def collected(df):
    return [r.asDict() for r in df.collect()]


# 1 license scan

def brute_license(text):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text or ""))
    places = [(i, label) for p, label in licenses.BASE_PHRASES.items() for i in range(len(words)) if words[i : i + len(p.split())] == p.split()]
    return len(words), len(places), min((i for i, _ in places), default=None), max((i for i, _ in places), default=None), ",".join(sorted({x for _, x in places}))


def test_license_base_against_brute_force(odd):
    texts = {r[1]: r[2] for r in odd_rows()}
    got = collected(licenses.license_scan(odd))
    assert len(got) == len(odd_rows())
    for r in got:
        if r["doc_id"] is not None:
            assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == brute_license(texts[r["doc_id"]])
            assert set(filter(None, r["base_labels"].split(","))) <= set(r["labels"].split(",")) and 0 <= r["score"] <= 1


def test_license_expressions():
    parse = licenses.parse_expression
    assert licenses.show(parse("MIT OR Apache-2.0 AND BSD-3-Clause")) == "(mit or (apache-2.0 and bsd-3-clause))"
    assert licenses.show(parse("(MIT OR GPL-2.0-only WITH Classpath-exception-2.0) AND ISC")) == "((mit or (gpl-2.0-only with classpath-exception-2.0)) and isc)"
    for bad in ("", "AND", "MIT OR", "(MIT", "MIT)", "OR MIT", "()", "MIT OR OR ISC"):
        assert parse(bad) is None
    allowed = licenses.PERMISSIVE
    assert licenses.allows(parse("MIT OR GPL-3.0"), allowed) and not licenses.allows(parse("MIT AND GPL-3.0"), allowed)
    machine = licenses.automaton()
    row = licenses.scan("// SPDX-License-Identifier: MIT OR GPL-3.0-or-later\ncode", machine)
    assert row[5] == "gpl-3.0,mit" and row[7] == "(mit or gpl-3.0-or-later)" and row[8] is True
    assert licenses.identifiers(parse("GPL-2.0-only WITH x")) == {"gpl-2.0"}
    for text, labels in (("see the LICENSE file", ""), ("MIT and see below", "mit"), ("(MIT OR Apache-2.0) AND", "apache-2,mit"), ("all of them", ""), ("MIT OR (ISC AND nothing", "mit"), ("GPL-2.0+ WITH luck", "gpl-2.0"),
                         ("LicenseRef-Own OR MIT */", "licenseref-own,mit"), ("GPL-2.0-only WITH Classpath-exception-2.0 AND MIT", "gpl-2.0,mit"), ("", ""), ("OR MIT", ""), ("((MIT))) OR ISC", "mit"), ("MIT " * 20_000, "mit")):
        assert licenses.scan(f"SPDX-License-Identifier: {text}", machine)[5] == labels
    places = licenses.scan("cc by nc cc by nc; CC-BY-NC", machine)
    assert places[1:4] == (3, 0, 6)


# 2 mixing

def brute_targets(sizes, weights=(3, 1, 2), share=1.5, limit=2.0):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: weights[i % 3] for i, s in enumerate(names)}
    target, free, left = {}, set(names), share * sum(sizes.values())
    while free:
        level = left / sum(weight[s] for s in free)
        over = {s for s in free if weight[s] * level > limit * sizes[s]}
        if not over:
            return target | {s: weight[s] * level for s in free}
        for s in over:
            target[s] = limit * sizes[s]
            left -= target[s]
        free -= over
    return target


def test_mix_targets_and_amounts(odd):
    got = collected(mixing.mix(odd))
    assert len(got) == len(odd_rows())
    sizes, taken = Counter(), Counter()
    for r in got:
        sizes[r["source"]] += r["size"]
        taken[r["source"]] += r["taken"]
        assert 0 <= r["taken"] <= 2 * r["size"]
    want = brute_targets(sizes)
    for r in got:
        assert r["source_size"] == sizes[r["source"]] and r["target"] == pytest.approx(want[r["source"]])
    most = Counter()
    for r in got:
        most[r["source"]] = max(most[r["source"]], r["size"])
    assert all(abs(taken[s] - want[s]) <= most[s] for s in sizes)
    assert rows_of(mixing.mix(odd)) == rows_of(mixing.mix(odd.repartition(5)))


def test_mix_is_nested(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    small, large = ({r["doc_id"] for r in collected(mixing.mix(docs, share=s).filter("taken > 0"))} for s in (0.3, 0.6))
    assert small < large


def test_mixed_documents_repeat_whole_rows(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    times = {r["doc_id"]: r["times"] for r in collected(mixing.mix(docs))}
    got = mixing.mixed_documents(docs)
    assert got.columns == docs.columns and Counter(r["doc_id"] for r in got.collect()) == Counter({k: n for k, n in times.items() if n})


# 3 quality rules

def brute_rules(text):
    t = text or ""
    words = SPACE.findall(t)
    lines = [x for x in t.split("\n") if x.strip(" \t\n\x0b\x0c\r")]
    windows = Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7))
    inside = {j for i in range(len(words) - 7) if windows[tuple(words[i : i + 8])] > 1 for j in range(i, i + 8)}
    failed = len(words) < 20 or 100 * len(inside) > 30 * len(words)
    return len(words), sum(map(len, words)), sum(t.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(inside), failed


def test_rules_against_brute_force(odd, spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for df, texts in ((odd, {r[1]: r[2] for r in odd_rows()}), (docs, {r["doc_id"]: r["text"] for r in docs.collect()})):
        for r in collected(quality_rules.quality_rules(df)):
            if r["doc_id"] is not None:
                assert tuple(r[c] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")) == brute_rules(texts[r["doc_id"]])
                assert not (r["base_failed"] and r["kept"]) and r["kept"] == (r["reasons"] is None)


def test_rules_top_grams_and_coverage():
    m = quality_rules.measure(["a b c a b c a b x", "q w e r t y"], quality_rules.Limits(dup=((2, 0.5), (5, 0.3), (10, 0.3))))
    assert m["top_2"][0] == pytest.approx(6 / 9) and m["top_2"][1] == 0
    assert m["dup_2"][0] == pytest.approx(8 / 9) and m["dup_5"][0] == pytest.approx(8 / 9)


def test_rules_tell_labelled_documents_apart(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    quality = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect()}
    got = [r for r in collected(quality_rules.quality_rules(docs)) if r["doc_id"] in quality and r["n_words"] >= 20]
    good, bad = ([r["kept"] for r in got if quality[r["doc_id"]] == q] for q in (1, 0))
    assert np.mean(good) > 0.95 and np.mean(bad) < 0.1


# 4, 6 classifiers

def auc(truth, score):
    order = np.argsort(np.argsort(score)) + 1
    pos = truth == 1
    return (order[pos].sum() - pos.sum() * (pos.sum() + 1) / 2) / (pos.sum() * (~pos).sum())


@pytest.mark.parametrize("module, label, least", [(quality_classifier, "quality", 0.97), (toxicity, "toxic", 0.85)])
def test_held_out_accuracy(spark, module, label, least):
    sf = "/root/testdata/sf0.01"
    score = {"quality": quality_classifier.quality_scores, "toxic": toxicity.toxicity_scores}[label]
    docs, known = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = score(docs, known).join(known, "doc_id").toPandas()
    assert (got.held_out == [zlib.crc32(str(i).encode()) % 5 == 0 for i in got.doc_id]).all()
    held = got[got.held_out]
    assert auc(held[label].to_numpy(), held.score.to_numpy()) >= least and got.score.between(0, 1).all()


def test_labels_of_fold_0_are_never_used(spark, sf_dir):
    docs, known = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    held = known.filter("pmod(crc32(cast(doc_id as string)), 5) = 0").select("doc_id", (1 - known["quality"]).alias("quality"), (1 - known["toxic"]).alias("toxic"))
    flipped = held.unionByName(known.filter("pmod(crc32(cast(doc_id as string)), 5) <> 0"))
    assert rows_of(quality_classifier.quality_scores(docs, known)) == rows_of(quality_classifier.quality_scores(docs, flipped))
    assert rows_of(toxicity.toxicity_scores(docs, known)) == rows_of(toxicity.toxicity_scores(docs, flipped))


@pytest.mark.parametrize("score", [quality_classifier.quality_scores, toxicity.toxicity_scores])
def test_classifiers_on_odd_rows(odd, none, labels, score):
    got = collected(score(odd, labels))
    assert len(got) == len(odd_rows()) and all(0 <= r["score"] <= 1 and r["predicted"] in (0, 1) and r["held_out"] is not None for r in got)
    assert len({r["score"] for r in got if r["doc_id"] == 0}) == 1
    assert score(none, labels).count() == 0
    assert all(r["score"] in (0.0, 0.5) for r in collected(score(odd, labels.filter("false"))))


def test_grams_and_scores_in_chunks():
    ids, size = subwords.grams(["ab", "é", ""], (3, 4), 1000)
    assert size.tolist() == [4, 4, 1] and len(ids) == 9
    s = quality_classifier.Settings(buckets=256)
    rng = np.random.default_rng(0)
    model = quality_classifier.Model(rng.normal(size=256 + subwords.ECHOES).astype(np.float32), 0.1)
    texts = ["a b a b", "", "x y z", LONG[:500]]
    one = np.concatenate([quality_classifier.score_texts([t], model, s) for t in texts])
    assert np.allclose(one, quality_classifier.score_texts(texts, model, s))


def plain_features(text, sizes, buckets):
    """Hashed n-grams of whole words and their counts, a byte at a time."""
    full = (1 << 64) - 1

    def mix(x):
        x = (x ^ (x >> 30)) * 0xBF58476D1CE4E5B9 & full
        x = (x ^ (x >> 27)) * 0x94D049BB133111EB & full
        return x ^ (x >> 31)

    def polynomial(raw):
        return sum(mix(b + 1) * pow(0x9E3779B97F4A7C15, i, 1 << 64) for i, b in enumerate(raw)) & full

    seen = Counter()
    for word in SPACE.findall(text):
        raw = f"<{word}>".encode()
        seen[mix(polynomial(raw)) % buckets] += 1
        for k in sizes:
            for i in range(len(raw) - k + 1):
                seen[mix(polynomial(raw[i : i + k]) + k & full) % buckets] += 1
    return seen


def test_features_against_plain_counts():
    for text in ("a béta gamma a", "x", "", "the the end the end"):
        ids, counts = subwords.document_features(text, (3, 4), 1 << 12, False)
        got = dict(zip(ids.tolist(), counts.tolist()))
        assert {k: n for k, n in got.items() if k < 1 << 12} == plain_features(text, (3, 4), 1 << 12)
    ids, counts = subwords.document_features("the the end the end the end the end", (3,), 64, False)
    heard = {k - 64: n for k, n in zip(ids.tolist(), counts.tolist()) if k >= 64}
    assert heard == {0: 1, 1: 5, 2: 3}  # a word again at once; pairs, and runs of four, seen before


def test_embedding_against_plain_descent():
    """Vectors, softmax and rate written out number by number."""
    s = quality_classifier.Settings(buckets=40, width=3, epochs=2)
    rng = np.random.default_rng(5)
    ids = [np.unique(rng.integers(0, 40, 6)) for _ in range(7)]
    counts, labels = [rng.integers(1, 4, len(i)) for i in ids], np.array([0, 1, 1, 0, 1, 0, 0])
    model = quality_classifier.train(labels, ids, counts, s)
    rng = np.random.default_rng(s.seed)
    vec = ((rng.random((40 + subwords.ECHOES, 3)) - 0.5) / 3).tolist()
    out, bias, done = [[0.0] * 3, [0.0] * 3], [0.0, 0.0], 0
    for _ in range(2):
        for i in rng.permutation(7):
            rate = 0.5 * (1 - done / 14)
            done += 1
            share = [c / sum(counts[i].tolist()) for c in counts[i].tolist()]
            hidden = [sum(w * vec[f][d] for f, w in zip(ids[i], share)) for d in range(3)]
            e = [np.exp(sum(out[c][d] * hidden[d] for d in range(3)) + bias[c]) for c in (0, 1)]
            error = [e[c] / sum(e) - (c == labels[i]) for c in (0, 1)]
            back = [sum(out[c][d] * error[c] for c in (0, 1)) for d in range(3)]
            for c in (0, 1):
                out[c] = [out[c][d] - rate * error[c] * hidden[d] for d in range(3)]
                bias[c] -= 0.1 * rate * error[c]
            for f, w in zip(ids[i], share):
                vec[f] = [vec[f][d] - rate * len(ids[i]) ** 0.5 * w * back[d] for d in range(3)]
    want = [sum(v[d] * (out[1][d] - out[0][d]) for d in range(3)) for v in vec]
    assert np.allclose(model.margin, want, atol=1e-6) and model.bias == pytest.approx(bias[1] - bias[0])


def test_toxicity_against_plain_counts(spark):
    """Chosen features, their log ratios and a document's margin, from sets of n-grams counted by hand."""
    s = toxicity.Settings(buckets=1 << 14, features=40, epochs=25)
    texts = [f"{'you idiot' if i % 3 == 0 else 'good day'} w{i % 7} x{i % 5}" for i in range(60)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(60)], "doc_id long, toxic int")
    model = toxicity.fit(docs, labels, s)
    train = [i for i in range(60) if zlib.crc32(str(i).encode()) % 5]
    has = {i: set(plain_features(texts[i].lower(), s.sizes, s.buckets)) for i in range(60)}
    n_pos = sum(i % 3 == 0 for i in train)
    n_neg = len(train) - n_pos
    pos, neg = (Counter(f for i in train if (i % 3 == 0) == side for f in has[i]) for side in (True, False))
    strength = {}
    for f in {*pos, *neg}:
        p = (pos[f] + neg[f] + 1) / (n_pos + n_neg + 2)
        strength[f] = abs(pos[f] / n_pos - neg[f] / n_neg) / (p * max(1 - p, 1e-9)) ** 0.5
    kept = np.flatnonzero(model.slot >= 0).tolist()
    assert sorted(strength[f] for f in kept) == pytest.approx(sorted(strength.values())[-s.features :])
    ratio = {f: np.log((pos[f] + 1) / (n_pos + 2)) - np.log((neg[f] + 1) / (n_neg + 2)) for f in kept}
    order = sorted(train, key=lambda i: (i % 3 == 0, model.slot[sorted(has[i] & set(kept))].astype(np.int32).tobytes()))
    x = [{f: ratio[f] for f in has[i] & set(kept)} for i in order]
    y = [float(i % 3 == 0) for i in order]
    w, speed, bias = dict.fromkeys(kept, 0.0), dict.fromkeys(kept, 0.0), float(np.log(n_pos / n_neg))
    step = s.rate / max(np.mean([sum(v * v for v in r.values()) for r in x]), 1e-9)
    share = [(0.5 * len(y) / (n_pos if t else n_neg)) ** 0.5 for t in y]
    for _ in range(s.epochs):
        error = [(1 / (1 + np.exp(-(sum(w[f] * v for f, v in r.items()) + bias))) - t) * k for r, t, k in zip(x, y, share)]
        for f in kept:
            speed[f] = 0.9 * speed[f] - step * 8 * (sum(e * r.get(f, 0.0) for e, r in zip(error, x)) / len(y) + s.penalty * w[f])
        w = {f: w[f] + speed[f] for f in kept}
        bias -= 0.5 * np.mean(error)
    got = toxicity.score_texts(texts[:12], model, s)
    want = [1 / (1 + np.exp(-(sum(w[f] * ratio[f] for f in has[i] & set(kept)) + bias))) for i in range(12)]
    assert np.allclose(got, want, atol=1e-4)


def test_toxic_words_count_once_and_in_any_case():
    s = toxicity.Settings(buckets=1 << 12, features=200)
    texts = ["you idiot there", "nice day here", "what an idiot", "a nice walk", "IDIOT", "good day"] * 10
    labels = np.array([1, 0, 1, 0, 1, 0] * 10)
    seen = [toxicity.present(t, s) for t in texts]
    pos, neg = (np.bincount(np.concatenate([x for x, y in zip(seen, labels) if y == side]), minlength=s.buckets) for side in (1, 0))
    kept = np.flatnonzero(pos + neg)
    slot = np.full(s.buckets, -1, np.int32)
    slot[kept] = np.arange(len(kept))
    weight, bias = toxicity.train(labels, [slot[x] for x in seen], toxicity.log_ratio(pos[kept], neg[kept], 30, 30, 1.0), s)
    p = toxicity.score_texts(["an Idiot", "idiot idiot IDIOT", "nice day", ""], toxicity.Model(slot, weight, bias), s)
    assert p[0] > 0.5 > p[2] and p[1] > 0.5


# 5 language model

def brute_kneser_ney(train, folds=10):
    uni, bi = Counter(w for t in train for w in t), Counter((h, w) for t in train for h, w in zip(["<s>", *t], t))
    context, cont = defaultdict(lambda: [0, 0, 0, 0]), Counter()
    for (h, w), c in bi.items():
        context[h][0] += c
        context[h][min(c, 3)] += 1
        cont[w] += 1
    d, low = ((0.0, *kneser_ney.discounts_of([sum(v == k for v in x.values()) for k in (1, 2, 3, 4)])) for x in (bi, cont))
    rest = (sum(low[min(v, 3)] for v in cont.values()) / len(bi)) if bi else 1.0

    def p(h, w):
        base = (max(cont[w] - low[min(cont[w], 3)], 0) / len(bi) if bi else 0) + rest / (len(uni) + 1)
        if h not in context:
            return base
        c = bi.get((h, w), 0)
        return max(c - d[min(c, 3)], 0) / context[h][0] + sum(d[k] * context[h][k] for k in (1, 2, 3)) / context[h][0] * base

    return uni, p


def test_language_model_against_brute_force(odd, spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for df in (docs, odd):
        rows = [(r["doc_id"], r["text"] or "") for r in df.select("doc_id", "text").collect()]
        tokens = lambda t: [*SPACE.findall(lower(t)), "\n"]
        held = lambda i: i is None or zlib.crc32(str(i).encode()) % 10 == 0
        uni, p = brute_kneser_ney([tokens(t) for i, t in rows if not held(i)])
        n, v = sum(uni.values()), len(uni)
        want = {(i, t): (len(k := tokens(t)), sum(uni[w] > 0 for w in k), sum(log10((uni[w] + 0.1) / (n + 0.1 * (v + 1))) for w in k), sum(log10(p(h, w)) for h, w in zip(["<s>", *k], k))) for i, t in rows}
        by_id = defaultdict(list)
        for (i, _), x in want.items():
            by_id[i].append(x)
        got = collected(kneser_ney.model_scores(df))
        assert len(got) == len(rows)
        for r in got:
            assert r["train_tokens"] == n and r["held_out"] == held(r["doc_id"])
            assert any(r["n_tokens"] == a and r["n_known"] == b and r["base_score"] == pytest.approx(c) and r["score"] == pytest.approx(e) for a, b, c, e in by_id[r["doc_id"]])
        assert sum(p("the", w) for w in uni) + p("the", "never seen") == pytest.approx(1)


def test_language_model_arrays(tmp_path):
    word, before, counts = kneser_ney.token_hashes(["A b", ""])
    assert counts.tolist() == [3, 1] and before[1] == word[0] and before[0] == before[3]
    rng = np.random.default_rng(1)
    for k, n in ((1, 5), (2, 300), (3, 70_000), (4, 100), (3, 0)):
        tokens = [rng.integers(0, 1 << 48, max(n // 2, 1), np.uint64)[rng.integers(0, max(n // 2, 1), n)] for _ in range(k)]
        times = rng.integers(1, 1 << 40, n)
        got, seen = kneser_ney.unpack_runs([kneser_ney.pack_runs(tokens, times)] * 2 if n else [], k)
        assert Counter(zip(*(t.tolist() for t in got), seen.tolist())) == Counter(2 * list(zip(*(t.tolist() for t in tokens), times.tolist())))
    with pytest.raises(ValueError):
        kneser_ney.mounted("hdfs://x/y")
    for n in (0, 1, 15, 40, 50_000):
        key = np.unique(rng.integers(0, 1 << 64, n, np.uint64, endpoint=False) if n else np.zeros(0, np.uint64))
        one, two = rng.integers(1, 300, len(key)), rng.integers(0, 1 << 60, len(key))
        kneser_ney.write_table(f"{tmp_path}/x", key, one, two)
        table = kneser_ney.Table(f"{tmp_path}/x", 2)
        ask = np.concatenate((key, rng.integers(0, 1 << 64, 1000, np.uint64)))
        at, there = table.find(ask)
        assert there.tolist() == np.isin(ask, key).tolist()
        assert table.count(0, at[there]).tolist()[: len(key)] == one.tolist() and table.count(1, at[there]).tolist()[: len(key)] == two.tolist()


def test_language_model_misses_no_shard(spark, sf_dir, tmp_path):
    """A shard that isn't there is an error, not a table of unseen runs."""
    texts = spark.read.parquet(f"{sf_dir}/documents.parquet").select("text")
    model = kneser_ney.train(texts, str(tmp_path / "m"), kneser_ney.Settings(order=3))
    os.remove(tmp_path / "m" / "run3-5")
    with pytest.raises(FileNotFoundError):
        kneser_ney.score_texts([r[0] or "" for r in texts.collect()], model, 0.1)


def test_language_model_without_training(spark, none):
    assert kneser_ney.model_scores(none).count() == 0
    one = spark.createDataFrame([(i, "a b") for i in range(100) if zlib.crc32(str(i).encode()) % 10 == 0], "doc_id long, text string")
    assert {(r["train_tokens"], r["n_known"], r["score"]) for r in collected(kneser_ney.model_scores(one))} == {(0, 0, 0.0)}


# 7 packing

def check_packing(rows, texts):
    from tokenizers import Tokenizer

    machine = Tokenizer.from_file(packing.vocabulary_path())
    ids = [np.array([*machine.encode(t or "", add_special_tokens=False).ids, 1], "<u4") for t in texts.values()]
    want = Counter((i, len(x), s, zlib.crc32(x[s : s + 2048].tobytes()), len(x[s : s + 2048])) for i, x in zip(texts, ids) for s in range(0, len(x), 2048))
    assert Counter((r["doc_id"], r["doc_tokens"], r["start"], r["ids_crc32"], r["length"]) for r in rows) == want
    by_sequence = defaultdict(list)
    for r in rows:
        by_sequence[r["sequence_id"]].append((r["offset"], r["length"]))
    for pieces in by_sequence.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= 2048
    return by_sequence


def test_packing_round_trip(spark, sf_dir, odd):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    used = check_packing(collected(packing.pack(docs)), {r["doc_id"]: r["text"] for r in docs.collect()})
    full = sum(length for p in used.values() for _, length in p)
    assert (2048 * len(used) - full) / full < 0.02
    once = odd.filter("doc_id is not null").dropDuplicates(["doc_id"])
    check_packing(collected(packing.pack(once)), {r["doc_id"]: r["text"] for r in once.collect()})
    repeated = collected(packing.pack(odd))
    places = [(r["sequence_id"], r["offset"]) for r in repeated]
    assert len(places) == len(set(places)) and sum(r["doc_id"] == 0 for r in repeated) == 3


def test_filling_against_brute_force():
    r = random.Random(1)
    for _ in range(200):
        left = {r.randrange(1, 30): r.randrange(1, 4) for _ in range(r.randrange(1, 5))}
        room = r.randrange(0, 80)
        sums = {0}
        for k, n in left.items():
            sums = {s + k * j for s in sums for j in range(n + 1) if s + k * j <= room}
        found = packing.fill(left, room)
        assert sum(k * n for k, n in found.items()) == max(sums) and all(n <= left[k] for k, n in found.items())


def test_plan_uses_every_piece_once():
    r = random.Random(2)
    histogram = {r.randrange(1, 2048): r.randrange(1, 1000) for _ in range(300)} | {2048: 7}
    used = Counter()
    for filling, times in packing.plan(histogram, 2048):
        assert sum(k * n for k, n in filling.items()) <= 2048
        for k, n in filling.items():
            used[k] += n * times
    assert used == Counter(histogram)


def test_word_cache_equals_the_tokenizer():
    from tokenizers import Tokenizer

    machine, cache = Tokenizer.from_file(packing.vocabulary_path()), packing.WordCache(packing.vocabulary_path(), 5)
    for t in ("It's 42nd, DON'T a<|endoftext|>b <| x", "İstanbul ŒUVRE ǅ ﬁ Σας", "a\tb\r\nc\x1cd　e\xa0f", "é ́x", "ÀÉ×÷ªº", "we'd've'll'", "中文 字 1２3", "", " "):
        assert np.frombuffer(cache.encode(t), "<u4").tolist() == machine.encode(t, add_special_tokens=False).ids
        cache.trim()


# 8 fingerprints

def brute_signatures(text):
    words = re.findall(r"[^\W_]+", text.lower())
    chain, anchored = [], False
    for w in words:
        if w in spotsigs.ANCHORS:
            anchored = True
        else:
            chain.append((w, anchored))
            anchored = False
    spots = list({f"{w} {chain[i + 1][0] if i + 1 < len(chain) else ''}" for i, (w, a) in enumerate(chain) if a})
    if len(spots) < spotsigs.FEW:
        spots += [f"{w} {words[i + 1] if i + 1 < len(words) else ''}" for i, w in enumerate(words)] if words else [text]
    return {hashlib.md5(s.encode()).hexdigest()[:8] for s in spots}


def test_fingerprints_against_brute_force(odd):
    got = collected(spotsigs.fingerprint_and_edit(odd))
    assert len(got) == len(odd_rows())
    distinct = sorted({(r[1], r[2] or "") for r in odd_rows()}, key=lambda x: (x[0] is None, -(x[0] or 0)))
    for r in got:
        i = next(j for j, (d, _) in enumerate(distinct) if d == r["doc_id"])
        text, follower = distinct[i][1], distinct[(i + 1) % len(distinct)][1]
        k = len(text) // 3
        edited = text[: len(text) - k] + follower[:k]
        assert r["n_chars"] == len(text) and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        a, b, c = map(brute_signatures, (text, edited, follower))
        assert r["fingerprint"] == "".join(sorted(a)) and r["edited_fingerprint"] == "".join(sorted(b))
        assert r["near_edited"] == pytest.approx(len(a & b) / len(a | b)) and r["near_next"] == pytest.approx(len(a & c) / len(a | c))


def test_fingerprint_pairs_against_brute_force(spark):
    r = random.Random(4)
    words = [f"w{i}" for i in range(400)]
    texts = []
    for _ in range(12):
        base = [x for _ in range(40) for x in ("the", r.choice(words), r.choice(words))]
        texts.append(" ".join(base))
        for _ in range(3):
            changed = list(base)
            for _ in range(r.randrange(0, 8)):
                changed[r.randrange(len(changed))] = r.choice(words)
            texts.append(" ".join(changed))
    texts += ["", "", "the the", texts[0]]
    pairs, members = spotsigs.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), 0.8)
    member = {m["doc_id"]: m["class_id"] for m in collected(members)}
    sets = {i: brute_signatures(t) for i, t in enumerate(texts)}
    least = {i: min(j for j in sets if sets[j] == sets[i]) for i in sets}
    assert member == least
    want = {(i, j) for i in set(least.values()) for j in set(least.values()) if i < j and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])}
    assert want and {(p["a"], p["b"]) for p in collected(pairs)} == want


@pytest.mark.parametrize("module", ["spotsigs", "quotations"])
def test_native_operators_plan_no_python(spark, sf_dir, module):
    df = spotsigs.fingerprint_and_edit(spark.read.parquet(f"{sf_dir}/documents.parquet")) if module == "spotsigs" else quotations.reply_ordered(spark.read.parquet(f"{sf_dir}/conversations.parquet"))
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)


# 9 quotations

def test_quotes_are_linked_and_removed(spark):
    rows = [(1, 0, "a", "Hello there world\nHow are you?"), (1, 1, "b", "> hello  THERE world\nHi!"), (1, 2, "a", "On Monday X wrote:\n> > Hello there world\n> Hi!\n\nThanks\n"), (1, 3, "c", "> How are you??\nfine"),
            (1, 4, "c", None), (2, 0, "d", "> Hi!\nfrom afar"), (None, None, None, "x"), (1, 3, "c", "> How are you??\nfine")]
    got = {(r["conv_id"], r["position"]): r for r in collected(quotations.reply_ordered(spark.createDataFrame([(*r, 1) for r in rows], "conv_id long, turn long, role string, text string, pos long")))}
    assert len(got) == len(rows)
    assert [got[1, i]["reply_to"] for i in range(6)] == [None, 0, 1, 0, 0, 4]
    assert [got[1, i]["depth"] for i in range(6)] == [0, 1, 2, 1, 1, 2]
    assert got[1, 2]["body"] == "Thanks" and got[1, 2]["n_quoted"] == 2 and got[1, 2]["n_linked"] == 2 and got[1, 5]["body"] == ""
    assert got[2, 0]["quotes_conv"] == 1 and got[2, 0]["body"] == "from afar" and got[None, 0]["body"] == "x"
    assert all(r["reply_to"] is None or r["reply_to"] < r["position"] for r in got.values())
    assert quotations.reply_ordered(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0


def test_long_reply_chains(spark):
    got = collected(quotations.reply_ordered(spark.range(90).selectExpr("7 as conv_id", "id as turn", "'u' as role", "concat('m', id) as text")))
    assert {(r["position"], r["depth"], r["thread_root"]) for r in got} == {(i, i, 0) for i in range(90)}


# 10 SimHash

def brute_fingerprint(text):
    words = SPACE.findall(lower(text or ""))
    if not words:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(words[i : i + 4]).encode(), 42) for i in range(max(1, len(words) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(prints, radius):
    values = np.array(sorted(set(prints)), np.uint64)
    label = np.arange(len(values))
    for i in range(len(values)):
        near = np.flatnonzero(np.bitwise_count(values ^ values[i]) <= radius)
        label = union(label, np.full(len(near), i), near)
    return dict(zip(values.tolist(), label.tolist()))


def test_simhash_against_brute_force(odd, spark, sf_dir):
    for df in (odd, spark.read.parquet(f"{sf_dir}/documents.parquet")):
        prints = [(r["doc_id"], brute_fingerprint(r["text"])) for r in df.select("doc_id", "text").collect()]
        group = brute_components([f for _, f in prints], 4)
        least = {g: min((i for i, f in prints if i is not None and group[f] == g), default=None) for g in group.values()}
        assert rows_of(simhash.near_duplicates(df)) == sorted((str(least[group[f]]), "" if i is None else str(i), f"{f:016x}") for i, f in prints)


@pytest.mark.parametrize("mean, rows", [(64, 8192), (0.001, 8192), (64, 20)])
def test_links_lose_no_component(spark, mean, rows):
    """With one block or several in a key, and with large shards cut in pieces."""
    r = random.Random(6)
    values = set()
    for _ in range(60):
        v = r.getrandbits(64)
        for _ in range(r.randrange(1, 12)):
            values.add(v)
            for _ in range(r.randrange(1, 6)):
                v ^= 1 << r.randrange(64)
    core = r.getrandbits(64)
    values |= {core ^ (1 << a) ^ (1 << b) for a in range(20) for b in range(a)}
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    found = simhash.links(spark.createDataFrame([(v,) for v in signed], "fp long"), len(values), simhash.Settings(mean_shard=mean, shard_rows=rows)).collect()
    nodes = sorted(values)
    at = {v: i for i, v in enumerate(nodes)}
    label = np.arange(len(nodes))
    if found:
        a, b = (np.array([at[x % (1 << 64)] for x in side]) for side in zip(*found))
        label = union(label, a, b)
    want = brute_components(nodes, 4)
    assert label.tolist() == [want[v] for v in nodes]


def test_bk_forest_finds_all_within_the_radius():
    rng = np.random.default_rng(3)
    value = np.unique(np.concatenate([rng.integers(0, 2**63, 300, np.uint64), np.uint64(12345) ^ (np.uint64(1) << rng.integers(0, 60, 200).astype(np.uint64))]))
    shard = np.sort(rng.integers(0, 3, len(value)))
    forest = bktree.Forest(shard, value)
    got = {(int(a), int(b)) for q, p in forest.search(np.arange(len(value)), 6) for a, b in zip(q, p)}
    d = np.bitwise_count(value[:, None] ^ value[None]) <= 6
    assert got == {(a, b) for a, b in zip(*map(np.ndarray.tolist, np.nonzero(d))) if shard[a] == shard[b]}
    empty = bktree.Forest(np.zeros(0, np.int64), np.zeros(0, np.uint64))
    assert list(empty.search(np.zeros(0, np.int64), 4)) == []


def test_one_of_each_keeps_least_ids(odd, none):
    kept = collected(simhash.one_of_each(odd))
    prints = [(r[1], brute_fingerprint(r[2])) for r in odd_rows()]
    group = brute_components([f for _, f in prints], 4)
    assert sorted(r["doc_id"] for r in kept) == sorted({min(i for i, f in prints if i is not None and group[f] == g) for g in group.values()})
    assert simhash.one_of_each(none).count() == 0


# all

@pytest.mark.parametrize("apply", [licenses.license_scan, mixing.mix, quality_rules.quality_rules, packing.pack, spotsigs.fingerprint_and_edit, simhash.near_duplicates])
def test_empty_tables(none, apply):
    assert apply(none).count() == 0


@pytest.mark.parametrize("name", registry.oracle_sql())
def test_queries_with_sql(spark, duck, sf_dir, name):
    assert rows_of(registry.queries()[name](spark, sf_dir)) == sql_rows(duck, registry.oracle_sql()[name])
