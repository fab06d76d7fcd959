"""Language models of higher orders against a plain count."""
import zlib
from collections import Counter, defaultdict
from math import log10

import pytest
from test_llm import SPACE, lower

from starweave.llm import kneser_ney, registry


def brute(train, order):
    grams = [Counter() for _ in range(order + 1)]
    for t in train:
        padded = ["<s>"] * (order - 1) + t
        for i in range(len(t)):
            grams[order][tuple(padded[i : i + order])] += 1
    for k in range(order - 1, 0, -1):
        for g in grams[k + 1]:
            grams[k][g[1:]] += 1
    d = [None] + [(0.0, *kneser_ney.discounts_of([sum(v == j for v in x.values()) for j in (1, 2, 3, 4)])) for x in grams[1:]]
    context = [defaultdict(lambda: [0, 0, 0, 0]) for _ in grams]
    for k in range(1, order + 1):
        for g, c in grams[k].items():
            context[k][g[:-1]][0] += c
            context[k][g[:-1]][min(c, 3)] += 1

    def p(g):
        k = len(g)
        if not k:
            return 1 / (len(grams[1]) + 1)
        lower = p(g[1:])
        if g[:-1] not in context[k]:
            return lower
        c, x = grams[k][g], context[k][g[:-1]]
        return max(c - d[k][min(c, 3)], 0) / x[0] + sum(d[k][j] * x[j] for j in (1, 2, 3)) / x[0] * lower

    return p


def test_orders_against_brute_force(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").filter("doc_id < 60")
    rows = [(r[0], [*SPACE.findall(lower(r[1] or "")), "\n"]) for r in docs.collect()]
    for order, sampled in ((2, 1), (3, 1), (3, 64), (4, 1), (5, 1)):  # with all texts sampled there are hot words
        p = brute([t for i, t in rows if zlib.crc32(str(i).encode()) % 10], order)
        got = {r["doc_id"]: r["score"] for r in kneser_ney.model_scores(docs, kneser_ney.Settings(order=order, sampled=sampled)).collect()}
        for i, t in rows:
            padded = ["<s>"] * (order - 1) + t
            assert got[i] == pytest.approx(sum(log10(p(tuple(padded[j : j + order]))) for j in range(len(t))))


def test_query_has_two_words_of_context(spark, sf_dir):
    rows = lambda df: sorted((r["doc_id"], round(r["score"], 6)) for r in df.collect())
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    assert rows(registry.op5_lm_scoring(spark, sf_dir)) == rows(kneser_ney.model_scores(docs, kneser_ney.Settings(order=3)))
