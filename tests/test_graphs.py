"""Experiment graphs at sizes that the given tables don't have."""
import tracemalloc
from pathlib import Path

import numpy as np
import pyarrow.parquet as pq
import pytest

from __spark_entry__ import queries
from starweave.operators.local_cc import union
from starweave.plans.methods import METHODS
from starweave.plans.scratch import shared_dir
from starweave.sources import vectors
from starweave.sources.graphs import conv_chain, emb_sim


def test_similar_vectors_are_compared_in_cells(spark, sf_dir):
    vectors = {r["vec_id"]: [float(x) for x in r["embedding"]] for r in spark.read.parquet(f"{sf_dir}/embeddings.parquet").filter("vec_id < 10000").collect()}
    norm = {i: sum(x * x for x in v) ** 0.5 for i, v in vectors.items()}
    want = sorted((i, j) for i in vectors for j in vectors if i < j and sum(x * y for x, y in zip(vectors[i], vectors[j])) / (norm[i] * norm[j]) >= 0.35)
    for block in (60, 500):
        pairs = emb_sim(spark, sf_dir, block)
        assert sorted(map(tuple, pairs.collect())) == want
        assert "NestedLoop" not in pairs._jdf.queryExecution().executedPlan().toString()


def test_long_conversations_stay_apart(spark, tmp_path):
    spark.range(1003).selectExpr("1L as conv_id", "id as turn", "'u' as role", "'x' as text").union(spark.range(3).selectExpr("2L", "id", "'u'", "'x'")).write.parquet(f"{tmp_path}/conversations.parquet")
    pairs = [tuple(r) for r in conv_chain(spark, str(tmp_path)).collect()]
    assert len(set(pairs)) == len(pairs) == 1004
    ends = {x for p in pairs for x in p}
    assert len(ends) == 1006 and len(ends) - len(pairs) == 2


def test_vectors_move_a_bounded_number_of_times(spark, tmp_path):
    """3000 vectors of 64 numbers in blocks of 50: what is shuffled is bounded by the table, not by the table times its blocks."""
    known = spark.sparkContext._jsc.sc().statusStore()
    shuffled = lambda: sum(known.executorList(True).apply(i).totalShuffleWrite() for i in range(known.executorList(True).size()))
    v = np.random.default_rng(4).normal(size=(3000, 64)).astype(np.float32)
    spark.createDataFrame([(i, x) for i, x in enumerate(v.tolist())], "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    before = shuffled()
    got = sorted(map(tuple, emb_sim(spark, str(tmp_path), 50).collect()))
    assert shuffled() - before < 8 * v.nbytes
    u = v.astype(float) / np.linalg.norm(v.astype(float), axis=1)[:, None]
    assert got == [(i, j) for i, j in np.argwhere(u @ u.T >= 0.35).tolist() if i < j]


def test_odd_vectors(spark, tmp_path):
    """Copies, a repeated id, nulls, an empty vector, two widths; a zero vector and one with no number are near to all, as in SQL."""
    nan = float("nan")
    rows = [(5, [1.0, 0.0]), (9, [1.0, 0.0]), (9, [0.0, 1.0]), (2, [-1.0, 0.2]), (3, [0.0, 0.0]), (4, [nan, 1.0]), (1, [1.0, 0.0, 0.0]), (7, [1.0, 0.1, 0.0]),
            (10, None), (None, [1.0, 0.0]), (11, [1.0, None]), (12, [])]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3).write.parquet(f"{tmp_path}/embeddings.parquet")
    want = sorted([(5, 9), (1, 7), (3, 5), (3, 9), (3, 9), (2, 3), (3, 4), (4, 5), (4, 9), (4, 9), (2, 4)])
    for block in (1, 500):
        assert sorted(map(tuple, emb_sim(spark, str(tmp_path), block).collect())) == want


def test_cosines_at_the_threshold_are_those_of_double_precision(monkeypatch):
    """Products of single precision can't tell these cosines from the threshold."""
    monkeypatch.setattr(vectors, "AGAIN", 7)
    rng = np.random.default_rng(6)
    v = rng.normal(size=(60, 8)).astype(np.float32).astype(float)
    of = vectors._unpack(8, np.arange(60).tobytes(), v.tobytes())
    dot = sum(np.outer(v[:, d], v[:, d]) for d in range(8))
    norm = np.sqrt(sum(v[:, d] * v[:, d] for d in range(8)))
    cosine = dot / np.outer(norm, norm)
    for least in cosine[np.triu_indices(60, 1)][::97]:
        got = [(i, j) for x, y in vectors.pairs_of(of, of, True, 16, least) for i, j in zip(x.tolist(), y.tolist())]
        assert sorted(got) == [(i, j) for i, j in np.argwhere(cosine >= least).tolist() if i < j]


def test_components_of_similar_vectors_move_a_bounded_number_of_bytes(spark, tmp_path):
    """The query's own blocks and rounds over 6000 vectors, against the components of all pairs."""
    known = spark.sparkContext._jsc.sc().statusStore()
    shuffled = lambda: sum(known.executorList(True).apply(i).totalShuffleWrite() for i in range(known.executorList(True).size()))
    v = np.random.default_rng(8).normal(size=(6000, 64)).astype(np.float32)
    v[3000:, :32], v[:3000, 32:] = 0, 0
    spark.createDataFrame([(i, x) for i, x in enumerate(v.tolist())], "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    before = shuffled()
    got = dict(map(tuple, queries()["cc_filtered_g10_emb_sim"](spark, str(tmp_path)).collect()))
    moved = shuffled() - before
    u = v.astype(float) / np.linalg.norm(v.astype(float), axis=1)[:, None]
    edges = np.argwhere(np.triu(u @ u.T >= 0.35, 1))
    label = union(np.arange(6000), edges[:, 0], edges[:, 1])
    assert got == {i: int(label[i]) for i in np.unique(edges).tolist()}
    assert moved < 8 * v.nbytes


def test_products_of_vectors_stay_small():
    """500 vectors against 20,000, of which no pair is near: a part of the products is held at a time, not all of them (40 MB)."""
    v = np.random.default_rng(9).normal(size=(20_000, 8)).astype(np.float32)
    of = vectors._unpack(8, np.arange(len(v)).tobytes(), v.tobytes())
    first = tuple(x[:500] for x in of)
    tracemalloc.start()
    found = list(vectors.pairs_of(first, of, False, 500, 1.1))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert not sum(len(x) for x, _ in found)
    assert peak < 8_000_000


def test_pairs_are_the_same_in_tiles_of_any_size(monkeypatch):
    """Tiles that don't divide the vectors, and a row against itself; zero vectors and no numbers are near to all."""
    v = np.random.default_rng(10).normal(size=(131, 6))
    v[17], v[90, 2] = 0, np.nan
    with np.errstate(all="ignore"):
        of = vectors._unpack(6, np.arange(131).tobytes(), v.tobytes())
        norm = np.sqrt((v * v).sum(1))
        near = ~(v @ v.T / np.outer(norm, norm) < 0.35)
        for tile in (1, 7, 64, 500):
            monkeypatch.setattr(vectors, "TILE", tile)
            for same, want in ((True, np.argwhere(np.triu(near, 1))), (False, np.argwhere(near))):
                got = [(i, j) for x, y in vectors.pairs_of(of, of, same, 50, 0.35) for i, j in zip(x.tolist(), y.tolist())]
                assert sorted(got) == list(map(tuple, want.tolist()))


def test_the_edges_of_a_graph_are_written_once(spark, sf_dir):
    """The method's own table of its input is the only one that holds all edges."""
    there = Path(shared_dir(spark).removeprefix("file:"))
    n = spark.read.parquet(f"{sf_dir}/embeddings.parquet").count()
    edges = emb_sim(spark, sf_dir).distinct().count()
    before = {p.parent for p in there.rglob("part-*.parquet")}
    assert queries()["cc_filtered_g10_emb_sim"](spark, sf_dir).count() <= n
    made = {p.parent for p in there.rglob("part-*.parquet")} - before
    assert [sum(pq.read_metadata(f).num_rows for f in p.glob("part-*.parquet")) for p in made].count(edges) == 1


def test_a_share_of_the_edges_is_the_threshold_of_that_share(spark, tmp_path):
    edges = spark.range(1, 41).selectExpr("id as hi", "id div 2 as lo")
    by_share, by_tau = (METHODS["filtered"](edges, rho=4, state=f"{tmp_path}/{k}", **o) for k, o in (("share", {"share": 4}), ("tau", {"tau": 10})))
    assert [r[:-1] for r in by_share.stats] == [r[:-1] for r in by_tau.stats] and by_share.stats[0][2] == 10
    assert sorted(map(tuple, by_share.labels.collect())) == sorted(map(tuple, by_tau.labels.collect())) == [(i, 0) for i in range(41)]
    with pytest.raises(ValueError, match="state of another run: tau"):
        METHODS["filtered"](edges, rho=4, state=f"{tmp_path}/share", share=5)
    with pytest.raises(ValueError, match="share stands for tau"):
        METHODS["filtered"](edges, tau=1, share=5)
