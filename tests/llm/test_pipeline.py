"""The pipeline: its stages' columns and decisions, and awkward input."""
from collections import Counter

import corpus_pipeline
from test_llm import DOCS, brute_rules, odd_rows
from test_shingles import brute_kept


def test_stages(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    known = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect()}
    whole = {tuple(r) for r in docs.collect()}
    before = docs
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, before, sf_dir)
        if name == "packing":
            assert out.columns == ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
            assert {r["doc_id"] for r in out.collect()} == {r["doc_id"] for r in before.collect()}
            break
        assert out.columns == docs.columns
        rows = out.collect()
        assert {tuple(r) for r in rows} <= whole
        if name == "quality rules":
            assert not any(brute_rules(r["text"])[-1] for r in rows)
            kept = {r["doc_id"] for r in rows}
            assert sum(q == 1 and i in kept for i, q in known.items()) > 0.9 * sum(known.values())
        if name == "near-duplicates":
            assert sorted(r["doc_id"] for r in rows) == brute_kept([(r["doc_id"], r["text"]) for r in before.collect()])
        if name == "source mixing":
            assert max(Counter(r["doc_id"] for r in rows).values()) <= 2
        before = spark.createDataFrame(rows, docs.schema)


def test_run_on_odd_and_empty_tables(spark, sf_dir, tmp_path):
    """Awkward rows beside the given ones, in a table with clashing columns: what is packed are documents of the table that
    no rule rejects, one of equal texts, and the given ones that stay without the odd rows stay with them."""
    given = spark.read.parquet(f"{sf_dir}/documents.parquet").selectExpr("lang", "doc_id + 1000 as doc_id", "text", "source", "n_chars", "0D as score", "0L as size", "0L as h", "0L as h2")
    docs = spark.createDataFrame(odd_rows(), DOCS).unionByName(given)
    known = spark.read.parquet(f"{sf_dir}/labels.parquet").selectExpr("doc_id + 1000 as doc_id", "quality", "toxic")
    packed = {}
    for name, df in (("odd", docs), ("given", given), ("empty", docs.limit(0))):
        df.write.parquet(f"{tmp_path}/{name}/documents.parquet")
        known.write.parquet(f"{tmp_path}/{name}/labels.parquet")
        out = corpus_pipeline.run(spark, f"{tmp_path}/{name}")
        assert out.columns == ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
        packed[name] = {r["doc_id"] for r in out.collect()}
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert packed["empty"] == set() and packed["given"] and packed["odd"] <= set(texts)
    assert not any(brute_rules(texts[i])[-1] for i in packed["odd"])
    assert len({texts[i] for i in packed["odd"]}) == len(packed["odd"])
