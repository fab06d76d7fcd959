"""A training corpus from raw documents: quality rules, quality classifier, near-duplicates, source mixing, packing.

Each stage takes (spark, docs, sf_dir), works on all its predecessor kept and returns a DataFrame, which ``run`` writes as
Parquet and reads again. All but the last return the columns of documents. Rules and classifier drop the documents
they reject; of each near-duplicate component the document of least id stays (of rows with that id, the one
of least text hash, once); the mix drops documents that it takes no word of and repeats those it takes twice; packing
returns pieces and their places.

A null id's row is scored like any other; it stays only if no other document of its component has an id. An
empty table gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from starweave.llm import mixing, packing, quality_classifier, quality_rules, shingles
from starweave.plans.scratch import materialize

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")

#: SQL can't express the learned classifier, the min-hashes and the tokenizer.
ORACLE_SQL = None


def _documents(docs: DataFrame) -> DataFrame:
    return docs.select(*COLUMNS)


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_rules.keep_good(_documents(docs))


def classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The model is learned from the labelled rows of the raw documents; most of the bad ones no longer are in ``docs``."""
    raw, labels = (spark.read.parquet(f"{sf_dir}/{name}.parquet") for name in ("documents", "labels"))
    return quality_classifier.keep_good(_documents(docs), quality_classifier.fit(raw, labels))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents with a likeness of 0.8 or more in shingles of five words, and what they link, one stays."""
    return shingles.one_of_each(_documents(docs))


def mixing_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed_documents(_documents(docs))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """With a smaller memo of words than alone, as the executors of a long run hold more beside it."""
    return packing.pack(_documents(docs), packing.Settings(cache=300_000))


STAGES = [("quality rules", rules), ("quality classifier", classifier), ("near-duplicates", near_dedup), ("source mixing", mixing_sources), ("packing", packed)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name.replace(' ', '-')}")
    return docs
