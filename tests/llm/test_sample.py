"""The quality model learns from as many labels as it did before its sample was cut."""
from starweave.llm import quality_classifier
from starweave.llm.subwords import labelled_sample


def test_sample_takes_three_thousand_labels(spark):
    docs = spark.range(5000).selectExpr("id as doc_id", "concat('t', id) as text")
    labels = spark.range(5000).selectExpr("id as doc_id", "cast(id % 2 as int) as quality")
    s = quality_classifier.Settings()
    assert labelled_sample(docs, labels, "quality", s.rows, s.folds).count() >= 3000
