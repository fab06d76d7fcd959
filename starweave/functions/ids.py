"""Ids for graphs whose nodes aren't long integers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from starweave.plans.scratch import materialize


def entity_id(key: Column, kind: int, kinds: int) -> Column:
    """Interleaved ids of several entity types: key * kinds + kind."""
    return key.cast("long") * kinds + kind


def build_dictionary(values: DataFrame, column: str) -> DataFrame:
    """(raw, id): distinct values numbered from 0 in their own order, so that the least id is the least value.

    Values are dealt by range and numbered per range; only the counts per range are seen by one task.
    """
    parts = int(values.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    raw = values.select(F.col(column).alias("raw")).dropna().distinct()
    dealt = materialize(raw.repartitionByRange(parts, "raw").withColumn("_range", F.spark_partition_id()), "dictionary")
    per = dealt.groupBy("_range").agg(F.count("*").alias("n"))
    base = per.withColumn("_base", F.coalesce(F.sum("n").over(W.orderBy("_range").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).drop("n")
    local = dealt.withColumn("_row", F.row_number().over(W.partitionBy("_range").orderBy("raw")) - 1)
    return local.join(base, "_range").select("raw", (F.col("_base") + F.col("_row")).cast("long").alias("id"))


def encode_ids(edges: DataFrame, src: str, dst: str, dictionary: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(src, dst) as long ids, and the dictionary used. Pairs with a null end are dropped. Ids keep their type, so they
    are numbered in its order: 9 before 10 for decimals, which text would turn round. Ends of two types get the type that
    Spark finds common to both."""
    both = edges.select(F.col(src).alias("_s"), F.col(dst).alias("_d"), F.array(src, dst).alias("_both")).dropna(subset=["_s", "_d"])
    kind = both.schema["_both"].dataType.elementType
    if dictionary is None:
        dictionary = materialize(build_dictionary(both.select(F.explode("_both").alias("raw")), "raw"), "ids")
    a, b = dictionary.select(F.col("raw").alias("_a"), F.col("id").alias("_ia")), dictionary.select(F.col("raw").alias("_b"), F.col("id").alias("_ib"))
    out = both.select(F.col("_s").cast(kind).alias("_s"), F.col("_d").cast(kind).alias("_d"))
    out = out.join(a, F.col("_s") == F.col("_a")).join(b, F.col("_d") == F.col("_b"))
    return out.select(F.col("_ia").alias("src"), F.col("_ib").alias("dst")), dictionary


def decode_ids(labels: DataFrame, dictionary: DataFrame) -> DataFrame:
    """(node, component) back to the raw values."""
    a, b = dictionary.select(F.col("raw").alias("_a"), F.col("id").alias("_ia")), dictionary.select(F.col("raw").alias("_b"), F.col("id").alias("_ib"))
    out = labels.join(a, F.col("node") == F.col("_ia")).join(b, F.col("component") == F.col("_ib"))
    return out.select(F.col("_a").alias("node"), F.col("_b").alias("component"))
