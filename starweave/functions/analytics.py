"""Results around the components: sizes, the largest, reachability, contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def component_sizes(labels: DataFrame) -> DataFrame:
    return labels.groupBy("component").agg(F.count("*").alias("n_nodes"))


def component_count(labels: DataFrame) -> DataFrame:
    return labels.agg(F.count_if(F.col("node") == F.col("component")).alias("n_components"), F.count("*").alias("n_nodes"))


def size_histogram(labels: DataFrame) -> DataFrame:
    return component_sizes(labels).groupBy("n_nodes").agg(F.count("*").alias("n_components"))


def largest_components(labels: DataFrame, k: int) -> DataFrame:
    return component_sizes(labels).orderBy(F.desc("n_nodes"), "component").limit(k)


def same_component(labels: DataFrame, pairs: DataFrame) -> DataFrame:
    """(a, b, connected) for pairs (a, b); nodes without a label are connected to themselves alone."""
    one = labels.select(F.col("node").alias("a"), F.col("component").alias("ca"))
    two = labels.select(F.col("node").alias("b"), F.col("component").alias("cb"))
    out = pairs.join(one, "a", "left").join(two, "b", "left")
    return out.select("a", "b", (F.coalesce("ca", "a") == F.coalesce("cb", "b")).alias("connected"))


def subgraph(edges: DataFrame, labels: DataFrame, component: int) -> DataFrame:
    """The edges of one component."""
    inside = labels.filter(F.col("component") == component).select(F.col("node").alias("hi"))
    return edges.join(inside, "hi", "left_semi").select("hi", "lo")


def contract(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """Edges between the components that ``labels`` (of another graph, say) names: (hi, lo, n_edges)."""
    one = labels.select(F.col("node").alias("hi"), F.col("component").alias("ch"))
    two = labels.select(F.col("node").alias("lo"), F.col("component").alias("cl"))
    out = edges.join(one, "hi", "left").join(two, "lo", "left").select(F.coalesce("ch", "hi").alias("a"), F.coalesce("cl", "lo").alias("b")).filter("a <> b")
    return out.groupBy(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).agg(F.count("*").alias("n_edges"))
