"""What must hold of the methods, as checks that return the rows that break it (none, if it holds)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starweave.functions.partitioning import Partition
from starweave.operators.edges import nodes_of
from starweave.operators.local_cc import local_cc
from starweave.plans.rounds import Result
from starweave.plans.scratch import ship


def different(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of either that the other lacks, with their side."""
    b = b.select(a.columns)
    return a.exceptAll(b).withColumn("side", F.lit("left")).unionByName(b.exceptAll(a).withColumn("side", F.lit("right")))


def check_canonical(edges: DataFrame) -> DataFrame:
    """Edges that point up or to themselves, and repeats."""
    return edges.groupBy("hi", "lo").agg(F.count("*").alias("n")).filter("hi <= lo or n > 1")


def check_connectivity(before: DataFrame, after: DataFrame) -> DataFrame:
    """Components of two small edge sets that differ."""
    ship(before.sparkSession)
    return different(local_cc(before), local_cc(after))


def check_forest(edges: DataFrame) -> DataFrame:
    """Nodes with more than one parent. With edges that point to smaller nodes, one parent each makes a forest."""
    return edges.groupBy("hi").agg(F.count("*").alias("n")).filter("n > 1")


def check_same_partition(edges: DataFrame, xi: Partition) -> DataFrame:
    """Edges that cross partitions."""
    return edges.filter(xi(F.col("hi")) != xi(F.col("lo")))


def check_local_stars(edges: DataFrame, labels: DataFrame, xi: Partition) -> DataFrame:
    """Edges, after the base method, that are neither to the least node of the component nor, inside a
    partition, to that partition's least node of the component."""
    own = edges.join(labels, edges["hi"] == labels["node"]).select("hi", "lo", "component", xi(F.col("hi")).alias("p"))
    least = labels.groupBy("component", xi(F.col("node")).alias("p")).agg(F.min("node").alias("least"))
    return own.join(least, ["component", "p"]).filter((F.col("lo") != F.col("component")) & (F.col("lo") != F.col("least")))


def check_crossing(edges: DataFrame, labels: DataFrame, xi: Partition) -> DataFrame:
    """Partition-crossing edges of a final forest that don't point at the least node of their component."""
    crossing = check_same_partition(edges, xi)
    return crossing.join(labels, crossing["hi"] == labels["node"]).filter(F.col("lo") != F.col("component"))


def check_floor(result: Result, labels: DataFrame) -> list[tuple]:
    """Rounds of an unfiltered method whose input is below the number of nodes that aren't least in their component."""
    floor = labels.filter("node <> component").count()
    return [r for r in result.stats if r[5] < floor]


def check_monotone(result: Result) -> list[tuple]:
    """Steps that gave more edges than they got. Hub copies may."""
    return [r for r in result.stats if r[6] > r[5]]


def check_final_size(result: Result, edges: DataFrame) -> bool:
    """Does the closing step get exactly as many edges as there are nodes beyond one per component?"""
    return result.forest.count() == nodes_of(edges).count() - result.labels.filter("node = component").count()
