"""Hub copies: a node with many smaller-side links gets ``rho`` copies that share its neighbours.

Ids are encoded as ``id * (rho + 1) + copy``; copy 0 is the node, so copies sort right after their node.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from starweave.functions.partitioning import Partition, by_hash


def encode(edges: DataFrame, rho: int) -> DataFrame:
    """Ids must lie within 2^63 / (rho + 1); Spark's ANSI arithmetic raises an error beyond."""
    return edges.select((F.col("hi") * (rho + 1)).alias("hi"), (F.col("lo") * (rho + 1)).alias("lo"))


def base_of(node: Column, rho: int) -> Column:
    """The copied node's encoded id."""
    return node - F.pmod(node, F.lit(rho + 1))


def split_hubs(edges: DataFrame, rho: int, threshold: int, deal: Partition | None = None) -> DataFrame:
    """Spread the links to every node that has more than ``threshold`` of them over its copies.

    ``deal`` names a copy, 0 to rho - 1, by the larger end (None: a hash). Counts are by node over all its copies, and always spread anew over the node's own copies, so a copy is
    never copied. The list of hubs joins by shuffle or, where Spark finds it small, by broadcast.
    """
    base, own = base_of(F.col("lo"), rho), base_of(F.col("hi"), rho)
    rows = edges.select("hi", "lo", base.alias("base")).withColumn("inner", own == F.col("base"))
    hubs = rows.filter("not inner").groupBy("base").agg(F.count("*").alias("n")).filter(F.col("n") > threshold).select("base", F.lit(True).alias("hub"))
    rows = rows.join(hubs, "base", "left")
    copy = F.col("base") + (deal or by_hash(rho))(F.col("hi")) + 1
    spread = F.coalesce(F.col("hub"), F.lit(False)) & ~F.col("inner")
    moved = rows.select("hi", F.when(spread, copy).otherwise(F.col("lo")).alias("lo"), "base", spread.alias("spread"))
    links = moved.filter("spread").select(F.col("lo").alias("hi"), F.col("base").alias("lo"))
    return moved.select("hi", "lo").unionByName(links).distinct()


def held(rho: int):
    """At a copy whose least neighbour is its own node, links stay: a star would else move between a node
    and its copies for ever."""
    return lambda u, least: (F.pmod(u, F.lit(rho + 1)) != 0) & (least == base_of(u, rho))


def merge_copies(edges: DataFrame, rho: int) -> DataFrame:
    """Back to plain ids: copies become their node, links inside a node go."""
    exact = lambda c: F.expr(f"({c} - pmod({c}, {rho + 1}L)) div {rho + 1}L")
    out = edges.select(exact("hi").alias("a"), exact("lo").alias("b")).filter("a <> b")
    return out.select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).distinct()
