"""Partition functions: a pseudo-random, even map of node ids to 0..rho-1, as a column expression.

The partition is a column of the data, not Spark's placement; that's why it mustn't equal Spark's own hash.
"""

from __future__ import annotations

from collections.abc import Callable, Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Partition = Callable[[Column], Column]


def by_hash(rho: int, seed: int = 0) -> Partition:
    return lambda v: F.pmod(F.xxhash64(v, F.lit(seed)), F.lit(rho)).cast("int")


def by_md5(rho: int, seed: int | None = None) -> Partition:
    """The same in any SQL engine: the first eight hexadecimal digits of the MD5 of the decimal id."""

    def xi(v: Column) -> Column:
        text = v.cast("string") if seed is None else F.concat(F.lit(f"{seed}:"), v.cast("string"))
        return F.pmod(F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long"), F.lit(rho)).cast("int")

    return xi


def by_map(table: Mapping[int, int], default: int = 0) -> Partition:
    """An explicit assignment, for small worked examples."""

    def xi(v: Column) -> Column:
        found = F.lit(default)
        for node, part in table.items():
            found = F.when(v == node, part).otherwise(found)
        return found.cast("int")

    return xi


def partition_balance(edges: DataFrame, xi: Partition) -> DataFrame:
    """Edges per subgraph, an edge belonging to the partition of its larger end: (p, n_edges)."""
    return edges.groupBy(xi(F.col("hi")).alias("p")).agg(F.count("*").alias("n_edges"))
