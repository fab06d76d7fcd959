"""The graph's canonical form: distinct edges (hi, lo) of long ids with hi > lo."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def as_edges(df: DataFrame, src: str, dst: str, nulls: str = "drop") -> DataFrame:
    """Pairs of long ids from any two columns. Null ends are dropped, or an error with ``nulls='error'``."""
    out = df.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"))
    if nulls == "drop":
        return out.dropna()
    if nulls != "error":
        raise ValueError(f"nulls must be 'drop' or 'error', not {nulls!r}")
    guard = F.coalesce("src", F.raise_error(F.lit("null edge end")).cast("long")), F.coalesce("dst", F.raise_error(F.lit("null edge end")).cast("long"))
    return out.select(guard[0].alias("src"), guard[1].alias("dst"))


def canonical_edges(df: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """Loops go; (a, b), (b, a) and repeats become one edge. One shuffle, combined map-side."""
    pairs = as_edges(df, src, dst).filter(F.col("src") != F.col("dst"))
    return pairs.select(F.greatest("src", "dst").alias("hi"), F.least("src", "dst").alias("lo")).distinct()


def nodes_of(edges: DataFrame) -> DataFrame:
    """Distinct ends of the edges as (node)."""
    return edges.select(F.explode(F.array("hi", "lo")).alias("node")).distinct()


def both_ways(edges: DataFrame, *more: str) -> DataFrame:
    """Each edge seen from either end: (u, v, ...)."""
    kept = [F.col(c) for c in more]
    ways = F.array(F.struct(F.col("hi").alias("u"), F.col("lo").alias("v"), *kept), F.struct(F.col("lo").alias("u"), F.col("hi").alias("v"), *kept))
    return edges.select(F.inline(ways))


def degree_stats(edges: DataFrame) -> DataFrame:
    """Degree of every node: (node, degree)."""
    return both_ways(edges).groupBy(F.col("u").alias("node")).agg(F.count("*").alias("degree"))
