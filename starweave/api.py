"""The façade: components of any edge table, whatever the type of its ids."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starweave.functions.ids import decode_ids, encode_ids
from starweave.operators.edges import canonical_edges
from starweave.plans.methods import METHODS
from starweave.plans.rounds import Result

_NUMBERS = ("tinyint", "smallint", "int", "bigint")


def run(df: DataFrame, src: str = "src", dst: str = "dst", method: str = "filtered", **options) -> Result:
    """A method over numeric ids, with its statistics."""
    if method not in METHODS:
        raise ValueError(f"method must be one of {', '.join(METHODS)}")
    return METHODS[method](canonical_edges(df, src, dst), **options)


def connected_components(df: DataFrame, src: str = "src", dst: str = "dst", vertices: DataFrame | None = None, method: str = "filtered", **options) -> DataFrame:
    """(node, component) for every node of the edges and of ``vertices`` (one column): the least id of its component.

    Loops, repeats and reversed pairs don't matter; nodes known only from loops or ``vertices`` are components of
    their own. Ids that aren't integers are numbered in their own order first and given back in their own type.
    """
    kinds = dict(df.dtypes)
    numeric = kinds[src] in _NUMBERS and kinds[dst] in _NUMBERS
    own = df.filter(F.col(src) == F.col(dst)).select(F.col(src).alias("node"))
    if vertices is not None:
        own = own.union(vertices.select(F.col(vertices.columns[0]).alias("node")))
    if numeric:
        labels, own = run(df, src, dst, method, **options).labels, own.select(F.col("node").cast("long").alias("node"))
    else:
        coded, dictionary = encode_ids(df, src, dst)
        labels = decode_ids(run(coded, method=method, **options).labels, dictionary)
        own = own.select(F.col("node").cast(dictionary.schema["raw"].dataType).alias("node"))
    alone = own.dropna().distinct().join(labels.select("node"), "node", "left_anti")
    return labels.unionByName(alone.select("node", F.col("node").alias("component")))
