"""From a forest of settled edges to one row per node: (node, component)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from starweave.functions.partitioning import Partition
from starweave.operators.local_cc import LABELS, stars
from starweave.plans.scratch import Succession, materialize, ship


def labels_from_stars(edges: DataFrame) -> DataFrame:
    """Stars (hi, lo), each non-root once, plus a row for every root."""
    links = edges.select(F.col("hi").alias("node"), F.col("lo").alias("component"))
    return links.unionByName(links.select(F.col("component").alias("node"), "component").distinct())


def finalize(edges: DataFrame, xi: Partition, tasks: int, mode: str = "union_find") -> DataFrame:
    """Labels of a forest whose partition-crossing edges all point at component minima.

    ``union_find``: an edge goes to the subgraph of its larger end; subgraphs are placed exactly (not hashed
    again) and solved independently, an expected (n-1)/tasks edges in each. ``pointer_doubling``: relational
    only, about log2(depth) joins, when a subgraph wouldn't fit a task.
    """
    if mode == "union_find":
        ship(edges.sparkSession)
        placed = edges.select("hi", "lo", F.pmod(xi(F.col("hi")), F.lit(tasks)).cast("int").alias("p")).repartitionById(tasks, F.col("p"))
        return labels_from_stars(materialize(placed.select("hi", "lo").mapInArrow(stars, LABELS), "labels"))
    if mode == "pointer_doubling":
        return labels_from_stars(pointer_doubling(edges))
    raise ValueError(f"no such mode: {mode}")


def pointer_doubling(edges: DataFrame) -> DataFrame:
    """Replace each parent by its parent until none has one; every node has one parent at most."""
    kept = Succession("pointers")
    links = kept.put(edges.select("hi", "lo"))
    while True:
        above = links.select(F.col("hi").alias("lo"), F.col("lo").alias("up"))
        moved = Observation()
        links = kept.put(links.join(above, "lo", "left").observe(moved, F.count("up").alias("n")).select("hi", F.coalesce("up", "lo").alias("lo")))
        if not moved.get["n"]:
            return links
