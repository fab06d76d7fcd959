"""One star step over all nodes: every neighbour of a node is re-linked to a smaller one.

A step reads edges (hi, lo) and writes edges (hi, lo, leaf, set_id). The neighbourhood is never gathered
in a list; what a step needs of it are minima by (node, partition), which combine map-side, and over these
by node, so a hub costs each task one row per partition it has seen. Targets are then joined back to the edges.

Large step, at u, for each larger neighbour v: link v to the least node of v's partition among u and its
neighbours, or, if that's v itself, to the least of all. Small step, at u, for each smaller neighbour and
u itself: the same. Without partitions (``xi`` None) these are the plain large-star and small-star.
The small step has no row for u itself; the edge from u to its least neighbour, which it would only
drop, stands for it.

With ``filtering``, edges that can't matter any more go to their own sets: ``in`` for a node whose one
neighbour is in its own partition, ``cc`` for a finished star. ``leaf`` tags an edge whose larger end has
no other neighbour; it holds from a small step to the next large step.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from starweave.functions.partitioning import Partition
from starweave.operators.edges import both_ways

Hold = Callable[[Column, Column], Column]
STRATEGIES = ("agg_join", "window", "collect")


@dataclass
class Step:
    """A step's lazy result, and the counters that fill when it is written once."""

    edges: DataFrame
    before: Observation
    after: Observation

    def counts(self) -> dict[str, int]:
        return {k: v or 0 for k, v in (self.before.get | self.after.get).items()}


def _part(xi: Partition | None, v: Column) -> Column:
    return F.lit(0) if xi is None else xi(v)


def _with_leaf(edges: DataFrame) -> DataFrame:
    return edges if "leaf" in edges.columns else edges.withColumn("leaf", F.lit(False))


#: Codes of the sets while repeats are dropped; the largest wins, and integers stay in hash aggregation.
SETS = ("cc", "in", "out")


def _routed(rows: DataFrame, modified: Column, filtering: bool) -> Step:
    """Count what changed, drop repeats (a tag once given stays), count what is left."""
    before, after = Observation(), Observation()
    rows = rows.observe(before, F.count("*").alias("input_rows"), F.sum(modified.cast("long")).alias("modified_edges"))
    if filtering:
        out = rows.groupBy("hi", "lo").agg(F.max("leaf").alias("leaf"), F.max("set_code").alias("set_code"))
        name = F.element_at(F.array(*[F.lit(x) for x in SETS]), F.col("set_code") + 1)
        out = out.select("hi", "lo", "leaf", name.alias("set_id"))
    else:
        out = rows.select("hi", "lo").distinct().withColumns({"leaf": F.lit(False), "set_id": F.lit("out")})
    one = lambda name: F.sum((F.col("set_id") == name).cast("long"))
    return Step(out.observe(after, one("out").alias("output_edges"), one("in").alias("case1_edges"), one("cc").alias("case2_edges")), before, after)


def _code(name: str) -> Column:
    return F.lit(SETS.index(name))


def _minima(seen: DataFrame, xi: Partition | None, by_part: dict[str, Column], by_node: dict[str, Column]) -> DataFrame:
    """Minima by (u, pv), and over them by u. There are at most rho rows per node left then, whatever its
    degree, so the window is safe for hubs."""
    keys = ["u"] if xi is None else ["u", "pv"]
    return seen.groupBy(*keys).agg(*[c.alias(n) for n, c in by_part.items()]).withColumns({n: c if xi is None else c.over(W.partitionBy("u")) for n, c in by_node.items()})


def large_star(edges: DataFrame, xi: Partition | None = None, filtering: bool = False, strategy: str = "agg_join", hold: Hold | None = None) -> Step:
    """``hold`` names nodes (by u and its least neighbour) that leave their links as they are."""
    edges = _with_leaf(edges)
    u, v, pv = F.col("u"), F.col("v"), F.col("pv")
    seen = both_ways(edges, "leaf").withColumn("pv", _part(xi, v))
    if strategy == "agg_join":
        over = (lambda c: c) if xi is None else F.min
        least = _minima(seen, xi, {"loc": F.min("v"), "tagged": F.min("leaf")}, {"glob": over(F.col("loc")), "all_leaf": over(F.col("tagged"))})
        mine = edges.select(F.col("lo").alias("u"), F.col("hi").alias("v")).withColumn("pv", _part(xi, v))
        rows = mine.join(least, ["u"] if xi is None else ["u", "pv"])
    elif strategy == "window":
        node, part = W.partitionBy("u"), W.partitionBy("u", "pv")
        rows = seen.repartition("u").withColumns({"loc": F.min("v").over(part), "glob": F.min("v").over(node), "all_leaf": F.min("leaf").over(node)}).filter(v > u)
    elif strategy == "collect":
        lists = seen.groupBy("u").agg(F.collect_set(F.struct("v", "pv", "leaf")).alias("near"))
        lists = lists.withColumns({"glob": F.array_min(F.transform("near", lambda x: x["v"])), "all_leaf": F.forall("near", lambda x: x["leaf"])})
        rows = lists.select("u", "glob", "all_leaf", F.inline("near"), F.col("near")).filter(v > u)
        rows = rows.withColumn("loc", F.expr("array_min(transform(filter(near, x -> x.pv = pv), x -> x.v))"))
    else:
        raise ValueError(f"strategy must be one of {STRATEGIES}")
    glob = F.least(F.col("glob"), u)
    loc = F.when(pv == _part(xi, u), F.least(F.col("loc"), u)).otherwise(F.col("loc"))
    finished = (u == glob) & F.col("all_leaf") if filtering else F.lit(False)
    stays = finished if hold is None else finished | hold(u, glob)
    target = F.when(stays, u).when(loc != v, loc).otherwise(glob)
    rows = rows.select(v.alias("hi"), target.alias("lo"), F.lit(False).alias("leaf"), F.when(finished, _code("cc")).otherwise(_code("out")).alias("set_code"), u.alias("was"))
    return _routed(rows, F.col("lo") != F.col("was"), filtering)


def small_star(edges: DataFrame, xi: Partition | None = None, filtering: bool = False, strategy: str = "agg_join", larger: str = "flag") -> Step:
    """``larger`` says how a node learns that it has larger neighbours: ``flag`` rows that ride the same
    aggregation, or a ``semi`` join with the distinct smaller ends."""
    u, v, pv = F.col("u"), F.col("v"), F.col("pv")
    mine = edges.select(F.col("hi").alias("u"), F.col("lo").alias("v")).withColumn("pv", _part(xi, v))
    own = F.when(pv == _part(xi, u), F.col("loc"))
    flags = edges.select(F.col("lo").alias("u"), F.lit(None).cast("long").alias("v"), F.lit(-1).alias("pv"), F.lit(True).alias("has_larger"))
    if strategy == "agg_join":
        seen = mine.withColumn("has_larger", F.lit(False))
        seen = seen.unionByName(flags) if filtering and larger == "flag" else seen
        if xi is None:
            least = _minima(seen, xi, {"loc": F.min("v"), "has_larger": F.max("has_larger")}, {"glob": F.col("loc"), "own": F.col("loc")})
        else:
            least = _minima(seen, xi, {"loc": F.min("v"), "larger_here": F.max("has_larger")}, {"glob": F.min("loc"), "own": F.min(own), "has_larger": F.max("larger_here")})
        least = least.filter(F.col("loc").isNotNull())
        if filtering and larger == "semi":
            above = edges.select(F.col("lo").alias("u")).distinct().withColumn("_above", F.lit(True))
            least = least.join(above, "u", "left").withColumn("has_larger", F.coalesce("_above", F.lit(False))).drop("_above")
        rows = mine.join(least, ["u"] if xi is None else ["u", "pv"])
    elif strategy == "window":
        node, part = W.partitionBy("u"), W.partitionBy("u", "pv")
        seen = mine.withColumn("has_larger", F.lit(False))
        seen = seen.unionByName(flags) if filtering else seen
        rows = seen.repartition("u").withColumns({"loc": F.min("v").over(part), "glob": F.min("v").over(node), "has_larger": F.max("has_larger").over(node)})
        rows = rows.withColumn("own", F.min(own).over(node)).filter(v.isNotNull())
    elif strategy == "collect":
        lists = mine.groupBy("u").agg(F.collect_set(F.struct("v", "pv")).alias("near"))
        above = edges.select(F.col("lo").alias("u")).distinct().withColumn("_above", F.lit(True))
        lists = lists.join(above, "u", "left").withColumns({"glob": F.array_min(F.transform("near", lambda x: x["v"])), "pu": _part(xi, u), "has_larger": F.coalesce("_above", F.lit(False))})
        lists = lists.withColumn("own", F.expr("array_min(transform(filter(near, x -> x.pv = pu), x -> x.v))"))
        rows = lists.select("u", "glob", "own", "has_larger", F.inline("near"), F.col("near"))
        rows = rows.withColumn("loc", F.expr("array_min(transform(filter(near, x -> x.pv = pv), x -> x.v))"))
    else:
        raise ValueError(f"strategy must be one of {STRATEGIES}")
    glob, loc = F.col("glob"), F.col("loc")
    itself = v == glob  # stands for u's own link
    last = itself & ~F.col("has_larger") if filtering else F.lit(False)
    rows = rows.select(
        F.when(itself, u).otherwise(v).alias("hi"), F.when(itself, F.coalesce("own", "glob")).when(loc != v, loc).otherwise(glob).alias("lo"),
        (last & F.col("own").isNull()).alias("leaf"), F.when(last & F.col("own").isNotNull(), _code("in")).otherwise(_code("out")).alias("set_code"), (~itself).alias("moved"))
    return _routed(rows, F.col("moved"), filtering)
