"""The experiments: what each method costs, by round, threshold, data size and number of workers.

Times come from clocks around whole runs; loads and counts are exact and repeat. Run as a script, this prints
the tables of the README: ``python -m starweave.plans.experiments [sf_dir]``.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starweave.functions.partitioning import Partition
from starweave.operators import hubs
from starweave.operators.edges import both_ways, canonical_edges
from starweave.operators.stars import Step, large_star, small_star
from starweave.plans.methods import METHODS
from starweave.plans.rounds import described
from starweave.plans.scratch import Succession, materialize

#: The methods of the experiments, in the order of their tables.
COMPARED = ("alternating", "alternating_split", "base", "filtered_tau0", "filtered")
RUNS = "graph string, method string, parameter string, seconds double, rounds int, steps int, first_edges long, last_edges long, modified_edges long, case1_edges long, case2_edges long"


def place(*keys) -> object:
    """A reducer's number as an SQL engine can have it too: MD5 of the joined keys."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", *[k.cast("string") for k in keys])), 1, 8), 16, 10).cast("long")


def reducer_load(edges: DataFrame, reducers: int, xi: Partition | None = None) -> DataFrame:
    """(reducer, n_rows) of a large step whose rows are grouped by node or, with ``xi``, by node and partition."""
    rows = both_ways(edges)
    key = place(F.col("u")) if xi is None else place(F.col("u"), xi(F.col("v")))
    return rows.groupBy(F.pmod(key, F.lit(reducers)).alias("reducer")).agg(F.count("*").alias("n_rows"))


def five_numbers(values: DataFrame, column: str) -> DataFrame:
    q = F.percentile(column, F.array(*[F.lit(x) for x in (0.0, 0.25, 0.5, 0.75, 1.0)]))
    return values.agg(q.alias("q")).select(*[F.col("q")[i].alias(n) for i, n in enumerate(("min_rows", "q1", "median", "q3", "max_rows"))])


#: Hub copies for the first rounds: how many a node has, the links beyond which it has them, and what deals links to them.
Copies = tuple[int, int, Partition]


def _begin(edges: DataFrame, copies: Copies | None) -> DataFrame:
    """The first round's input."""
    edges = edges.select("hi", "lo")
    return (hubs.split_hubs(hubs.encode(edges, copies[0]), *copies) if copies else edges).withColumn("leaf", F.lit(False))


def _next(step: DataFrame, copies: Copies | None) -> DataFrame:
    """What a step's edges give the step after it."""
    out = step.filter("set_id = 'out'").select("hi", "lo", "leaf")
    return hubs.split_hubs(out, *copies).withColumn("leaf", F.lit(False)) if copies else out


def _large(edges: DataFrame, xi: Partition | None, filtering: bool, copies: Copies | None) -> Step:
    return large_star(edges, xi, filtering, hold=hubs.held(copies[0]) if copies else None)


def load_by_round(edges: DataFrame, reducers: int, rounds: int, xi: Partition | None = None, filtering: bool = False, copies: Copies | None = None) -> DataFrame:
    """Five-number summaries of the reducers' rows in the large step of each of the first rounds."""
    kept, tables = Succession("load"), []
    out = kept.put(_begin(edges, copies))
    for k in range(1, rounds + 1):
        tables.append(materialize(five_numbers(reducer_load(out, reducers, xi), "n_rows").withColumn("round", F.lit(k)), "load"))
        out = kept.put(_next(_large(out, xi, filtering, copies).edges, copies))
        out = kept.put(_next(small_star(out, xi, filtering).edges, copies))
    whole = tables[0]
    for t in tables[1:]:
        whole = whole.unionByName(t)
    return whole


STEPS = "round int, op string, input_edges long, output_edges long, modified_edges long, case1_edges long, case2_edges long"


def first_rounds(edges: DataFrame, rounds: int, xi: Partition | None = None, filtering: bool = False, copies: Copies | None = None) -> tuple[list[tuple], list[DataFrame]]:
    """Rows of STEPS for exactly the first rounds of a method, whether or not it would have ended before, and the edges
    (round, hi, lo) that each large step has put aside. Without ``xi`` the method is the alternating one; with ``copies``,
    that with hub copies, whose edges are counted after they are shared out."""
    out = materialize(_begin(edges, copies), "rounds")
    came, rows, aside = out.count(), [], []
    for k in range(1, rounds + 1):
        for op in ("large", "small"):
            made = _large(out, xi, filtering, copies) if op == "large" else small_star(out, xi, filtering)
            whole = materialize(made.edges, "rounds")
            got = made.counts()
            if op == "large":
                aside.append(whole.filter("set_id = 'cc'").select(F.lit(k).alias("round"), "hi", "lo"))
            out = _next(whole, copies)
            out = materialize(out, "rounds") if copies else out
            left = out.count() if copies else got["output_edges"]
            rows.append((k, op, came, left, got["modified_edges"], got["case1_edges"], got["case2_edges"]))
            came = left
    return rows, aside


def slope(points: DataFrame, x: str, y: str) -> DataFrame:
    """Least-squares slope of log(y) over log(x)."""
    return points.agg(F.regr_slope(F.log(F.col(y).cast("double")), F.log(F.col(x).cast("double"))).alias("slope"))


def scaling_by_load(edges: DataFrame, workers: Iterable[int], xi: Partition | None = None) -> DataFrame:
    """(workers, busiest): rows of the busiest of k workers; its slope is what even hashing lets a method scale by."""
    tables = [reducer_load(edges, k, xi).agg(F.max("n_rows").alias("busiest")).select(F.lit(k).alias("workers"), "busiest") for k in workers]
    whole = tables[0]
    for t in tables[1:]:
        whole = whole.unionByName(t)
    return whole


def timed(graph: str, edges: DataFrame, method: str, parameter: str = "", **options) -> tuple:
    """One row of RUNS: a method over canonical, materialized edges."""
    began = time.time()
    with described(edges.sparkSession, graph):
        result = METHODS[method](edges, **options)
        with described(edges.sparkSession, f"{method}, {result.rounds}, closing"):
            result.labels.write.format("noop").mode("overwrite").save()
    took, s = time.time() - began, result.stats
    total = lambda i: sum(r[i] or 0 for r in s)
    return graph, method, parameter, round(took, 3), result.rounds, len(s), s[0][5] if s else 0, s[-1][6] if s else 0, total(7), total(8), total(9)


def speedups(runs: DataFrame, against: str = "alternating_split") -> DataFrame:
    """(graph, method, speedup): times of ``against`` over a method's."""
    base = runs.filter(F.col("method") == against).select("graph", F.col("seconds").alias("of"))
    return runs.join(base, "graph").select("graph", "method", (F.col("of") / F.col("seconds")).alias("speedup"))


def _task_ends(spark: SparkSession, event_log: str) -> DataFrame:
    """(stage, run_ms, shuffle_written, shuffle_read, bytes_read, bytes_written) of every finished task of an event log."""
    metrics = ("struct<`Executor Run Time`: long, `Shuffle Write Metrics`: struct<`Shuffle Bytes Written`: long>, `Shuffle Read Metrics`: struct<`Remote Bytes Read`: long, `Local Bytes Read`: long>, "
               "`Input Metrics`: struct<`Bytes Read`: long>, `Output Metrics`: struct<`Bytes Written`: long>>")
    ended = spark.read.schema(f"Event string, `Stage ID` long, `Task Metrics` {metrics}").json(event_log).filter("Event = 'SparkListenerTaskEnd'")
    m = lambda path: F.col(f"`Task Metrics`.{path}")
    return ended.select(F.col("`Stage ID`").alias("stage"), m("`Executor Run Time`").alias("run_ms"), m("`Shuffle Write Metrics`.`Shuffle Bytes Written`").alias("shuffle_written"),
                        (m("`Shuffle Read Metrics`.`Remote Bytes Read`") + m("`Shuffle Read Metrics`.`Local Bytes Read`")).alias("shuffle_read"),
                        m("`Input Metrics`.`Bytes Read`").alias("bytes_read"), m("`Output Metrics`.`Bytes Written`").alias("bytes_written"))


MOVED = ("shuffle_written", "shuffle_read", "bytes_read", "bytes_written")


def _spread(tasks: DataFrame, *keys: str) -> DataFrame:
    q = F.percentile("run_ms", F.array(*[F.lit(x) for x in (0.0, 0.25, 0.5, 0.75, 1.0)]))
    out = tasks.groupBy(*keys).agg(F.count("*").alias("tasks"), q.alias("q"), *[F.sum(c).alias(c) for c in MOVED])
    return out.select(*keys, "tasks", *[F.col("q")[i].alias(n) for i, n in enumerate(("min_ms", "q1", "median", "q3", "max_ms"))], *MOVED)


def task_spread(spark: SparkSession, event_log: str) -> DataFrame:
    """Per stage of an event log: tasks, five numbers of their run times in ms, and bytes shuffled, read and written."""
    return _spread(_task_ends(spark, event_log), "stage")


def round_spread(spark: SparkSession, event_log: str) -> DataFrame:
    """Per step that ``described`` has named (graph, method, round, op): five numbers of the run times of its reducers, which
    are the tasks of stages that read an exchange, and the bytes that all its tasks have moved."""
    stages = spark.read.schema("Event string, `Stage Info` struct<`Stage ID`: long>, Properties map<string,string>").json(event_log).filter("Event = 'SparkListenerStageSubmitted'")
    step = F.split(F.element_at("Properties", "spark.job.description"), ", ")
    named = stages.select(F.col("`Stage Info`.`Stage ID`").alias("stage"), step.alias("step")).filter(F.size("step") == 4).distinct()
    keys = ("graph", "method", "round", "op")
    named = named.select("stage", *[F.col("step")[i].alias(k) for i, k in enumerate(keys)])
    tasks = _task_ends(spark, event_log).join(named, "stage")
    reducing = tasks.groupBy("stage").agg(F.sum("shuffle_read").alias("n")).filter("n > 0").select("stage")
    moved = tasks.groupBy(*keys).agg(*[F.sum(c).alias(c) for c in MOVED])
    spread = _spread(tasks.join(reducing, "stage"), *keys).drop(*MOVED)
    return moved.join(spread, list(keys), "left").select(*spread.columns, *MOVED).withColumn("round", F.col("round").cast("int"))


PUBLISHED = {"alternating_split": {"rho": 100}, "base": {"rho": 100}, "filtered_tau0": {"rho": 100}, "filtered": {"rho": 100, "tau": 20_000}}


#: A threshold of a share of a graph's edges, so that ``filtered`` has distributed rounds on each.
TAU_SHARE = 10


def session(cores: int, **conf: str) -> SparkSession:
    builder = SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", cores).config("spark.ui.enabled", "false").config("spark.driver.memory", "8g")
    spark = builder.config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def show(row: tuple) -> None:
    print(*row, sep=", ", flush=True)


def tables(sf_dir: str, graphs: Iterable[str], build: Callable, cores: int) -> None:
    """All methods on each graph; the first graph over thresholds; random graphs of growing size."""
    from starweave.sources.rmat import rmat

    spark = session(cores)
    print(RUNS.replace(" string", "").replace(" double", "").replace(" int", "").replace(" long", ""))
    held = {g: materialize(canonical_edges(build(g)(spark, sf_dir)), "graph") for g in graphs}
    timed("warm-up", next(iter(held.values())), "filtered_tau0", rho=8)
    for g, edges in held.items():
        for method in COMPARED:
            show(timed(g, edges, method, **PUBLISHED.get(method, {})))
    first, edges = next(iter(held.items()))
    for tau in (0, 200, 2_000, 20_000, 200_000, 2_000_000):
        show(timed(first, edges, "filtered", f"tau={tau}", rho=100, tau=tau) if tau else timed(first, edges, "filtered_tau0", "tau=0", rho=100))
    for scale in (10, 12, 14, 16):
        edges = materialize(canonical_edges(rmat(spark, scale)), "rmat")
        for method in COMPARED:
            show(timed(f"rmat_{scale}", edges, method, **PUBLISHED.get(method, {})))
    spark.stop()


def on_all(sf_dir: str, graphs: Iterable[str], build: Callable, cores: int) -> None:
    """Rounds and speedups of all methods on each graph; ``filtered`` once with a tenth of the edges as its threshold and
    once, as ``filtered_local``, with its default, which solves a graph of this size in one task."""
    spark = session(cores)
    warm = False
    print("graph, edges, method, seconds, rounds, speedup")
    for g in graphs:
        edges = materialize(canonical_edges(build(g)(spark, sf_dir)), "graph")
        n = edges.count()
        if not warm:
            warm = bool(timed("warm-up", edges, "filtered_tau0", rho=cores))
        of = None
        for shown in ("alternating_split", "alternating", "base", "filtered_tau0", "filtered", "filtered_local"):
            options = {"alternating": {}, "filtered": {"rho": 100, "tau": max(1, n // TAU_SHARE)}}.get(shown, {"rho": 100})
            row = timed(g, edges, shown.removesuffix("_local"), **options)
            of = of or row[3]
            show((g, n, shown, row[3], row[4], round(of / row[3], 2)))
    spark.stop()


def logged(sf_dir: str, g: str, build: Callable, cores: int) -> None:
    """Task times and bytes by round for the four methods of the load experiment, from the session's own event log.
    ``rmat_<scale>`` names a random graph. Small exchanges aren't coalesced here, so that each reducer is a task."""
    from pathlib import Path
    from tempfile import TemporaryDirectory

    from starweave.sources.rmat import rmat

    with TemporaryDirectory() as log:
        spark = session(cores, **{"spark.eventLog.enabled": "true", "spark.eventLog.dir": f"file:{log}", "spark.eventLog.compress": "false", "spark.eventLog.rolling.enabled": "false",
                                    "spark.sql.adaptive.coalescePartitions.enabled": "false"})
        made = rmat(spark, int(g.removeprefix("rmat_"))) if g.startswith("rmat_") else build(g)(spark, sf_dir)
        edges = materialize(canonical_edges(made), "graph")
        timed("warm-up", edges, "filtered_tau0", rho=cores)
        for method in ("alternating", "alternating_split", "base", "filtered_tau0"):
            timed(g, edges, method, **PUBLISHED.get(method, {}))
        spark.stop()
        spark = session(cores)
        found = round_spread(spark, str(next(p for p in Path(log).iterdir() if not p.name.startswith(".")))).filter(F.col("graph") == g)
        print(*found.columns, sep=", ")
        for row in found.orderBy("graph", "method", "round", F.array_position(F.array(*[F.lit(x) for x in ("large", "small", "split", "local", "cleanup", "closing")]), F.col("op"))).collect():
            show(tuple(row))
        spark.stop()


def workers(sf_dir: str, g: str, build: Callable, methods: Iterable[str], counts: Iterable[int]) -> None:
    """The same graph on 1, 2, ... cores, a session each, and the slope of log time over log cores."""
    points: dict[str, list[tuple[int, float]]] = {m: [] for m in methods}
    for cores in counts:
        spark = session(cores)
        edges = materialize(canonical_edges(build(g)(spark, sf_dir)), "graph")
        timed("warm-up", edges.limit(1000), "filtered_tau0", rho=8)
        for m in methods:
            row = timed(g, edges, m, f"cores={cores}", **({"rho": 100, "tau": 200_000} if m == "filtered" else PUBLISHED.get(m, {})))
            points[m].append((cores, row[3]))
            show(row)
        if cores == max(counts):
            for m, p in points.items():
                found = slope(spark.createDataFrame(p, "cores int, seconds double"), "cores", "seconds").first()[0]
                print(f"slope, {m}, {found:.2f}", flush=True)
        spark.stop()


def main(args: list[str]) -> None:
    """``[sf_dir] [cores] [graphs]``, ``[sf_dir] graphs [graphs]``, ``[sf_dir] log [graph]``, or
    ``[sf_dir] workers [graph] [methods] [cores,cores,...]``."""
    from starweave.sources.graphs import GRAPHS

    args = [*args, *("/root/testdata/sf0.1", "8", "", "", "")[len(args) :]]
    build = lambda g: GRAPHS[g].build
    if args[1] == "workers":
        workers(args[0], args[2] or "g01", build, (args[3] or ",".join(COMPARED)).split(","), [int(c) for c in (args[4] or "1,2,4,8").split(",")])
    elif args[1] == "graphs":
        on_all(args[0], args[2].split(",") if args[2] else list(GRAPHS), build, 8)
    elif args[1] == "log":
        logged(args[0], args[2] or "g05", build, 8)
    else:
        tables(args[0], (args[2] or "g01,g03,g04,g05,g06").split(","), build, int(args[1]))


if __name__ == "__main__":
    import sys

    main(sys.argv[1:])
