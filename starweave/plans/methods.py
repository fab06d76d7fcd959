"""The methods: each maps a canonical edge table to (node, component), component being its least node."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from starweave.functions.partitioning import Partition, by_hash
from starweave.operators import hubs
from starweave.operators.components import finalize, labels_from_stars
from starweave.operators.edges import both_ways
from starweave.operators.local_cc import local_cc
from starweave.operators.stars import large_star, small_star
from starweave.plans.rounds import NotConverged, Result, RoundStore, described, start
from starweave.plans.scratch import Succession, materialize, ship

#: The most edges that are solved in one task, the bytes an edge takes there, and the edges a task of the closing
#: step is given.
TAU, LOCAL_BYTES, EDGES_PER_TASK = 20_000_000, 100, 4_000_000


def tasks_of(edges: DataFrame) -> int:
    return int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def _bytes(size: str, unit: int) -> int:
    """A memory setting; a bare number is in ``unit`` bytes."""
    text = size.strip().lower().rstrip("b")
    scale = {"k": 1 << 10, "m": 1 << 20, "g": 1 << 30, "t": 1 << 40}.get(text[-1:])
    return int(float(text[:-1]) * scale) if scale else int(float(text) * unit)


def python_memory(edges: DataFrame) -> int:
    """What the Python worker of one task may hold, as the array work runs there and not in the JVM: its share of
    ``spark.executor.pyspark.memory`` or, where that isn't set, of half of the executor's memory overhead (a tenth
    of its heap and 384 MB at least). In local mode the workers have the machine's memory beside the driver's heap: a
    quarter of that heap is taken."""
    conf = edges.sparkSession.sparkContext.getConf()
    master = conf.get("spark.master", "")
    if master.startswith("local[") or master == "local":
        return _bytes(conf.get("spark.driver.memory", "1g"), 1) // 4
    cores = max(1, int(conf.get("spark.executor.cores", "1")) // max(1, int(conf.get("spark.task.cpus", "1"))))
    if own := conf.get("spark.executor.pyspark.memory", None):
        return _bytes(own, 1 << 20) // cores
    heap = _bytes(conf.get("spark.executor.memory", "1g"), 1)
    factor = float(conf.get("spark.executor.memoryOverheadFactor", "0.1"))
    over = conf.get("spark.executor.memoryOverhead", None)
    return (_bytes(over, 1 << 20) if over else max(int(heap * factor), 384 << 20)) // 2 // cores


def auto_tau(edges: DataFrame) -> int:
    """TAU, or as many edges as a task's Python worker holds, if that's less."""
    return min(TAU, python_memory(edges) // LOCAL_BYTES)


def auto_rho(edges: DataFrame, n_edges: int) -> int:
    """As many partitions as shuffle tasks, and more where a task would get over EDGES_PER_TASK edges or more than its
    worker holds. Whole partitions share a task of the closing step where there are more of them than that."""
    return max(tasks_of(edges), -(-n_edges // max(1, min(EDGES_PER_TASK, python_memory(edges) // LOCAL_BYTES))))


def _shown(xi: Partition) -> str:
    """A partition function as text: its expression over a column."""
    return str(xi(F.col("v")))


def partition_aware(edges: DataFrame, xi: Partition | None = None, rho: int | None = None, filtering: bool = True, tau: int | None = None, stop: str = "no_change",
                    max_rounds: int = 200, strategy: str = "agg_join", finish: str = "union_find", larger: str = "flag", seed: int = 0, state: str | None = None, share: int | None = None) -> Result:
    """Star steps that link nodes to the least node of their own partition, then one independent pass per partition.

    ``filtering`` takes settled edges out of later rounds; with it, once at most ``tau`` edges are left they are
    solved in one task (0: never; None: as many as its memory holds). ``stop``: ``no_change`` ends when neither step modifies an edge, ``drained``
    (with filtering) when no edge is left. ``state``: a folder from which a stopped run goes on. ``share``: ``tau`` is
    the input's edges, as counted when they are written, over this.
    """
    if stop not in ("no_change", "drained") or (stop == "drained" and not filtering):
        raise ValueError("stop is 'no_change', or 'drained' with filtering")
    ship(edges.sparkSession)
    if share and (tau is not None or not filtering):
        raise ValueError("share stands for tau, and needs filtering")
    tau = None if share else auto_tau(edges) if tau is None else tau
    name = f"filtered_tau{'' if share or tau else '0'}" if filtering else "base"
    store = RoundStore(edges.sparkSession, name, rho or 0, tau or 0 if filtering else 0, state)
    store.same_run(edges, rho=rho, tau=f"1/{share}" if share else tau if filtering else 0, xi=f"hash:{seed}" if xi is None else _shown(xi), stop=stop, strategy=strategy, larger=larger)
    out = start(edges, store)
    if share:
        tau = store.tau = max(1, store.edges // share)
    rho = store.rho = rho or auto_rho(edges, store.edges)
    tasks = min(rho, auto_rho(edges, store.edges))
    xi = xi or by_hash(rho, seed)
    round_ = 0
    while store.edges:
        round_ += 1
        if round_ > max_rounds:
            raise NotConverged(f"{name}: {store.edges} edges after {max_rounds} rounds")
        if filtering and store.edges <= tau:
            began, came = time.time(), store.edges
            with described(edges.sparkSession, f"{name}, {round_}, local"):
                out = materialize(local_cc(out), "local")
            store.note(round_, "local", came, came, began)
            break
        out, one = store.put(round_, "large", lambda: large_star(out, xi, filtering, strategy))
        if not store.edges:
            break
        out, two = store.put(round_, "small", lambda: small_star(out, xi, filtering, strategy, larger))
        if stop == "no_change" and not one["modified_edges"] + two["modified_edges"]:
            break
    forest = out.select("hi", "lo").unionByName(store.settled_edges())
    return Result(finalize(forest, xi, tasks, finish), forest, store.rows, round_ + 1)


def alternating(edges: DataFrame, max_rounds: int = 200, strategy: str = "agg_join", state: str | None = None) -> Result:
    """Large-star and small-star in turn until neither modifies an edge."""
    store = RoundStore(edges.sparkSession, "alternating", 1, 0, state)
    store.same_run(edges, strategy=strategy)
    out, round_ = start(edges, store), 0
    while store.edges:
        round_ += 1
        if round_ > max_rounds:
            raise NotConverged(f"alternating: {store.edges} edges after {max_rounds} rounds")
        out, one = store.put(round_, "large", lambda: large_star(out, strategy=strategy))
        out, two = store.put(round_, "small", lambda: small_star(out, strategy=strategy))
        if not one["modified_edges"] + two["modified_edges"]:
            break
    return Result(labels_from_stars(out), out, store.rows, round_)


def two_phase(edges: DataFrame, max_rounds: int = 400, strategy: str = "agg_join", state: str | None = None) -> Result:
    """Large-star to a fixed point, then one small-star; again until the small-star modifies nothing."""
    store = RoundStore(edges.sparkSession, "two_phase", 1, 0, state)
    store.same_run(edges, strategy=strategy)
    out, round_ = start(edges, store), 0
    while store.edges:
        changed = 1
        while changed:
            round_ += 1
            if round_ > max_rounds:
                raise NotConverged(f"two_phase: {store.edges} edges after {max_rounds} rounds")
            out, got = store.put(round_, "large", lambda: large_star(out, strategy=strategy))
            changed = got["modified_edges"]
        out, got = store.put(round_, "small", lambda: small_star(out, strategy=strategy))
        if not got["modified_edges"]:
            break
    return Result(labels_from_stars(out), out, store.rows, round_)


def alternating_split(edges: DataFrame, rho: int = 100, threshold: int | None = None, max_rounds: int = 200, strategy: str = "agg_join", deal: Partition | None = None) -> Result:
    """Alternating with hub copies: after every step, nodes with over ``threshold`` links share them out to
    ``rho`` copies, by ``deal``; one closing round removes the copies. Degrees cost a pass a step, and edges may grow."""
    threshold = rho if threshold is None else threshold
    store = RoundStore(edges.sparkSession, "alternating_split", rho, 0)
    first, kept = start(edges, store), Succession("split")
    out = kept.put(hubs.split_hubs(hubs.encode(first, rho), rho, threshold, deal))
    before, round_ = _fingerprint(out), 0
    while store.edges:
        round_ += 1
        if round_ > max_rounds:
            raise NotConverged(f"alternating_split: {store.edges} edges after {max_rounds} rounds")
        for op in ("large", "small"):
            step = large_star(out, strategy=strategy, hold=hubs.held(rho)) if op == "large" else small_star(out, strategy=strategy)
            began, came = time.time(), store.edges
            plain, got = store.put(round_, op, lambda: step)
            with described(edges.sparkSession, f"alternating_split, {round_}, split"):
                out = kept.put(hubs.split_hubs(plain, rho, threshold, deal))
                after = _fingerprint(out)
            store.edges = after[0]
            store.rows[-1] = (*store.rows[-1][:5], came, after[0], got["modified_edges"], 0, 0, int(1000 * (time.time() - began)))
        if after == before:
            break
        before = after
    plain = hubs.merge_copies(out, rho)
    last, _ = store.put(round_ + 1, "cleanup", lambda: small_star(materialize(plain, "merged"), strategy=strategy))
    return Result(labels_from_stars(last), last, store.rows, round_ + 1)


def _fingerprint(edges: DataFrame) -> tuple:
    """Number of edges and two order-free sums over them; equal for equal edge sets."""
    mixed = lambda seed: F.sum(F.xxhash64("hi", "lo", F.lit(seed)).cast("decimal(38,0)"))
    return tuple(edges.agg(F.count("*"), mixed(1), mixed(2)).first())


def label_propagation(edges: DataFrame, max_rounds: int = 1000) -> Result:
    """Every node takes the least label among itself and its neighbours, until none changes: diameter rounds."""
    near, kept = materialize(both_ways(edges.select("hi", "lo")), "near"), Succession("labels")
    labels = kept.put(near.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("least")).select("node", F.least("node", "least").alias("component")))
    rows, round_ = [], 0
    while True:
        round_ += 1
        if round_ > max_rounds:
            raise NotConverged(f"label_propagation: {max_rounds} rounds")
        began, moved = time.time(), Observation()
        heard = near.join(labels.select(F.col("node").alias("v"), "component"), "v").groupBy(F.col("u").alias("node")).agg(F.min("component").alias("heard"))
        step = labels.join(heard, "node").observe(moved, F.sum((F.col("heard") < F.col("component")).cast("long")).alias("n"), F.count("*").alias("all"))
        labels = kept.put(step.select("node", F.least("component", "heard").alias("component")))
        n = moved.get["n"] or 0
        rows.append(("label_propagation", 1, 0, round_, "spread", moved.get["all"], moved.get["all"], n, 0, 0, int(1000 * (time.time() - began))))
        if not n:
            return Result(labels, labels.filter("node <> component").select(F.col("node").alias("hi"), F.col("component").alias("lo")), rows, round_)


def union_find_single(edges: DataFrame) -> Result:
    """The whole graph in one task; for graphs that fit one."""
    ship(edges.sparkSession)
    began = time.time()
    out = materialize(local_cc(edges), "local")
    return Result(labels_from_stars(out), out, [("union_find", 1, -1, 1, "local", None, None, 0, 0, 0, int(1000 * (time.time() - began)))], 1)


def filtered(edges: DataFrame, **options) -> Result:
    return partition_aware(edges, filtering=True, **options)


def filtered_tau0(edges: DataFrame, **options) -> Result:
    return partition_aware(edges, filtering=True, tau=0, **options)


def base(edges: DataFrame, **options) -> Result:
    return partition_aware(edges, filtering=False, **options)


METHODS = {"alternating": alternating, "alternating_split": alternating_split, "two_phase": two_phase, "base": base, "filtered_tau0": filtered_tau0,
           "filtered": filtered, "label_propagation": label_propagation, "union_find": union_find_single}
