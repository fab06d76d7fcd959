"""Methods and steps on worked examples, special cases and random graphs."""
import os
import random
from decimal import Decimal

import numpy as np
import pytest

from starweave.api import connected_components
from starweave.functions import checks
from starweave.functions.partitioning import by_hash, by_map, by_md5
from starweave.operators.edges import canonical_edges
from starweave.operators.local_cc import least_reachable
from starweave.operators.stars import large_star, small_star
from starweave.plans.methods import METHODS, NotConverged, base, filtered, filtered_tau0, partition_aware
from starweave.plans.scratch import materialize

STAR = [(7, x) for x in (1, 2, 4, 8, 9, 10)]
HALVES = by_map({1: 0, 7: 0, 9: 0, 2: 1, 4: 1, 8: 1, 10: 1})
rng = random.Random(5)
GRAPHS = {
    "three": STAR + [(5, 11), (3, 6), (6, 12)],
    "dirty": [(1, 2), (2, 1), (1, 2), (3, 3), (4, 3)],
    "empty": [],
    "loop_only": [(3, 3)],
    "path": [(i, i + 1) for i in range(60)],
    "hub_low": [(0, i) for i in range(1, 200)],
    "hub_high": [(10_000, i) for i in range(200)],
    "pairs": [(2 * i, 2 * i + 1) for i in range(40)],
    "clique": [(i, j) for i in range(12) for j in range(i)],
    "negative": [(-5, 3), (3, -9), (-(2**63), 7)],
    "bridge": [(i, j) for i in range(8) for j in range(i)] + [(i, j) for i in range(20, 28) for j in range(20, i)] + [(7, 20)],
    "random": [(rng.randrange(150), rng.randrange(150)) for _ in range(130)],
}
OPTIONS = {"base": {"rho": 3}, "filtered_tau0": {"rho": 3}, "filtered": {"rho": 3, "tau": 15}, "alternating_split": {"rho": 4, "threshold": 4}}


def edges(spark, rows):
    return canonical_edges(spark.createDataFrame(rows, "src long, dst long"))


def expected(rows):
    rows = [r for r in rows if r[0] != r[1]]
    if not rows:
        return []
    a = np.array(rows, np.int64)
    return sorted(zip(*(x.tolist() for x in least_reachable(a[:, 0], a[:, 1]))))


def got(result):
    return sorted(map(tuple, result.labels.collect()))


def brute(rows):
    label = {x: x for r in rows for x in r}
    moved = True
    while moved:
        moved = False
        for a, b in rows:
            low = min(label[a], label[b])
            moved |= label[a] != low or label[b] != low
            label[a] = label[b] = low
    return sorted(label.items())


def test_local_union_find_against_brute_force():
    for seed in range(20):
        r = random.Random(seed)
        rows = [(r.randrange(-20, 40), r.randrange(-20, 40)) for _ in range(r.randrange(1, 60))]
        a = np.array(rows, np.int64)
        assert sorted(zip(*(x.tolist() for x in least_reachable(a[:, 0], a[:, 1])))) == brute(rows)


@pytest.mark.parametrize("method", METHODS)
@pytest.mark.parametrize("graph", ["three", "empty", "hub_high", "random"])
def test_methods_agree(spark, method, graph):
    e = materialize(edges(spark, GRAPHS[graph]))
    assert got(METHODS[method](e, **OPTIONS.get(method, {}))) == expected(GRAPHS[graph])


@pytest.mark.parametrize("graph", [g for g in GRAPHS if g not in ("three", "empty", "hub_high", "random")])
def test_filtered_on_special_cases(spark, graph):
    assert got(filtered_tau0(edges(spark, GRAPHS[graph]), rho=3)) == expected(GRAPHS[graph])


@pytest.mark.parametrize("options", [{"rho": 1}, {"rho": 100}, {"tau": 10}, {"tau": 10_000}, {"stop": "drained"}, {"finish": "pointer_doubling"}, {"strategy": "window"}, {"strategy": "collect"},
                                     {"larger": "semi"}, {"xi": by_md5(3)}, {"xi": by_map({}, 2)}, {"xi": by_hash(5, 9), "rho": 5}])
def test_options_leave_the_answer(spark, options):
    e = edges(spark, GRAPHS["random"])
    assert got(partition_aware(e, **({"rho": 3, "tau": 0} | options))) == expected(GRAPHS["random"])


def test_worked_trace(spark):
    r = partition_aware(edges(spark, STAR), HALVES, 2, tau=0, stop="drained")
    steps = [(s[3], s[4], *s[5:10]) for s in r.stats]
    assert steps == [(1, "large", 6, 6, 3, 0, 0), (1, "small", 6, 2, 2, 4, 0), (2, "large", 2, 2, 0, 0, 0), (2, "small", 2, 1, 0, 1, 0), (3, "large", 1, 1, 0, 0, 0), (3, "small", 1, 1, 0, 0, 0), (4, "large", 1, 0, 0, 0, 1)]
    assert sorted(map(tuple, r.forest.collect())) == [(2, 1), (4, 2), (7, 1), (8, 2), (9, 1), (10, 2)]


def test_one_step_at_the_hub(spark):
    e = edges(spark, STAR)
    large = sorted((r.hi, r.lo) for r in large_star(e, HALVES).edges.collect())
    assert large == [(7, 1), (7, 2), (7, 4), (8, 2), (9, 1), (10, 2)]
    small = sorted((r.hi, r.lo) for r in small_star(edges(spark, [(7, 1), (7, 2), (7, 4)]), HALVES).edges.collect())
    assert small == [(2, 1), (4, 2), (7, 1)]


def test_one_partition_is_the_plain_step(spark):
    e = edges(spark, GRAPHS["random"])
    for op in (large_star, small_star):
        assert checks.different(op(e, by_map({}, 0)).edges, op(e).edges).count() == 0


def test_invariants_of_the_filtered_method(spark):
    e, xi = materialize(edges(spark, GRAPHS["random"])), by_hash(3)
    r = filtered_tau0(e, xi=xi, rho=3)
    labels = materialize(r.labels)
    assert not checks.check_monotone(r)
    assert checks.check_final_size(r, e)
    for bad in (checks.check_forest(r.forest), checks.check_canonical(r.forest), checks.check_crossing(r.forest, labels, xi), checks.check_connectivity(e, r.forest)):
        assert bad.count() == 0
    inputs = [s[5] for s in r.stats]
    assert inputs == sorted(inputs, reverse=True)


def test_settled_sets(spark):
    """What is put aside: trees inside partitions in ``in``, partition-crossing star edges in ``cc``."""
    from starweave.plans.rounds import RoundStore, start

    e, xi = edges(spark, GRAPHS["random"]), by_hash(3)
    store = RoundStore(spark, "sets", 3, 0)
    out = start(e, store)
    for k in range(1, 12):
        out, _ = store.put(k, "large", lambda out=out: large_star(out, xi, True))
        if not store.edges:
            break
        out, _ = store.put(k, "small", lambda out=out: small_star(out, xi, True))
    inner, crossing = (store.read([p for p in store.settled if p.endswith(name)]) for name in ("in", "cc"))
    assert inner.count() and checks.check_same_partition(inner, xi).count() == 0 and checks.check_forest(inner).count() == 0
    assert crossing.count() and checks.check_same_partition(crossing, xi).count() == crossing.count()


def test_base_ends_in_local_stars_and_keeps_the_floor(spark):
    e, xi = materialize(edges(spark, GRAPHS["random"])), by_hash(3)
    r = base(e, xi=xi, rho=3)
    labels = materialize(r.labels)
    assert checks.check_local_stars(r.forest, labels, xi).count() == 0
    assert not checks.check_floor(r, labels) and not checks.check_monotone(r)


def test_threshold_saves_rounds(spark):
    e = materialize(edges(spark, GRAPHS["path"]))
    assert filtered(e, rho=3, tau=40).rounds < filtered_tau0(e, rho=3).rounds


def test_too_few_rounds_is_an_error(spark):
    for method, options in (("alternating", {}), ("filtered_tau0", {"rho": 3}), ("two_phase", {}), ("label_propagation", {})):
        with pytest.raises(NotConverged):
            METHODS[method](edges(spark, GRAPHS["path"]), max_rounds=1, **options)


def test_facade(spark):
    pairs = spark.createDataFrame([("b", "a"), ("c", "c"), (None, "a"), ("d", "e")], "src string, dst string")
    known = spark.createDataFrame([("a",), ("z",)], "v string")
    assert sorted(map(tuple, connected_components(pairs, vertices=known, rho=2).collect())) == [("a", "a"), ("b", "a"), ("c", "c"), ("d", "d"), ("e", "d"), ("z", "z")]
    numbers = spark.createDataFrame([(Decimal(10), Decimal(9)), (Decimal(11), Decimal(10))], "src decimal(20,0), dst decimal(20,0)")
    assert {(int(a), int(b)) for a, b in connected_components(numbers, rho=2).collect()} == {(9, 9), (10, 9), (11, 9)}
    loops = spark.createDataFrame([(3, 3), (1, 2)], "src int, dst int")
    assert sorted(map(tuple, connected_components(loops).collect())) == [(1, 1), (2, 1), (3, 3)]


def test_no_python_and_no_product_inside_the_loop(spark):
    for op in (large_star, small_star):
        plan = op(edges(spark, STAR), by_hash(3), True).edges._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan and "NestedLoop" not in plan


def test_load_is_more_even_by_partition(spark):
    """A hub's rows all meet in one reducer, or are split by the partition of the neighbour."""
    from starweave.plans.experiments import five_numbers, load_by_round, reducer_load, slope, scaling_by_load

    e = materialize(edges(spark, GRAPHS["hub_low"]))
    by_node, by_part = (five_numbers(reducer_load(e, 8, xi), "n_rows").first() for xi in (None, by_md5(32)))
    assert by_part.max_rows < by_node.max_rows
    steep, flat = (slope(scaling_by_load(e, (1, 2, 4, 8), xi), "workers", "busiest").first()[0] for xi in (by_md5(32), None))
    assert steep < flat < 0
    assert [r["round"] for r in load_by_round(e, 4, 2, by_md5(8), True).orderBy("round").collect()] == [1, 2]


@pytest.mark.parametrize("method, options", [("filtered_tau0", {"rho": 3}), ("alternating", {})])
def test_a_stopped_run_goes_on(spark, tmp_path, method, options):
    e, state = edges(spark, GRAPHS["random"]), str(tmp_path / "state")
    whole = METHODS[method](e, **options)
    with pytest.raises(NotConverged):
        METHODS[method](e, state=state, max_rounds=2, **options)
    rest = METHODS[method](e, state=state, **options)
    assert got(rest) == got(whole) == expected(GRAPHS["random"])
    assert [r[3:10] for r in rest.stats] == [r[3:10] for r in whole.stats]
    assert sum(r[10] for r in rest.stats[:4]) < sum(r[10] for r in whole.stats[:4])


def test_state_of_another_run_is_refused(spark, tmp_path):
    one, state = edges(spark, GRAPHS["random"]), str(tmp_path / "state")
    filtered_tau0(one, rho=3, state=state)
    assert got(filtered_tau0(one, rho=3, state=state)) == expected(GRAPHS["random"])
    for other, options in ((edges(spark, GRAPHS["three"]), {"rho": 3}), (one, {"rho": 4}), (one, {"rho": 3, "seed": 5}), (one, {"rho": 3, "stop": "drained"})):
        with pytest.raises(ValueError, match="another run"):
            filtered_tau0(other, state=state, **options)


@pytest.mark.parametrize("method", ["alternating", "alternating_split", "two_phase", "filtered_tau0", "label_propagation"])
def test_loops_leave_few_tables(spark, method):
    """However many rounds a path takes, only its input, its last tables and its settled edges stay."""
    from starweave.plans.scratch import shared_dir

    e = materialize(edges(spark, GRAPHS["path"]))
    root = shared_dir(spark).removeprefix("file:")
    before = set(os.listdir(root))
    r = METHODS[method](e, **OPTIONS.get(method, {}))
    assert got(r) == expected(GRAPHS["path"])
    left = set(os.listdir(root)) - before
    assert len(left) <= 4 and r.rounds > 4


def test_memory_of_a_task(spark):
    from starweave.plans import methods

    class Conf(dict):
        def get(self, key, default=None):
            return dict.get(self, key, default)

    class Frame:
        def __init__(self, **conf):
            self.sparkSession = self.sparkContext = self
            self.getConf = lambda: Conf({k.replace("_", "."): v for k, v in conf.items()})

    big = Frame(spark_master="spark://x", spark_executor_memory="8g", spark_executor_cores="4")
    assert methods.auto_tau(big) < 1_200_000  # a tenth of 8 GB, half of it, for each of four tasks
    assert methods.auto_tau(Frame(spark_master="spark://x", spark_executor_pyspark_memory="16g", spark_executor_cores="2")) == methods.TAU
    assert methods.auto_tau(Frame(spark_master="local[4]", spark_driver_memory="4g")) == (4 << 30) // 4 // methods.LOCAL_BYTES
