"""Queries by name, and for each the SQL that must give the same rows."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from starweave.functions import analytics, checks
from starweave.functions.ids import build_dictionary
from starweave.functions.partitioning import by_md5, partition_balance
from starweave.operators import hubs
from starweave.operators.edges import canonical_edges, degree_stats
from starweave.operators.stars import Step, large_star, small_star
from starweave.plans import experiments
from starweave.plans.methods import METHODS, Result
from starweave.plans.scratch import materialize
from starweave.sources.graphs import DICTIONARY_SQL, GRAPHS, page_host_names
from starweave.sources.rmat import rmat, rmat_sql
from starweave.sources.tables import load
from starweave.workloads import sql

Query = Callable[[SparkSession, str], DataFrame]
#: Partitions of the small local runs, and thresholds: of most queries, of whole graphs (a share of their edges, so that there are
#: distributed rounds at any size), and of the smaller graphs behind the façade and the stream.
RHO, TAU, TAU_SHARE, TAU_SMALL = 8, 1000, 10, 20
ROUNDS, REDUCERS = 3, 16
SPREAD = ("g03", "g05", "g06")
OPTIONS = {"alternating_split": {"rho": RHO}, "base": {"rho": RHO}, "filtered_tau0": {"rho": RHO}, "filtered": {"rho": RHO, "tau": TAU}}
SHORT = {"filtered": "filtered_tau", "label_propagation": "label_prop"}


def edges_of(spark: SparkSession, sf_dir: str, g: str) -> DataFrame:
    return canonical_edges(GRAPHS[g].build(spark, sf_dir))


def solve(spark: SparkSession, sf_dir: str, g: str, method: str = "filtered", **options) -> Result:
    return METHODS[method](edges_of(spark, sf_dir, g), **(OPTIONS.get(method, {}) | options))


def labels(spark: SparkSession, sf_dir: str, g: str, method: str = "filtered", **options) -> DataFrame:
    return solve(spark, sf_dir, g, method, **options).labels


def labels_after_rounds(spark: SparkSession, sf_dir: str, g: str) -> Result:
    """The filtered method with a threshold of a tenth of the graph's edges: its first steps are distributed ones."""
    return METHODS["filtered"](edges_of(spark, sf_dir, g), rho=RHO, share=TAU_SHARE)


def component_queries() -> dict[str, tuple[Query, str]]:
    out: dict[str, tuple[Query, str]] = {}
    for g, graph in GRAPHS.items():
        out[f"cc_filtered_{graph.name}"] = (lambda s, d, g=g: labels_after_rounds(s, d, g).labels, sql.components(graph.sql))
    for g in SPREAD:
        for m in METHODS:
            out[f"cc_{SHORT.get(m, m)}_{g}"] = (lambda s, d, g=g, m=m: labels(s, d, g, m), sql.components(GRAPHS[g].sql))
    variants = {"rho1": {"rho": 1, "tau": 0}, "rho100": {"rho": 100, "tau": 0}, "drained": {"tau": 0, "stop": "drained"}, "window": {"tau": 0, "strategy": "window"}, "collect": {"tau": 0, "strategy": "collect"},
                "pointer": {"tau": 0, "finish": "pointer_doubling"}, "semi": {"tau": 0, "larger": "semi"}, "xi_md5": {"tau": 0, "xi": by_md5(RHO)}, "tau_large": {"tau": 20_000_000}}
    for name, options in variants.items():
        out[f"cc_filtered_{name}_g04"] = (lambda s, d, o=options: labels(s, d, "g04", "filtered", **o), sql.components(GRAPHS["g04"].sql))
    return out


def _one_step(spark: SparkSession, sf_dir: str, g: str, op: str) -> Step:
    edges, xi = edges_of(spark, sf_dir, g), by_md5(RHO) if op.startswith("pa_") else None
    filtered = op.endswith("filtered")
    if filtered:
        degrees = degree_stats(edges)
        edges = edges.join(degrees, edges["hi"] == degrees["node"]).select("hi", "lo", (F.col("degree") == 1).alias("leaf"))
    return (large_star if "large" in op else small_star)(edges, xi, filtered)


def _step(spark: SparkSession, sf_dir: str, g: str, op: str) -> DataFrame:
    step = _one_step(spark, sf_dir, g, op).edges
    return step if op.endswith("filtered") else step.select("hi", "lo")


def _modified(spark: SparkSession, sf_dir: str, g: str, op: str) -> DataFrame:
    step = _one_step(spark, sf_dir, g, op)
    step.edges.write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(step.counts()["modified_edges"],)], "modified_edges long")


def step_queries() -> dict[str, tuple[Query, str]]:
    out: dict[str, tuple[Query, str]] = {}
    for g in ("g03", "g05"):
        for op in ("large", "small", "pa_large", "pa_small", "pa_large_filtered", "pa_small_filtered"):
            out[f"step_{op}_{g}"] = (lambda s, d, g=g, op=op: _step(s, d, g, op), sql.step(GRAPHS[g].sql, op, RHO))
            out[f"modified_{op}_{g}"] = (lambda s, d, g=g, op=op: _modified(s, d, g, op), sql.step(GRAPHS[g].sql, op, RHO, counted=True))
    small = sql.step(GRAPHS["g03"].sql, "pa_small_filtered", RHO)
    out["case1_round1_g03"] = (lambda s, d: _step(s, d, "g03", "pa_small_filtered").groupBy("set_id").agg(F.count("*").alias("n_edges")), f"SELECT set_id, count(*) AS n_edges FROM ({small}) GROUP BY set_id")
    return out


def round_queries() -> dict[str, tuple[Query, str]]:
    """Input, replaced and put-aside edges of the first rounds, by method and graph."""
    out: dict[str, tuple[Query, str]] = {}
    copies = (RHO, RHO, by_md5(RHO))
    how = {"alternating": (None, False), "alternating_split": (None, False, copies), "base": (by_md5(RHO), False), "filtered_tau0": (by_md5(RHO), True)}

    def counts(s: SparkSession, d: str, g: str, m: str) -> DataFrame:
        return s.createDataFrame(experiments.first_rounds(edges_of(s, d, g), ROUNDS, *how[m])[0], experiments.STEPS)

    def finished(s: SparkSession, d: str, g: str) -> DataFrame:
        aside = experiments.first_rounds(edges_of(s, d, g), ROUNDS, *how["filtered_tau0"])[1]
        return reduce(DataFrame.unionByName, aside)

    for g in ("g01", "g04", "g06"):
        for m in how:
            out[f"round_edges_{m}_{g}"] = (lambda s, d, g=g, m=m: counts(s, d, g, m), sql.round_edges(GRAPHS[g].sql, m, RHO, ROUNDS))

    def needed(s: SparkSession, d: str, g: str) -> DataFrame:
        edges = materialize(edges_of(s, d, g), g)
        options = {"alternating": {}, "base": {"rho": RHO, "xi": by_md5(RHO)}, "filtered_tau0": {"rho": RHO, "xi": by_md5(RHO)}}
        return s.createDataFrame([(m, METHODS[m](edges, **o).rounds) for m, o in options.items()], "method string, rounds int")

    for g in ("g02", "g03", "g05", "g08", "g09", "g12"):
        each = [sql.rounds_needed(GRAPHS[g].sql, m, RHO, 2 * ROUNDS + 2) for m in ("alternating", "base", "filtered_tau0")]
        out[f"rounds_needed_{g}"] = (lambda s, d, g=g: needed(s, d, g), " UNION ALL ".join(f"SELECT * FROM ({x})" for x in each))
    for m in how:
        out[f"load_by_round_{m}_g05"] = (lambda s, d, m=m: experiments.load_by_round(edges_of(s, d, "g05"), REDUCERS, ROUNDS, *how[m]), sql.load_by_round(GRAPHS["g05"].sql, m, RHO, ROUNDS, REDUCERS))
    split = lambda s, d: hubs.split_hubs(hubs.encode(edges_of(s, d, "g05"), RHO), *copies)
    split_sql = sql.split(sql.encoded(GRAPHS["g05"].sql, RHO), RHO, RHO)
    out["hub_split_g05"] = (split, split_sql)
    out["hub_merge_g05"] = (lambda s, d: hubs.merge_copies(split(s, d), RHO), sql.merged(split_sql, RHO))
    for g in ("g03", "g04"):
        out[f"case2_edges_{g}"] = (lambda s, d, g=g: finished(s, d, g), sql.case2_edges(GRAPHS[g].sql, RHO, ROUNDS))
    return out


def _xi_sql(v: str, rho: int) -> str:
    return sql.XI.format(v=v, rho=rho)


def _load_sql(raw: str, reducers: int, pa: bool) -> str:
    key = f"u || ':' || {_xi_sql('v', RHO)}" if pa else "u::VARCHAR"
    return f"""SELECT ('0x' || substr(md5({key}), 1, 8))::BIGINT % {reducers} AS reducer, count(*) AS n_rows
FROM (SELECT hi AS u, lo AS v FROM ({sql.canonical(raw)}) UNION ALL SELECT lo, hi FROM ({sql.canonical(raw)})) GROUP BY 1"""


def _slope_sql(raw: str, pa: bool) -> str:
    points = " UNION ALL ".join(f"SELECT {k} AS workers, max(n_rows) AS busiest FROM ({_load_sql(raw, k, pa)})" for k in WORKERS)
    return f"SELECT round(regr_slope(ln(busiest), ln(workers)), 6) AS slope FROM ({points})"


WORKERS = (1, 2, 4, 8, 16, 32)


def measure_queries() -> dict[str, tuple[Query, str]]:
    g5, g1 = GRAPHS["g05"].sql, GRAPHS["g01"].sql
    out: dict[str, tuple[Query, str]] = {}
    for name, pa in (("node", False), ("partition", True)):
        xi = by_md5(RHO) if pa else None
        out[f"load_per_{name}_g05"] = (lambda s, d, xi=xi: experiments.reducer_load(edges_of(s, d, "g05"), REDUCERS, xi), _load_sql(g5, REDUCERS, pa))
        out[f"load_spread_per_{name}_g05"] = (lambda s, d, xi=xi: experiments.five_numbers(experiments.reducer_load(edges_of(s, d, "g05"), REDUCERS, xi), "n_rows"),
                                              f"SELECT quantile_cont(n_rows, 0.0)::DOUBLE AS min_rows, quantile_cont(n_rows, 0.25)::DOUBLE AS q1, quantile_cont(n_rows, 0.5)::DOUBLE AS median, quantile_cont(n_rows, 0.75)::DOUBLE AS q3, quantile_cont(n_rows, 1.0)::DOUBLE AS max_rows FROM ({_load_sql(g5, REDUCERS, pa)})")
        out[f"scaling_slope_per_{name}_g05"] = (lambda s, d, xi=xi: experiments.slope(experiments.scaling_by_load(materialize(edges_of(s, d, "g05"), "g05"), WORKERS, xi), "workers", "busiest").select(F.round("slope", 6).alias("slope")), _slope_sql(g5, pa))
    out["degree_top_g05"] = (lambda s, d: degree_stats(edges_of(s, d, "g05")).orderBy(F.desc("degree"), "node").limit(10),
                             f"SELECT node, count(*) AS degree FROM (SELECT unnest([hi, lo]) AS node FROM ({sql.canonical(g5)})) GROUP BY node ORDER BY degree DESC, node LIMIT 10")
    out["xi_balance_g01"] = (lambda s, d: partition_balance(edges_of(s, d, "g01"), by_md5(RHO)), f"SELECT {_xi_sql('hi', RHO)}::INT AS p, count(*) AS n_edges FROM ({sql.canonical(g1)}) GROUP BY 1")
    return out


def _isolated(spark: SparkSession, sf_dir: str) -> DataFrame:
    from starweave.api import connected_components

    edges = GRAPHS["g07"].build(spark, sf_dir)
    whole = connected_components(edges, vertices=load(spark, sf_dir, "events").select("event_id"), rho=RHO, tau=TAU_SMALL)
    return whole.groupBy("component").agg(F.count("*").alias("n")).filter("n = 1").select(F.col("component").alias("node"))


def _sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    from starweave.api import connected_components

    whole = connected_components(GRAPHS["g07"].build(spark, sf_dir), vertices=load(spark, sf_dir, "events").select("event_id"), rho=RHO, tau=TAU_SMALL)
    events = load(spark, sf_dir, "events").select("event_id", "user_id")
    return whole.join(events, whole["node"] == events["event_id"]).groupBy("component").agg(F.max("user_id").alias("user_id"), F.count("*").alias("n_events")).groupBy("user_id").agg(F.count("*").alias("n_sessions"), F.max("n_events").alias("longest"))


def _pages_by_host(spark: SparkSession, sf_dir: str) -> DataFrame:
    from starweave.api import connected_components

    return connected_components(page_host_names(spark, sf_dir), "page", "host", rho=RHO, tau=TAU_SMALL)


def _pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every part with another of the whole table: seven times its key, round the number of parts."""
    parts = load(spark, sf_dir, "part").select("p_partkey")
    pairs = parts.select(F.col("p_partkey").alias("a"), (F.col("p_partkey") * 7 % F.lit(parts.count())).alias("b"))
    return analytics.same_component(labels(spark, sf_dir, "g04"), pairs)


def result_queries() -> dict[str, tuple[Query, str]]:
    g4, g7, g9, g3 = (GRAPHS[g].sql for g in ("g04", "g07", "g09", "g03"))
    cc4 = f"SELECT component, count(*) AS n_nodes FROM ({sql.components(g4)}) GROUP BY component"
    gaps = "SELECT user_id, ts, event_id, sum((prev IS NULL OR ts - prev > INTERVAL 6 HOURS)::INT) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sess FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM events)"
    return {
        "component_sizes": (lambda s, d: analytics.component_sizes(labels(s, d, "g04")), cc4),
        "component_count": (lambda s, d: analytics.component_count(labels(s, d, "g04")), f"SELECT count(*) FILTER (node = component) AS n_components, count(*) AS n_nodes FROM ({sql.components(g4)})"),
        "size_histogram": (lambda s, d: analytics.size_histogram(labels(s, d, "g04")), f"SELECT n_nodes, count(*) AS n_components FROM ({cc4}) GROUP BY n_nodes"),
        "largest_components": (lambda s, d: analytics.largest_components(labels(s, d, "g04"), 5), f"{cc4} ORDER BY n_nodes DESC, component LIMIT 5"),
        "same_component_pairs": (_pairs, f"WITH cc AS ({sql.components(g4)}) SELECT a, b, coalesce(x.component, a) = coalesce(y.component, b) AS connected FROM (SELECT p_partkey AS a, p_partkey * 7 % (SELECT count(*) FROM part) AS b FROM part) LEFT JOIN cc x ON x.node = a LEFT JOIN cc y ON y.node = b"),
        "contracted_edges": (lambda s, d: analytics.contract(edges_of(s, d, "g01"), labels(s, d, "g03")),
                             f"WITH cc AS ({sql.components(g3)}), e AS (SELECT coalesce(x.component, hi) AS a, coalesce(y.component, lo) AS b FROM ({sql.canonical(GRAPHS['g01'].sql)}) LEFT JOIN cc x ON x.node = hi LEFT JOIN cc y ON y.node = lo) "
                             "SELECT greatest(a, b) AS hi, least(a, b) AS lo, count(*) AS n_edges FROM e WHERE a <> b GROUP BY ALL"),
        "component_subgraph": (lambda s, d: analytics.subgraph(edges_of(s, d, "g05"), labels(s, d, "g05"), 0), f"SELECT hi, lo FROM ({sql.canonical(GRAPHS['g05'].sql)}) JOIN ({sql.components(GRAPHS['g05'].sql)}) ON node = hi WHERE component = 0"),
        "forest_size_g04": (lambda s, d: solve(s, d, "g04", "filtered_tau0").forest.agg(F.count("*").alias("n_edges"), F.countDistinct("hi").alias("n_children")),
                            f"SELECT count(*) FILTER (node <> component) AS n_edges, count(*) FILTER (node <> component) AS n_children FROM ({sql.components(g4)})"),
        "isolated_vertices": (_isolated, f"SELECT event_id AS node FROM events WHERE event_id NOT IN (SELECT src FROM ({g7}) UNION SELECT dst FROM ({g7}))"),
        "sessions_via_cc": (_sessions, f"SELECT user_id, count(*) AS n_sessions, max(n) AS longest FROM (SELECT user_id, sess, count(*) AS n FROM ({gaps}) GROUP BY ALL) GROUP BY user_id"),
        "dup_clusters_via_cc": (lambda s, d: analytics.component_sizes(labels(s, d, "g08")), "SELECT min(doc_id) AS component, count(*) AS n_nodes FROM documents GROUP BY md5(text) HAVING count(*) > 1"),
        "line_clusters_via_cc": (lambda s, d: analytics.component_sizes(labels(s, d, "g09")), f"SELECT component, count(*) AS n_nodes FROM ({sql.components(g9)}) GROUP BY component"),
        "string_ids_g12": (_pages_by_host, f"WITH d AS ({DICTIONARY_SQL}), cc AS ({sql.components(GRAPHS['g12'].sql)}) SELECT a.raw AS node, b.raw AS component FROM cc JOIN d a ON a.id = node JOIN d b ON b.id = component"),
    }


def graph_queries() -> dict[str, tuple[Query, str]]:
    out: dict[str, tuple[Query, str]] = {f"edges_{g}": (lambda s, d, g=g: edges_of(s, d, g), sql.canonical(graph.sql)) for g, graph in GRAPHS.items()}
    out["rmat_edges_10"] = (lambda s, d: rmat(s, 10, 2), rmat_sql(10, 2))
    out["encode_ids_g12"] = (lambda s, d: build_dictionary(page_host_names(s, d).select(F.explode(F.array("page", "host")).alias("raw")), "raw"), DICTIONARY_SQL)
    return out


def _ts(df: DataFrame) -> DataFrame:
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def _windows(spark: SparkSession, sf_dir: str, *size: str) -> DataFrame:
    events = _ts(load(spark, sf_dir, "events"))
    return events.groupBy(F.window("ts", *size).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_timestamp("w.start").alias("starts"), "event_type", "n")


def around_queries() -> dict[str, tuple[Query, str]]:
    e3, e5 = sql.canonical(GRAPHS["g03"].sql), sql.canonical(GRAPHS["g05"].sql)
    t = load
    hour = "epoch(ts)::BIGINT"

    def asof(s: SparkSession, d: str) -> DataFrame:
        """Both kinds in one stream by time; each purchase takes the last view up to it. A row is made per event, not per pair."""
        both = t(s, d, "events").filter("event_type in ('view', 'purchase')").select("event_id", "user_id", "ts", "event_type")
        upto = W.partitionBy("user_id").orderBy("ts").rangeBetween(W.unboundedPreceding, W.currentRow)
        seen = both.withColumn("last_view", F.max(F.when(F.col("event_type") == "view", F.col("ts"))).over(upto))
        return seen.filter("event_type = 'purchase'").select("event_id", F.unix_micros(F.col("last_view").cast("timestamp")).alias("last_view"))

    def ranges(s: SparkSession, d: str) -> DataFrame:
        """Orders in bands of 4000 that reach from the table's least price to its largest; the bands are as many as that
        takes, and a band is found by the number of its step, so the join has a key."""
        orders = t(s, d, "orders").select("o_totalprice").withColumn("step", F.floor(F.col("o_totalprice") / 4000))
        low, high = orders.agg(F.coalesce(F.min("step"), F.lit(0)), F.coalesce(F.max("step"), F.lit(-1))).first()
        bands = s.range(low, high + 1).select("id", (F.col("id") * 4000).cast("double").alias("low"), ((F.col("id") + 1) * 4000).cast("double").alias("high"))
        inside = (F.col("step") == F.col("id")) & (F.col("o_totalprice") >= F.col("low")) & (F.col("o_totalprice") < F.col("high"))
        return orders.join(bands, inside).groupBy(F.col("id").alias("band")).agg(F.count("*").alias("n_orders"))

    def ranks(s: SparkSession, d: str) -> DataFrame:
        """Components of the three largest sizes: the sizes are ranked, of which there are few, not the components."""
        sizes = materialize(analytics.component_sizes(labels(s, d, "g03", "union_find")), "sizes")
        top = sizes.select("n_nodes").distinct().orderBy(F.desc("n_nodes")).limit(3)
        top = top.select("n_nodes", F.dense_rank().over(W.orderBy(F.desc("n_nodes"))).cast("long").alias("rk"))
        return sizes.join(F.broadcast(top), "n_nodes").select("component", "n_nodes", "rk")

    def norm2(s: SparkSession, d: str) -> DataFrame:
        v = F.transform("embedding", lambda x: x.cast("double"))
        dot = F.aggregate(F.zip_with(v, v, lambda x, y: x * y), F.lit(0.0), lambda a, x: a + x)
        return t(s, d, "embeddings").select("vec_id", F.round(dot, 5).alias("norm2"))

    return {
        "q_semi_join": (lambda s, d: t(s, d, "customer").join(t(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)"),
        "q_anti_join": (lambda s, d: t(s, d, "part").join(edges_of(s, d, "g04").select(F.explode(F.array("hi", "lo")).alias("p")), F.col("p_partkey") == F.col("p"), "left_anti").select("p_partkey"),
                        f"SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT unnest([hi, lo]) FROM ({sql.canonical(GRAPHS['g04'].sql)}))"),
        "q_range_join": (ranges, "SELECT floor(o_totalprice / 4000)::BIGINT AS band, count(*) AS n_orders FROM orders WHERE o_totalprice IS NOT NULL GROUP BY 1"),
        "q_asof_prev_event": (asof, "SELECT b.event_id, epoch_us(max(v.ts)) AS last_view FROM (SELECT * FROM events WHERE event_type = 'purchase') b LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON b.user_id = v.user_id AND v.ts <= b.ts GROUP BY b.event_id"),
        "q_rollup_stats": (lambda s, d: t(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)"),
        "q_cube_stats": (lambda s, d: t(s, d, "events").cube("event_type", (F.col("user_id") % 3).alias("third")).agg(F.count("*").alias("n")), "SELECT event_type, user_id % 3 AS third, count(*) AS n FROM events GROUP BY CUBE (event_type, user_id % 3)"),
        "q_grouping_sets": (lambda s, d: (t(s, d, "lineitem").createOrReplaceTempView("_li"), s.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM _li GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())"))[1],
                            "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())"),
        "q_rank_components": (ranks,
                              f"SELECT component, n_nodes, rk FROM (SELECT component, count(*) AS n_nodes, dense_rank() OVER (ORDER BY count(*) DESC) AS rk FROM ({sql.components(GRAPHS['g03'].sql)}) GROUP BY component) WHERE rk <= 3"),
        "q_running_sum": (lambda s, d: t(s, d, "events").select("event_id", F.sum("event_id").over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, 0)).alias("so_far")), "SELECT event_id, sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS so_far FROM events"),
        "q_set_ops": (lambda s, d: edges_of(s, d, "g01").intersect(edges_of(s, d, "g03")).unionByName(edges_of(s, d, "g05").exceptAll(edges_of(s, d, "g05").filter("lo % 2 = 0"))), f"SELECT hi, lo FROM ({e3}) UNION ALL SELECT hi, lo FROM ({e5}) WHERE lo % 2 <> 0"),
        "q_topk_hubs": (lambda s, d: degree_stats(edges_of(s, d, "g12")).orderBy(F.desc("degree"), "node").limit(5), f"SELECT node, count(*) AS degree FROM (SELECT unnest([hi, lo]) AS node FROM ({sql.canonical(GRAPHS['g12'].sql)})) GROUP BY node ORDER BY degree DESC, node LIMIT 5"),
        "q_json_prop": (lambda s, d: t(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"), F.min("event_id").alias("least")), "SELECT json_extract_string(props, '$.k')::BIGINT AS k, count(*) AS n, min(event_id) AS least FROM events GROUP BY 1"),
        "q_array_dot": (norm2, "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 5) AS norm2 FROM embeddings"),
        "q_tumbling_window": (lambda s, d: _windows(s, d, "1 day"), f"SELECT floor({hour} / 86400)::BIGINT * 86400 AS starts, event_type, count(*) AS n FROM events GROUP BY 1, 2"),
        "q_sliding_window": (lambda s, d: _windows(s, d, "2 days", "1 day"), f"SELECT (floor({hour} / 86400)::BIGINT - k) * 86400 AS starts, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1, 2"),
        "q_session_window": (lambda s, d: _ts(t(s, d, "events")).groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.unix_micros("w.start").alias("starts"), "n"),
                             "SELECT user_id, epoch_us(min(ts)) AS starts, count(*) AS n FROM (SELECT *, sum((p IS NULL OR ts - p >= INTERVAL 6 HOURS)::INT) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events)) GROUP BY user_id, g"),
        "q_udtf_local_components": (_udtf, sql.components(GRAPHS["g05"].sql)),
    }


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table function over subgraphs that are whole components: customers and suppliers by region."""
    from starweave.functions.sqlsurface import register

    register(spark)
    edges, cc = edges_of(spark, sf_dir, "g05"), labels(spark, sf_dir, "g05")
    edges.join(cc, edges["hi"] == cc["node"]).select("hi", "lo", F.col("component").alias("p")).createOrReplaceTempView("_g05_by_region")
    return spark.sql("SELECT node, component FROM local_components(TABLE(_g05_by_region) PARTITION BY p)")


#: The worked example: a star of node 7 whose nodes lie in two partitions, and a graph of two components beside it.
WORKED = ((7, 1), (7, 2), (7, 4), (8, 7), (9, 7), (10, 7), (21, 20), (22, 21))
HALVES = {1: 0, 2: 1, 4: 1, 7: 0, 8: 1, 9: 0, 10: 1, 20: 0, 21: 1, 22: 0}


def _worked(spark: SparkSession) -> DataFrame:
    return canonical_edges(spark.createDataFrame(list(WORKED), "src long, dst long"))


def _broken(spark: SparkSession, sf_dir: str, g: str) -> DataFrame:
    """(claim, broken): for each invariant, the number of rows of whole runs over a graph that break it."""
    edges, xi = materialize(edges_of(spark, sf_dir, g), g), by_md5(RHO)
    base, kept = (METHODS[m](edges, rho=RHO, xi=xi) for m in ("base", "filtered_tau0"))
    forest, answer = materialize(kept.forest, "forest"), materialize(kept.labels, "labels")
    named = answer.filter("node <> component").select(F.col("node").alias("hi"), F.col("component").alias("lo"))
    rows = [("canonical", checks.check_canonical(edges).count()), ("connectivity of the forest", checks.check_connectivity(edges, forest).count()), ("one parent each", checks.check_forest(forest).count()),
            ("local stars of base", checks.check_local_stars(base.forest, answer, xi).count()), ("crossing edges name the least", checks.check_crossing(forest, answer, xi).count()),
            ("inputs of base above the floor", len(checks.check_floor(base, answer))), ("steps never add edges", len(checks.check_monotone(base)) + len(checks.check_monotone(kept))),
            ("edges of the closing step", int(not checks.check_final_size(kept, edges))), ("methods agree", checks.different(base.labels, answer).count()), ("connectivity of the labels", checks.check_connectivity(edges, named).count())]
    return spark.createDataFrame(rows, "claim string, broken long")


CLAIMS = ("canonical", "connectivity of the forest", "one parent each", "local stars of base", "crossing edges name the least", "inputs of base above the floor", "steps never add edges",
          "edges of the closing step", "methods agree", "connectivity of the labels")


def _facade(spark: SparkSession, sf_dir: str) -> DataFrame:
    from starweave.functions.sqlsurface import connected_components_sql

    GRAPHS["g07"].build(spark, sf_dir).createOrReplaceTempView("_g07_edges")
    connected_components_sql(spark, "_g07_edges", "_g07_components", rho=RHO, tau=TAU_SMALL)
    return spark.sql("SELECT component, count(*) AS n_nodes FROM _g07_components GROUP BY component")


def _played(spark: SparkSession, sf_dir: str, name: str, plan: Query, mode: str = "append") -> DataFrame:
    """A stream over the events, played to its end into a table of files. The path is a pattern, as a stream's plain path
    must be a folder and the table may be one file."""
    from starweave.plans.scratch import new_dir
    from starweave.streaming.incremental import event_stream

    folder, events = new_dir(spark, name), load(spark, sf_dir, "events")
    stream = event_stream(spark, f"{sf_dir}/event[s].parquet", events.schema)
    out = plan(stream)
    out.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/checkpoint").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(out.schema).parquet(f"{folder}/out")


def surface_queries() -> dict[str, tuple[Query, str]]:
    """What surrounds the methods: worked example, invariants, the SQL façade, streams over the events."""
    from starweave.functions.partitioning import by_map
    from starweave.streaming.incremental import chain_edges, on_time, sessions, windowed_edges

    raw = "SELECT * FROM (VALUES " + ", ".join(f"({a}, {b})" for a, b in WORKED) + ") t(src, dst)"
    gaps = ("SELECT user_id, ts, event_id, sum((prev IS NULL OR ts - prev >= INTERVAL 6 HOURS)::INT) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sess FROM "
            "(SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM events)")
    out: dict[str, tuple[Query, str]] = {
        "worked_example_xi_map": (lambda s, d: METHODS["filtered_tau0"](_worked(s), rho=2, xi=by_map(HALVES)).labels, sql.components(raw)),
        "invariants_g03": (lambda s, d: _broken(s, d, "g03"), " UNION ALL ".join(f"SELECT '{c}' AS claim, 0::BIGINT AS broken" for c in CLAIMS)),
        "cc_sql_facade_g07": (_facade, f"SELECT component, count(*) AS n_nodes FROM ({sql.components(GRAPHS['g07'].sql)}) GROUP BY component"),
        "stream_chain_edges": (lambda s, d: _played(s, d, "chain", chain_edges), f"SELECT src, dst, false AS late FROM ({GRAPHS['g06'].sql})"),
        "stream_windowed_edges": (lambda s, d: _played(s, d, "windows", lambda e: windowed_edges(on_time(e), "1 day")).groupBy("window_start", "dst").agg(F.count("*").alias("n_events")).select(F.unix_timestamp("window_start").alias("starts"), "n_events"),
                                  "SELECT floor(epoch(ts)::BIGINT / 86400)::BIGINT * 86400 AS starts, count(*) AS n_events FROM events GROUP BY 1, user_id"),
        "stream_sessions": (lambda s, d: _played(s, d, "sessions", lambda e: sessions(e, "6 hours")).select("user_id", F.unix_micros("session_start").alias("starts"), "n_events"),
                            f"SELECT user_id, epoch_us(min(ts)) AS starts, count(*) AS n_events FROM ({gaps}) GROUP BY user_id, sess HAVING max(ts) + INTERVAL 6 HOURS <= (SELECT max(ts) FROM events) - INTERVAL 2 HOURS"),
    }
    return out


def unsql_queries() -> dict[str, Query]:
    """Queries without an SQL form: statistics of runs, timings, a stream played to its end."""
    def stream(spark: SparkSession, sf_dir: str) -> DataFrame:
        from starweave.plans.scratch import new_dir
        from starweave.streaming.incremental import IncrementalComponents

        folder = new_dir(spark, "stream")
        edges_of(spark, sf_dir, "g04").select(F.col("hi").alias("src"), F.col("lo").alias("dst")).repartition(3).write.parquet(f"{folder}/in")
        kept = IncrementalComponents(spark, f"{folder}/labels", rho=RHO, tau=TAU_SMALL)
        source = spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", 1).parquet(f"{folder}/in")
        kept.follow(source, f"{folder}/checkpoint").awaitTermination()
        return kept.labels()

    def compared(spark: SparkSession, sf_dir: str) -> DataFrame:
        edges = materialize(edges_of(spark, sf_dir, "g04"), "g04")
        rows = [experiments.timed("g04", edges, m, "", **OPTIONS.get(m, {})) for m in experiments.COMPARED]
        return spark.createDataFrame(rows, experiments.RUNS)

    def scales(spark: SparkSession) -> list[tuple[int, DataFrame]]:
        return [(k, materialize(canonical_edges(rmat(spark, k)), "rmat")) for k in (6, 10)]

    return {
        "round_stats_g04": lambda s, d: solve(s, d, "g04", "filtered_tau0").stats_frame(),
        "rounds_and_times_g04": compared,
        "speedups_g04": lambda s, d: experiments.speedups(compared(s, d)),
        "final_input_g04": lambda s, d: partition_balance(solve(s, d, "g04", "filtered_tau0").forest, by_md5(RHO)),
        "tau_sweep_g04": lambda s, d: s.createDataFrame([experiments.timed("g04", edges_of(s, d, "g04"), "filtered", f"tau={t}", rho=RHO, tau=t) for t in (0, 10, 200, 20_000)], experiments.RUNS),
        "data_scaling_rmat": lambda s, d: s.createDataFrame([experiments.timed(f"rmat_{k}", e, m, str(k), **OPTIONS.get(m, {})) for k, e in scales(s) for m in experiments.COMPARED], experiments.RUNS),
        "stream_incremental_final": stream,
    }


def _all() -> dict[str, tuple[Query, str]]:
    return component_queries() | step_queries() | round_queries() | measure_queries() | result_queries() | graph_queries() | around_queries() | surface_queries()


def queries() -> dict[str, Query]:
    return {k: q for k, (q, _) in _all().items()} | unsql_queries()


def oracle_sql() -> dict[str, str]:
    out = {k: text for k, (_, text) in _all().items()}
    return out | {"stream_incremental_final": sql.components(GRAPHS["g04"].sql)}
