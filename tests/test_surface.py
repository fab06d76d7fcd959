"""Registry against SQL, readers, streaming, experiments, and the driver contract without the llm subpackage."""
import os
import subprocess
import sys

import pytest
from conftest import rows_of, sql_rows

from starweave.operators.edges import as_edges, canonical_edges
from starweave.sources.graphs import LINE_PAIRS_SQL
from starweave.sources.rmat import rmat, thresholds
from starweave.sources.tables import read_edges, read_lines, save_bucketed, write_components
from starweave.workloads import registry, sql

QUERIES, ORACLES = registry.queries(), registry.oracle_sql()
CHOSEN = [k for k in ORACLES if k.startswith(("q_", "edges_", "step_", "modified_", "load_", "scaling_", "round_edges_", "rounds_needed_", "case2_", "hub_", "stream_", "invariants_", "worked_", "cc_sql_")) or k in (
    "cc_filtered_g04_copurchase", "cc_filtered_g12_page_host", "cc_alternating_split_g05", "cc_two_phase_g03", "cc_label_prop_g05", "component_sizes", "same_component_pairs", "contracted_edges", "sessions_via_cc",
    "isolated_vertices", "string_ids_g12", "dup_clusters_via_cc", "rmat_edges_10", "encode_ids_g12", "xi_balance_g01", "degree_top_g05", "forest_size_g04", "component_subgraph")]


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_sql(spark, duck, sf_dir, name):
    assert rows_of(QUERIES[name](spark, sf_dir)) == sql_rows(duck, ORACLES[name])


def test_linking_to_the_least_gives_the_components_of_all_pairs(spark, duck, sf_dir):
    assert rows_of(registry.labels(spark, sf_dir, "g09")) == sql_rows(duck, sql.components(LINE_PAIRS_SQL))


def test_rmat_bounds_and_size(spark):
    assert thresholds((0.57, 0.19, 0.19, 0.05)) == (37356, 49807, 62259)
    assert rmat(spark, 5).count() == 15 * 32
    assert rmat(spark, 9, 2, seed=1).agg({"src": "max"}).first()[0] < 512


def test_readers_and_writers(spark, tmp_path):
    e = spark.createDataFrame([(1, 2), (3, 4), (None, 5)], "src long, dst long")
    for fmt in ("parquet", "orc", "json"):
        e.write.format(fmt).save(f"{tmp_path}/{fmt}")
        assert sorted(map(tuple, read_edges(spark, f"{tmp_path}/{fmt}", fmt).collect())) == [(1, 2), (3, 4)]
    (tmp_path / "list.txt").write_text("# nodes\n1\t2\n3\t4\n")
    assert sorted(map(tuple, read_edges(spark, f"{tmp_path}/list.txt", "csv").collect())) == [(1, 2), (3, 4)]
    (tmp_path / "bad.txt").write_text("# nodes\n1\t2\nx\t4\n5\n\n6\t7\n")
    with pytest.raises(Exception):
        read_edges(spark, f"{tmp_path}/bad.txt", "csv").collect()
    good, bad = read_lines(spark, f"{tmp_path}/bad.txt")
    assert sorted(map(tuple, good.collect())) == [(1, 2), (6, 7)] and sorted(r[0] for r in bad.collect()) == ["5", "x\t4"]
    (tmp_path / "adj.txt").write_text("# a\n1 2 3\n4\n5 6\n")
    assert sorted(map(tuple, read_edges(spark, f"{tmp_path}/adj.txt", "adjacency").collect())) == [(1, 2), (1, 3), (5, 6)]
    with pytest.raises(ValueError):
        read_edges(spark, "x", "xml")
    with pytest.raises(Exception):
        as_edges(e, "src", "dst", nulls="error").collect()
    labels = spark.createDataFrame([(1, 1), (2, 1)], "node long, component long")
    write_components(labels, f"{tmp_path}/labels", partition_by=["component"])
    assert spark.read.parquet(f"{tmp_path}/labels").count() == 2
    spark.sql("DROP TABLE IF EXISTS bucketed_labels")
    save_bucketed(labels, "bucketed_labels", 2, "overwrite")
    assert read_edges(spark, "bucketed_labels", "table", "node", "component").count() == 2
    spark.sql("DROP TABLE bucketed_labels")


def test_incremental_batches_and_repeats(spark, tmp_path):
    from starweave.streaming.incremental import IncrementalComponents

    kept = IncrementalComponents(spark, str(tmp_path / "labels"), compact=2, rho=2, tau=0)
    batches = [[(5, 6), (8, 9)], [(6, 8)], [(1, 9), (3, 3), (20, 21)], [], [(30, 31)], [(31, 20)], [(40, 41)]]
    for i, rows in enumerate(batches):
        for _ in range(2):
            kept.add(spark.createDataFrame(rows, "src long, dst long"), i)
    assert {n: c for n, c in kept.labels().collect()} == {1: 1, 3: 3, 5: 1, 6: 1, 8: 1, 9: 1, 20: 20, 21: 20, 30: 20, 31: 20, 40: 40, 41: 40}
    assert {n for n, in spark.read.parquet(str(tmp_path / "labels" / "version=5")).select("node").collect()} == {30, 31}
    assert kept._versions("base") == [3, 5] and kept._versions("version")[0] >= 1


def test_late_events_are_marked_not_mislinked(spark, tmp_path):
    from starweave.streaming.incremental import chain_edges, event_stream

    schema = "event_id long, user_id long, ts timestamp"
    for i, rows in enumerate(([(1, 7, 10), (2, 7, 30), (3, 8, 5)], [(4, 7, 20), (5, 7, 40), (6, 8, 6)])):
        df = spark.createDataFrame(rows, "event_id long, user_id long, at long").selectExpr("event_id", "user_id", "timestamp_seconds(at) as ts")
        df.coalesce(1).write.parquet(f"{tmp_path}/in/{i}")
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in").withWatermark("ts", "2 hours")
    q = chain_edges(stream).writeStream.format("memory").queryName("late_chain").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted((r["src"], r["dst"], r["late"]) for r in spark.table("late_chain").filter("not late").collect()) == [(2, 1, False), (5, 2, False), (6, 3, False)]
    assert [tuple(r) for r in spark.table("late_chain").filter("late").collect()] == [(4, None, True)]


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    import time

    from starweave.streaming.incremental import LateRows, on_time, windowed_edges

    for i, rows in enumerate(([(1, 7, 36_000), (2, 7, 36_001)], [(3, 7, 36_100), (2, 7, 36_001)], [(4, 7, 60), (5, 8, 120), (6, 8, 36_200)])):
        df = spark.createDataFrame(rows, "event_id long, user_id long, at long").selectExpr("event_id", "user_id", "timestamp_seconds(at) as ts")
        df.coalesce(1).write.parquet(f"{tmp_path}/in/{i}")
    stream = spark.readStream.schema("event_id long, user_id long, ts timestamp").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in").withWatermark("ts", "2 hours")
    late = LateRows()
    spark.streams.addListener(late)
    try:
        q = windowed_edges(on_time(stream), "1 day").writeStream.format("memory").queryName("on_time").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
        q.awaitTermination()
        until = time.time() + 30
        while str(q.id) not in late.ended and time.time() < until:
            time.sleep(0.1)
    finally:
        spark.streams.removeListener(late)
    assert sorted(r["src"] for r in spark.table("on_time").collect()) == [1, 2, 3, 6] and late.dropped[str(q.id)] == 2


def test_invariants_name_what_breaks_them(spark, sf_dir):
    from starweave.functions import checks

    broken = spark.createDataFrame([(3, 1), (3, 2), (3, 1), (4, 4)], "hi long, lo long")
    assert checks.check_canonical(broken).count() == 2 and checks.check_forest(broken).count() == 1
    assert checks.check_connectivity(broken, broken.filter("lo <> 2")).count() > 0
    assert ORACLES["invariants_g03"].count("AS claim") == len(registry.CLAIMS)


def test_components_from_sql(spark):
    from starweave.functions.sqlsurface import connected_components_sql

    spark.createDataFrame([(1, 2), (2, 3), (9, 9)], "src long, dst long").createOrReplaceTempView("some_edges")
    connected_components_sql(spark, "some_edges", "some_components", rho=2, tau=0)
    assert sorted(map(tuple, spark.sql("SELECT node, component FROM some_components").collect())) == [(1, 1), (2, 1), (3, 1), (9, 9)]


@pytest.mark.parametrize("g", ["g08", "g09", "g10", "g11", "g12"])
def test_small_graphs_are_solved_in_rounds(spark, sf_dir, g):
    assert any(r[4] == "large" for r in registry.labels_after_rounds(spark, sf_dir, g).stats)


def test_event_streams(spark, sf_dir, tmp_path):
    from starweave.sources.tables import load
    from starweave.streaming.incremental import chain_edges, event_stream, sessions, windowed_edges

    events = load(spark, sf_dir, "events")
    events.repartition(1).write.parquet(f"{tmp_path}/in")
    stream = event_stream(spark, f"{tmp_path}/in", events.schema)

    def play(df, name, mode="append"):
        q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{tmp_path}/{name}").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.table(name)

    chained = play(chain_edges(stream), "chained")
    want = registry.GRAPHS["g06"].build(spark, sf_dir)
    assert rows_of(chained.select("src", "dst")) == rows_of(want) and chained.filter("late").count() == 0
    batch = events.withColumn("ts", events["ts"].cast("timestamp"))
    assert play(windowed_edges(stream, "1 day"), "windowed").count() == events.count()
    assert windowed_edges(batch, "2 days", "1 day").count() == 2 * events.count()
    assert sessions(batch, "6 hours").agg({"n_events": "sum"}).first()[0] == events.count()


def test_event_log_reader(spark, tmp_path):
    from starweave.plans.experiments import task_spread

    line = '{"Event":"SparkListenerTaskEnd","Stage ID":3,"Task Info":{"Launch Time":1,"Finish Time":9},"Task Metrics":{"Executor Run Time":%d,"Shuffle Write Metrics":{"Shuffle Bytes Written":10},"Shuffle Read Metrics":{"Remote Bytes Read":1,"Local Bytes Read":2},"Input Metrics":{"Bytes Read":5},"Output Metrics":{"Bytes Written":0}}}'
    (tmp_path / "log").write_text("\n".join([line % 10, line % 30, '{"Event":"Other"}']))
    r = task_spread(spark, f"{tmp_path}/log").first()
    assert (r.stage, r.tasks, r.min_ms, r.median, r.max_ms, r.shuffle_written, r.shuffle_read) == (3, 2, 10, 20, 30, 20, 6)


def test_measures_without_sql(spark, sf_dir):
    runs = QUERIES["rounds_and_times_g04"](spark, sf_dir)
    assert {r.method for r in runs.collect()} == {"alternating", "alternating_split", "base", "filtered_tau0", "filtered"}


def test_steps_are_named_in_the_event_log(spark, tmp_path):
    from starweave.plans.experiments import round_spread
    from starweave.plans.rounds import described

    sc = spark.sparkContext
    with described(spark, "g05"), described(spark, "base, 1, large"):
        assert sc.getLocalProperty("spark.job.description") == "g05, base, 1, large"
    assert sc.getLocalProperty("spark.job.description") is None
    stage = '{"Event":"SparkListenerStageSubmitted","Stage Info":{"Stage ID":%d},"Properties":{"spark.job.description":"%s"}}'
    task = '{"Event":"SparkListenerTaskEnd","Stage ID":%d,"Task Metrics":{"Executor Run Time":%d,"Shuffle Write Metrics":{"Shuffle Bytes Written":%d},"Shuffle Read Metrics":{"Remote Bytes Read":%d,"Local Bytes Read":0},"Input Metrics":{"Bytes Read":7},"Output Metrics":{"Bytes Written":0}}}'
    lines = [stage % (1, "g05, base, 1, large"), stage % (2, "g05, base, 1, large"), stage % (3, "other"), stage % (4, "g05, base, 2, closing")]
    lines += [task % (1, 900, 50, 0), task % (2, 10, 0, 20), task % (2, 30, 0, 30), task % (3, 5, 5, 5), task % (4, 8, 0, 0)]
    (tmp_path / "log").write_text("\n".join(lines))
    got = {(r["round"], r["op"]): (r["tasks"], r["min_ms"], r["median"], r["max_ms"], r["shuffle_written"], r["shuffle_read"], r["bytes_read"]) for r in round_spread(spark, f"{tmp_path}/log").collect()}
    assert got == {(1, "large"): (2, 10, 20, 30, 50, 50, 21), (2, "closing"): (None, None, None, None, 0, 0, 7)}


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).columns == ["node", "component"] and entry.entry(spark).count() == 310
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_entry_without_the_llm_subpackage(tmp_path):
    """A copy without the llm folders and the pipeline still imports and has all other queries."""
    import shutil

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    shutil.copytree(f"{root}/starweave", tmp_path / "starweave", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{root}/__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 100 and not any(k.startswith('op') for k in q) and 'pipeline' not in q; assert set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={k: v for k, v in os.environ.items() if k != "PYTHONPATH"})


def test_canonical_edges_share_one_shuffle(spark):
    plan = canonical_edges(spark.range(10).selectExpr("id as src", "id + 1 as dst"))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1
