"""Per-round state and statistics of the iterative methods."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from starweave.operators.stars import Step
from starweave.plans.scratch import drop, new_dir

STATS = ("method string, rho int, tau long, round int, op string, input_edges long, output_edges long, modified_edges long, "
         "case1_edges long, case2_edges long, elapsed_ms long")


@contextmanager
def described(spark: SparkSession, what: str) -> Iterator[None]:
    """Jobs started inside carry ``what``, after the caller's own description: the UI and the event log show their step."""
    sc = spark.sparkContext
    before = sc.getLocalProperty("spark.job.description")
    sc.setLocalProperty("spark.job.description", f"{before}, {what}" if before else what)
    try:
        yield
    finally:
        sc.setLocalProperty("spark.job.description", before)


@dataclass
class RoundStore:
    """Edge sets of a run: one folder per step, ``set_id`` as its partition column.

    A step is written once, its counters come from that same write, and the next plan starts from the files.
    Only what later rounds read stays: the last step's ``out``, every step's ``in`` and ``cc``.
    With ``root`` given, counters are written too, and a run that was stopped goes on after its last complete
    step when it is started again with the same input, options and ``root``; with another input or other options it
    is refused.
    """

    spark: SparkSession
    method: str
    rho: int
    tau: int
    root: str | None = None
    rows: list[tuple] = field(default_factory=list)
    settled: list[str] = field(default_factory=list)
    edges: int = 0
    _out: str | None = None

    def __post_init__(self) -> None:
        self.durable = self.root is not None
        self.root = self.root or new_dir(self.spark, self.method)

    def _there(self, path: str) -> bool:
        where = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return where.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(where)

    def once(self, path: str, work: Callable[[], dict[str, int]]) -> dict[str, int]:
        """Do a step's work, or take its counters where a durable run has done it before."""
        done = f"{path}.counts"
        if self.durable and self._there(f"{done}/_SUCCESS"):
            return self.spark.read.schema("counts map<string,long>").json(done).first()[0]
        if self.durable and self._there(path):
            drop(self.spark, path)
        got = work()
        if self.durable:
            self.spark.createDataFrame([(got,)], "counts map<string,long>").coalesce(1).write.mode("overwrite").json(done)
        return got

    def put(self, round_: int, op: str, make: Callable[[], Step]) -> tuple[DataFrame, dict[str, int]]:
        """Write a step; its ``out`` edges and its counters."""
        began, path, came = time.time(), f"{self.root}/round={round_}-{op}", self.edges

        def work() -> dict[str, int]:
            step = make()
            step.edges.write.partitionBy("set_id").parquet(path)
            return step.counts()

        with described(self.spark, f"{self.method}, {round_}, {op}"):
            got = self.once(path, work)
        self.rows.append((self.method, self.rho, self.tau, round_, op, came, got["output_edges"], got["modified_edges"], got["case1_edges"], got["case2_edges"], int(1000 * (time.time() - began))))
        for name, n in (("in", got["case1_edges"]), ("cc", got["case2_edges"])):
            if n:
                self.settled.append(f"{path}/set_id={name}")
        old, self._out = self._out, f"{path}/set_id=out" if got["output_edges"] else None
        if old:
            drop(self.spark, old)
        self.edges = got["output_edges"]
        return self.read([self._out] if self._out and not (self.durable and not self._there(self._out)) else []), got

    def same_run(self, edges: DataFrame, **options) -> None:
        """Hold a durable run against what its folder was begun with: the edge set and the options."""
        if not self.durable:
            return
        mixed = lambda seed: F.coalesce(F.sum(F.xxhash64("hi", "lo", F.lit(seed)).cast("decimal(38,0)")), F.lit(0)).cast("string")
        now = edges.agg(F.count("*").cast("string").alias("edges"), mixed(1).alias("one"), mixed(2).alias("two")).first().asDict()
        now |= {"method": self.method} | {k: str(v) for k, v in options.items()}
        path = f"{self.root}/run.json"
        if self._there(f"{path}/_SUCCESS"):
            then = self.spark.read.schema("run map<string,string>").json(path).first()[0]
            if then != now:
                other = sorted(k for k in {*then, *now} if then.get(k) != now.get(k))
                raise ValueError(f"{self.root} holds the state of another run: {', '.join(other)} differ")
        else:
            self.spark.createDataFrame([(now,)], "run map<string,string>").coalesce(1).write.mode("overwrite").json(path)

    def note(self, round_: int, op: str, came: int, left: int, began: float) -> None:
        self.rows.append((self.method, self.rho, self.tau, round_, op, came, left, 0, 0, 0, int(1000 * (time.time() - began))))

    def read(self, paths: list[str]) -> DataFrame:
        schema = "hi long, lo long, leaf boolean"
        return self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)

    def settled_edges(self) -> DataFrame:
        return self.read(self.settled).select("hi", "lo")


@dataclass
class Result:
    """A method's answer: ``labels`` (node, component), ``forest`` (its last edges), and what each step did."""

    labels: DataFrame
    forest: DataFrame
    stats: list[tuple]
    rounds: int

    def stats_frame(self) -> DataFrame:
        return self.labels.sparkSession.createDataFrame(self.stats, STATS)


def start(edges: DataFrame, store: RoundStore) -> DataFrame:
    """Materialize the canonical input, as distinct (hi, lo), and count it while writing."""
    path = f"{store.root}/input"

    def work() -> dict[str, int]:
        seen = Observation()
        edges.select("hi", "lo").observe(seen, F.count("*").alias("n")).write.parquet(path)
        return {"n": seen.get["n"]}

    store.edges = store.once(path, work)["n"]
    return edges.sparkSession.read.schema("hi long, lo long").parquet(path).withColumn("leaf", F.lit(False))


class NotConverged(RuntimeError):
    """A method has used its rounds; no partial answer is given."""
