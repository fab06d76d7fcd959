"""Tables that cut lineage, kept in the shared folder that the session names."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

REPO_ROOT = str(Path(__file__).resolve().parents[2])
_written: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; a fresh one of our own only where none is set in local mode (tests). On a cluster
    that is an error, as executors wouldn't see a folder of the driver's."""
    sc = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not found:
        if not (sc.master == "local" or sc.master.startswith("local[")):
            raise ValueError(f"spark.checkpoint.dir must name a folder that all executors of {sc.master} share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="starweave-"))
        found = sc.getCheckpointDir()
    return found.rstrip("/")


def new_dir(spark: SparkSession, what: str) -> str:
    """A fresh path below the shared folder; it is removed when the driver exits, or by ``drop``."""
    path = f"{shared_dir(spark)}/starweave-{what}-{uuid.uuid4().hex[:12]}"
    _written.append((spark, path))
    return path


def materialize(df: DataFrame, what: str = "table") -> DataFrame:
    """Write ``df`` once as Parquet below the shared folder and read it back.

    Lost executors then cost a re-read, not a recomputation, and plans stay of constant size.
    """
    path = new_dir(df.sparkSession, what)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


class Succession:
    """The latest table of a loop: each is written before its predecessor is removed."""

    def __init__(self, what: str):
        self.what, self.path = what, None

    def put(self, df: DataFrame) -> DataFrame:
        path = new_dir(df.sparkSession, self.what)
        df.write.parquet(path)
        if self.path:
            drop(df.sparkSession, self.path)
        self.path = path
        return df.sparkSession.read.schema(df.schema).parquet(path)


def drop(spark: SparkSession, path: str) -> None:
    """Remove a folder made by ``new_dir``, on whatever file system it is."""
    jvm = spark._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


@atexit.register
def _drop_all() -> None:
    for spark, path in _written:
        try:
            drop(spark, path)
        except Exception:  # the JVM may have ended before us; a mounted folder can still be emptied
            shutil.rmtree(path.removeprefix("file:"), ignore_errors=True)


def ship(spark: SparkSession) -> None:
    """Let Python workers import this package from where the driver has it.

    On a cluster the package is installed or passed with --py-files; the path is then only a fallback.
    """
    env = spark.sparkContext.environment
    paths = [p for p in env.get("PYTHONPATH", os.environ.get("PYTHONPATH", "")).split(":") if p]
    if REPO_ROOT not in paths:
        env["PYTHONPATH"] = ":".join([REPO_ROOT, *paths])
