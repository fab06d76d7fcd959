"""Reading and writing graphs and results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starweave.operators.edges import as_edges


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, format: str = "parquet", src: str = "src", dst: str = "dst", sep: str = "\t", nulls: str = "drop") -> DataFrame:
    """Edges (src, dst) from Parquet, ORC, JSON, a table, a delimited edge list with ``#`` comments (csv), or
    a text adjacency list: a node and its neighbours, separated by white space (adjacency). A malformed line of an
    edge list or of JSON is an error; ``read_lines`` gives such lines instead."""
    if format == "csv":
        df = spark.read.csv(path, schema=f"`{src}` long, `{dst}` long", sep=sep, comment="#", mode="FAILFAST")
    elif format == "adjacency":
        cells = F.split(F.trim("value"), r"\s+")
        rows = spark.read.text(path).filter("trim(value) <> '' and not startswith(trim(value), '#')").select(cells.alias("c"))
        df = rows.select(F.col("c")[0].cast("long").alias(src), F.explode(F.transform(F.slice("c", F.lit(2), F.size("c")), lambda x: x.cast("long"))).alias(dst))
    elif format == "table":
        df = spark.table(path)
    elif format == "json":
        df = spark.read.schema(f"`{src}` long, `{dst}` long").json(path, mode="FAILFAST")
    elif format in ("parquet", "orc"):
        df = spark.read.format(format).load(path)
    else:
        raise ValueError(f"unknown edge format: {format}")
    return as_edges(df, src, dst, nulls)


def read_lines(spark: SparkSession, path: str, sep: str = "\t") -> tuple[DataFrame, DataFrame]:
    """The edges (src, dst) of a delimited edge list, and its lines (line) that aren't two whole numbers; comments and
    blank lines are neither."""
    cells = F.split(F.trim("value"), F.concat(F.lit("\\Q"), F.lit(sep), F.lit("\\E")))
    lines = spark.read.text(path).filter("trim(value) <> '' and not startswith(trim(value), '#')").select("value", cells.alias("c"))
    ends = [F.expr(f"try_cast(trim(get(c, {i})) as bigint)") for i in (0, 1)]
    lines = lines.select("value", F.when(F.size("c") >= 2, ends[0]).alias("src"), F.when(F.size("c") >= 2, ends[1]).alias("dst"))
    bad = F.col("src").isNull() | F.col("dst").isNull()
    return lines.filter(~bad).select("src", "dst"), lines.filter(bad).select(F.col("value").alias("line"))


def write_components(labels: DataFrame, path: str, format: str = "parquet", partition_by: list[str] | None = None, mode: str = "errorifexists") -> None:
    writer = labels.write.format(format).mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def save_bucketed(labels: DataFrame, table: str, buckets: int, mode: str = "errorifexists") -> None:
    """A table bucketed by node, so that later joins on node need no shuffle."""
    labels.write.mode(mode).bucketBy(buckets, "node").sortBy("node").saveAsTable(table)
