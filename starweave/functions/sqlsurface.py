"""Components from SQL: a table function for the local step, and views for everything else."""

from __future__ import annotations

from array import array

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from starweave.api import connected_components
from starweave.operators.local_cc import least_reachable
from starweave.plans.scratch import ship


def register(spark: SparkSession) -> None:
    """Make ``local_components`` known: ``SELECT * FROM local_components(TABLE(e) PARTITION BY p)`` over rows with
    columns hi and lo gives (node, component) of each partition on its own."""
    ship(spark)

    @udtf(returnType="node: bigint, component: bigint")
    class LocalComponents:
        """Rows are only gathered, as arrays of longs; the union is the closing step's, over whole arrays."""

        def __init__(self):
            self.hi, self.lo = array("q"), array("q")

        def eval(self, row):
            self.hi.append(row["hi"])
            self.lo.append(row["lo"])

        def terminate(self):
            if self.hi:
                nodes, least = least_reachable(*(np.frombuffer(x, np.int64) for x in (self.hi, self.lo)))
                yield from zip(nodes.tolist(), least.tolist())

    spark.udtf.register("local_components", LocalComponents)


def connected_components_sql(spark: SparkSession, edges: str, view: str, src: str = "src", dst: str = "dst", **options) -> DataFrame:
    """Components of a table or view, themselves a view: (node, component)."""
    labels = connected_components(spark.table(edges), src, dst, **options)
    labels.createOrReplaceTempView(view)
    return labels
