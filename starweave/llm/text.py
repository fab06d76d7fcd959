"""What the text operators share: the columns they read, word rules, small joins."""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from starweave.plans.scratch import materialize, ship

#: Words of most contracts: runs of anything but the six ASCII white-space characters.
SPACE_WORDS = r"[^\x20\x09-\x0D]+"
find_words = re.compile(SPACE_WORDS).findall

_A_TO_Z = {c: c + 32 for c in range(65, 91)}


def lower_ascii(text: str) -> str:
    """Lower-case A-Z and nothing else."""
    return text.lower() if text.isascii() else text.translate(_A_TO_Z)


def lower_ascii_col(text: Column) -> Column:
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def id_and_text(docs: DataFrame) -> DataFrame:
    """Only the columns read here, so that further or clashing columns never matter."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def fold_of(doc_id: Column, folds: int) -> Column:
    """crc32 of the id's decimal text, modulo ``folds``; a null id counts as fold 0 (held out)."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string")), F.lit(folds)), F.lit(0)).cast("int")


_held: dict[str, object] = {}


def worker_cache(owner: str, make=lambda: None):
    """What an operator keeps between the tasks of a worker process. There is one such cache at a time: another
    operator's is dropped, so that a long session doesn't pile them up."""
    if owner not in _held:
        _held.clear()
        _held[owner] = make()
    return _held[owner]


def texts_of(column: pa.Array) -> list[str]:
    return ["" if t is None else t for t in column.to_pylist()]


def groups_of(texts: list[str], chars: int):
    """Cut a list into runs of about ``chars`` characters (one text at least): (start, stop)."""
    start, held = 0, 0
    for i, t in enumerate(texts):
        held += len(t)
        if held >= chars:
            yield start, i + 1
            start, held = i + 1, 0
    if start < len(texts):
        yield start, len(texts)


def keep_rows(docs: DataFrame, keep, chars: int = 2_000_000) -> DataFrame:
    """The rows of ``docs``, all columns as they are, whose texts ``keep(list of texts)`` marks True. No shuffle."""
    ship(docs.sparkSession)
    at = docs.columns.index("text")

    def rows(batches):
        worker_cache("filter")
        for batch in batches:
            texts = texts_of(batch.column(at))
            for a, b in groups_of(texts, chars):
                yield batch.slice(a, b - a).filter(pa.array(np.asarray(keep(texts[a:b]), bool)))

    return docs.mapInArrow(rows, docs.schema)


def runs(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of each run when runs of ``counts`` lie one after another."""
    ends = np.cumsum(counts)
    return ends - counts, ends


def join_bounded(big: DataFrame, small: DataFrame, on: list[str], how: str, rows: int, bound: int = 200_000) -> DataFrame:
    """Null-safe equi-join; ``small`` is broadcast only while its counted ``rows`` are within ``bound``."""
    small = small.select(*[F.col(c).alias(f"_k_{c}") if c in on else F.col(c) for c in small.columns])
    side = F.broadcast(small) if rows <= bound else small
    cond = None
    for c in on:
        one = big[c].eqNullSafe(side[f"_k_{c}"])
        cond = one if cond is None else cond & one
    return big.join(side, cond, how).drop(*[f"_k_{c}" for c in on])


def ranked(df: DataFrame, keys: list[str], order: list[Column], name: str = "rank") -> DataFrame:
    """Number rows from 0 in ``order`` within each combination of ``keys``, without gathering a key in one task.

    ``order`` must start with the keys. Rows are dealt by range and written once; a window only ever sees one
    key's rows of one range, and offsets come from a count per key and range.
    """
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = materialize(df.repartitionByRange(parts, *order).withColumn("_range", F.spark_partition_id()), "ranged")
    per = dealt.groupBy(*keys, "_range").agg(F.count("*").alias("_n"))
    before = W.partitionBy(*keys).orderBy("_range").rowsBetween(W.unboundedPreceding, -1)
    per = per.withColumn("_base", F.coalesce(F.sum("_n").over(before), F.lit(0))).drop("_n")
    local = dealt.withColumn("_row", F.row_number().over(W.partitionBy(*keys, "_range").orderBy(*order)) - 1)
    side = per.select(*[F.col(k).alias(f"_k_{k}") for k in keys], F.col("_range").alias("_k__range"), "_base")
    cond = F.col("_range") == F.col("_k__range")
    for k in keys:
        cond = cond & F.col(k).eqNullSafe(F.col(f"_k_{k}"))
    return local.join(side, cond).withColumn(name, (F.col("_base") + F.col("_row")).cast("long")).drop("_range", "_row", "_base", "_k__range", *[f"_k_{k}" for k in keys])
