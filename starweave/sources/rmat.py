"""Recursive-matrix random graphs as pure column expressions: no shuffle, and the same in any SQL engine."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Quadrant probabilities of the published setting.
QUADRANTS = (0.57, 0.19, 0.19, 0.05)


def thresholds(probabilities: tuple[float, float, float, float]) -> tuple[int, int, int]:
    """Cumulative quadrant bounds on a 16-bit scale; 37356, 49807, 62259 for QUADRANTS."""
    a, b, c, _ = probabilities
    return round(a * 65536), round((a + b) * 65536), round((a + b + c) * 65536)


def _digit(level: int) -> Column:
    """A level's 16 bits of its word: words hold the digits of three levels, the last of a block those of two."""
    place = level % 8
    later = (1 if place > 5 else 2) - place % 3
    return F.shiftright(F.col(f"_w{level // 8}_{place // 3}"), 16 * later).bitwiseAND(F.lit(65535))


def rmat(spark: SparkSession, scale: int, edge_factor: int = 15, probabilities: tuple[float, float, float, float] = QUADRANTS, seed: int = 42) -> DataFrame:
    """``edge_factor * 2**scale`` draws (src, dst) among ``2**scale`` ids; loops and repeats stay.

    Level l of edge i draws a 16-bit digit of an MD5 of seed, i and l's block of eight levels, and takes one bit
    of either end by the quadrant it falls in.
    """
    t1, t2, t3 = thresholds(probabilities)
    rows = spark.range(edge_factor << scale)
    blocks = {b: F.md5(F.concat(F.lit(f"{seed}:"), F.col("id").cast("string"), F.lit(f":{b}"))) for b in range((scale + 7) // 8)}
    rows = rows.withColumns({f"_d{b}": x for b, x in blocks.items()})
    words = {f"_w{level // 8}_{level % 8 // 3}" for level in range(scale)}
    rows = rows.withColumns({w: F.conv(F.substring(f"_d{w[2:].split('_')[0]}", 12 * int(w[-1]) + 1, 12), 16, 10).cast("long") for w in sorted(words)})
    rows = rows.withColumns({f"_r{level}": _digit(level) for level in range(scale)})
    src = dst = F.lit(0).cast("long")
    for level in range(scale):
        r, bit = F.col(f"_r{level}"), F.lit(1 << level).cast("long")
        src = src + F.when(r >= t2, bit).otherwise(0)
        dst = dst + F.when(((r >= t1) & (r < t2)) | (r >= t3), bit).otherwise(0)
    return rows.select(src.alias("src"), dst.alias("dst"))


def rmat_published(spark: SparkSession, k: int, seed: int = 42) -> DataFrame:
    """The published sizes: 15 * 2^k draws, k from 21 to 29 there."""
    return rmat(spark, k, 15, QUADRANTS, seed)


def rmat_sql(scale: int, edge_factor: int = 15, seed: int = 42) -> str:
    """The same draws in DuckDB's SQL."""
    t1, t2, t3 = thresholds(QUADRANTS)
    digit = [f"('0x' || substr(md5('{seed}:' || i || ':{level // 8}'), {4 * (level % 8) + 1}, 4))::INT" for level in range(scale)]
    src = " + ".join(f"(CASE WHEN r{k} >= {t2} THEN {1 << k} ELSE 0 END)" for k in range(scale))
    dst = " + ".join(f"(CASE WHEN (r{k} >= {t1} AND r{k} < {t2}) OR r{k} >= {t3} THEN {1 << k} ELSE 0 END)" for k in range(scale))
    cols = ", ".join(f"{d} AS r{k}" for k, d in enumerate(digit))
    return f"SELECT ({src})::BIGINT AS src, ({dst})::BIGINT AS dst FROM (SELECT {cols} FROM range({edge_factor << scale}) t(i))"
