"""Mixing sources to target weights by hash-threshold histograms.

Every document has a fixed hash. A source's budget is met by the documents below a hash threshold, so a
smaller budget takes a subset of what a larger one takes (nested thresholds) and reruns agree. The
threshold comes from a histogram of sizes by source and leading hash bits; only the bucket that holds
the budget is refined, twice, and nothing is sorted but the few rows of the last bucket.

Null texts have size 0, the null source is a source of its own (last), an empty table gives no rows,
repeated rows share a hash and are taken or left together, further columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from starweave.llm.text import SPACE_WORDS, join_bounded
from starweave.plans.scratch import materialize

#: Bits of the hash, and of each histogram level.
HASH_BITS, LEVEL_BITS = 60, 12


def hash_of() -> Column:
    """60 bits of an MD5 over id and text; the same value can be had in any SQL engine."""
    key = F.md5(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), F.md5(F.coalesce(F.col("text"), F.lit("")))))
    return F.conv(F.substring(key, 1, 15), 16, 10).cast("long")


def targets(totals: DataFrame, weights: tuple[int, ...], share: float, limit: float) -> DataFrame:
    """Water-filling over one row per source: weight times a common level, stopped at ``limit`` times the size.

    The windows run over the per-source totals, one row per source.
    """
    ranked = totals.withColumn("_r", F.row_number().over(W.orderBy(F.col("source").isNull(), "source")) - 1)
    ranked = ranked.withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in weights]), (F.col("_r") % len(weights) + 1).cast("int")))
    ranked = ranked.withColumn("_cap", limit * F.col("source_size")).withColumn("_budget", share * F.sum("source_size").over(W.partitionBy()))
    by_ratio = W.orderBy(F.col("_cap") / F.col("weight"), "_r")
    ranked = ranked.withColumn("_left", F.col("_budget") - F.coalesce(F.sum("_cap").over(by_ratio.rowsBetween(W.unboundedPreceding, -1)), F.lit(0.0)))
    ranked = ranked.withColumn("_level", F.col("_left") / F.sum("weight").over(by_ratio.rowsBetween(0, W.unboundedFollowing)))
    level = F.min(F.when(F.col("_level") * F.col("weight") <= F.col("_cap"), F.col("_r_ratio"))).over(W.partitionBy())
    ranked = ranked.withColumn("_r_ratio", F.row_number().over(by_ratio)).withColumn("_first", level)
    chosen = F.max(F.when(F.col("_r_ratio") == F.col("_first"), F.col("_level"))).over(W.partitionBy())
    return ranked.withColumn("_chosen", chosen).select("source", "source_size", "weight", F.coalesce(F.least(F.col("_cap"), F.col("_chosen") * F.col("weight")), F.col("_cap")).alias("target"))


def _boundary(hist: DataFrame, bucket: str) -> DataFrame:
    """Per source, the bucket in which the budget ``need`` falls, and what remains of it there."""
    w = W.partitionBy("source").orderBy(bucket)
    cum = hist.withColumn("_upto", F.sum("_size").over(w))
    hit = cum.filter((F.col("_upto") >= F.col("need")) & (F.col("_upto") - F.col("_size") < F.col("need")))
    return hit.groupBy("source").agg(F.min(bucket).alias(bucket), F.min(F.col("need") - (F.col("_upto") - F.col("_size"))).alias("need"))


def thresholds(sized: DataFrame, goals: DataFrame, n_sources: int) -> DataFrame:
    """Per source: documents with hash ``<= cut`` are taken once more than ``copies`` times."""
    t, s = F.col("target"), F.col("source_size")
    goals = goals.withColumn("copies", F.when(t > s, F.floor(t / s) - F.when(t == s * F.floor(t / s), 1).otherwise(0)).otherwise(0).cast("long"))
    goals = goals.withColumn("need", t - F.col("copies") * s)
    shift1, shift2 = HASH_BITS - LEVEL_BITS, HASH_BITS - 2 * LEVEL_BITS
    rows = sized.withColumn("_b1", F.shiftright("h", shift1)).withColumn("_b2", F.shiftright("h", shift2))

    first = rows.groupBy("source", "_b1").agg(F.sum("size").alias("_size"))
    one = _boundary(join_bounded(first, goals.select("source", "need"), ["source"], "inner", n_sources), "_b1")
    second = join_bounded(rows, one, ["source", "_b1"], "inner", n_sources).groupBy("source", "_b2").agg(F.sum("size").alias("_size"), F.first("need").alias("need"))
    two = _boundary(second, "_b2")
    third = join_bounded(rows, two, ["source", "_b2"], "inner", n_sources).groupBy("source", "h").agg(F.sum("size").alias("_size"), F.first("need").alias("need"))
    w = W.partitionBy("source").orderBy("h")
    near = third.withColumn("_upto", F.sum("_size").over(w)).withColumn("_i", F.row_number().over(w))
    with_none = near.filter("_i = 1").select("source", "need", (F.col("h") - 1).alias("h"), F.lit(0).cast("long").alias("_upto"))
    near = near.select("source", "need", "h", "_upto").unionByName(with_none)
    cut = near.groupBy("source").agg(F.min_by("h", F.struct(F.abs(F.col("_upto") - F.col("need")), F.col("h"))).alias("cut"))
    return join_bounded(goals, cut, ["source"], "left", n_sources).withColumn("cut", F.coalesce("cut", F.lit(-1)))


def measured(docs: DataFrame) -> DataFrame:
    """doc_id, source, and further columns of ``docs``, with ``size`` (words) and ``h``."""
    size = F.coalesce(F.regexp_count(F.col("text"), F.lit(SPACE_WORDS)), F.lit(0)).cast("long")
    return docs.withColumns({"source": F.col("source").cast("string"), "size": size, "h": hash_of()})


def plan(narrow: DataFrame, weights: tuple[int, ...], share: float, limit: float) -> tuple[DataFrame, int]:
    """Per source: size, target, copies and hash threshold; and how many sources there are.
    ``narrow`` (source, size, h) is passed over four times."""
    totals = materialize(narrow.groupBy("source").agg(F.sum("size").alias("source_size")), "mix-totals")
    n_sources = totals.count()
    return materialize(thresholds(narrow, targets(totals, weights, share, limit), n_sources), "mix-cuts"), n_sources


def taken(rows: DataFrame, cuts: DataFrame, n_sources: int) -> DataFrame:
    """Rows with their source's size and target, how often the mix takes them, and how many words that is."""
    times = F.col("copies") + F.when(F.col("h") <= F.col("cut"), 1).otherwise(0)
    out = join_bounded(rows, cuts, ["source"], "inner", n_sources)
    return out.withColumn("times", times.cast("long")).withColumn("taken", F.col("size") * F.col("times"))


def mix(docs: DataFrame, weights: tuple[int, ...] = (3, 1, 2), share: float = 1.5, limit: float = 2.0) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, times, taken.

    Sources weigh ``weights`` in turn by code point (null last) and share ``share`` times all words; no source
    gets more than ``limit`` times its own words.
    The text is read once; all later passes run over a narrow table. Row skew does no harm: every aggregate
    combines map-side and per-source rows are broadcast, after their number is checked.
    """
    narrow = materialize(measured(docs).select("doc_id", "source", "size", "h"), "mix")
    cuts, n_sources = plan(narrow, weights, share, limit)
    return taken(narrow, cuts, n_sources).select("doc_id", "source", "size", "source_size", "target", "times", "taken")


def mixed_documents(docs: DataFrame, weights: tuple[int, ...] = (3, 1, 2), share: float = 1.5, limit: float = 2.0) -> DataFrame:
    """The documents of the mix, as often as it takes them, with the columns of ``docs``. Texts are read twice and
    never shuffled or sorted: the thresholds are a filter."""
    narrow = materialize(measured(docs).select("source", "size", "h"), "mix")
    cuts, n_sources = plan(narrow, weights, share, limit)
    out = taken(measured(docs), cuts, n_sources).filter("times > 0")
    return out.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("times").cast("int")))).select(*docs.columns)


ORACLE = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '') || ':' || md5(coalesce(text, ''))), 1, 15))::BIGINT AS h
  FROM documents),
totals AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
ranked AS (SELECT *, row_number() OVER (ORDER BY source IS NULL, source) - 1 AS r FROM totals),
weighed AS (SELECT *, CASE r % 3 WHEN 0 THEN 3 WHEN 1 THEN 1 ELSE 2 END AS weight, 2.0::DOUBLE * source_size AS cap,
                   1.5::DOUBLE * sum(source_size) OVER () AS budget FROM ranked),
filled AS (SELECT *, row_number() OVER o AS k,
             (budget - coalesce(sum(cap) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
             / sum(weight) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS lvl
           FROM weighed WINDOW o AS (ORDER BY cap / weight, r)),
lev AS (SELECT min_by(lvl, k) AS lvl FROM filled WHERE lvl * weight <= cap),
goals AS (SELECT source, source_size, coalesce(least(cap, weight * lev.lvl), cap) AS target FROM filled LEFT JOIN lev ON true),
need AS (SELECT *, (target > source_size)::INT AS copies, CASE WHEN target > source_size THEN target - source_size ELSE target END AS need FROM goals),
ties AS (SELECT source, h, sum(size) AS size FROM sized GROUP BY source, h),
cum AS (SELECT source, h, sum(size) OVER (PARTITION BY source ORDER BY h) AS upto FROM ties
        UNION ALL SELECT source, -1, 0 FROM totals),
cut AS (SELECT c.source, arg_min(c.h, (abs(c.upto - n.need), c.h)) AS cut
        FROM cum c JOIN need n ON c.source IS NOT DISTINCT FROM n.source GROUP BY c.source)
SELECT s.doc_id, s.size, n.source_size, n.target, (s.size * (n.copies + (s.h <= c.cut)::INT))::BIGINT AS taken
FROM sized s JOIN need n ON s.source IS NOT DISTINCT FROM n.source JOIN cut c ON s.source IS NOT DISTINCT FROM c.source
"""
