"""The experiment graphs, built from the given tables: each as a plan for Spark and as SQL for DuckDB.

Both give raw pairs (src, dst): any direction, repeats and loops allowed.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from starweave.functions.ids import encode_ids, entity_id
from starweave.sources.rmat import rmat, rmat_sql
from starweave.sources.tables import load
from starweave.sources.vectors import cosine_pairs

CUSTOMER, ORDER, PART, SUPPLIER = range(4)
#: Quantity limits, session gap, least line length and least cosine of the derived graphs.
SMALL_QUANTITY, GAP_HOURS, LINE_CHARS, COSINE = 5, 6, 80, 0.35


@dataclass(frozen=True)
class Graph:
    name: str
    build: Callable[[SparkSession, str], DataFrame]
    sql: str
    stands_for: str


def _pairs(df: DataFrame, src, dst) -> DataFrame:
    return df.select(src.cast("long").alias("src"), dst.cast("long").alias("dst"))


def order_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs(load(spark, sf_dir, "lineitem"), entity_id(F.col("l_orderkey"), ORDER, 4), entity_id(F.col("l_partkey"), PART, 4))


def cust_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    both = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return _pairs(both, entity_id(F.col("c_custkey"), CUSTOMER, 4), entity_id(F.col("o_orderkey"), ORDER, 4))


def order_part_sparse(spark: SparkSession, sf_dir: str) -> DataFrame:
    few = load(spark, sf_dir, "lineitem").filter((F.col("l_quantity") <= SMALL_QUANTITY) & (F.col("l_returnflag") == "R"))
    return _pairs(few, entity_id(F.col("l_orderkey"), ORDER, 4), entity_id(F.col("l_partkey"), PART, 4))


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    few = load(spark, sf_dir, "lineitem").filter(F.col("l_quantity") <= SMALL_QUANTITY).select("l_orderkey", "l_partkey")
    a, b = few.alias("a"), few.alias("b")
    both = a.join(b, (F.col("a.l_orderkey") == F.col("b.l_orderkey")) & (F.col("a.l_partkey") < F.col("b.l_partkey")))
    return _pairs(both, F.col("a.l_partkey"), F.col("b.l_partkey"))


def geo_hub(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = load(spark, sf_dir, "nation")
    kinds = {"region": 0, "nation": 1, "customer": 2, "supplier": 3}
    of = lambda column, kind: entity_id(F.col(column), kinds[kind], 8)
    out = _pairs(load(spark, sf_dir, "customer"), of("c_custkey", "customer"), of("c_nationkey", "nation"))
    out = out.unionByName(_pairs(load(spark, sf_dir, "supplier"), of("s_suppkey", "supplier"), of("s_nationkey", "nation")))
    return out.unionByName(_pairs(nation, of("n_nationkey", "nation"), of("n_regionkey", "region")))


def _chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    last = W.partitionBy("user_id").orderBy("ts", "event_id")
    events = load(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    return events.withColumns({"before": F.lag("event_id").over(last), "then": F.lag("ts").over(last)}).filter("before is not null")


def event_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs(_chain(spark, sf_dir), F.col("event_id"), F.col("before"))


def event_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs(_chain(spark, sf_dir).filter(F.expr(f"ts - then <= interval {GAP_HOURS} hours")), F.col("event_id"), F.col("before"))


def doc_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", F.md5("text").alias("h"))
    least = docs.groupBy("h").agg(F.min("doc_id").alias("least"))
    return _pairs(docs.join(least, "h"), F.col("doc_id"), F.col("least"))


def _doc_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line"))
    return lines.filter(F.length("line") >= LINE_CHARS).select("doc_id", F.md5("line").alias("h")).distinct()


def doc_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document linked to the least one of every line they share: the components of all pairs, without the pairs."""
    lines = _doc_lines(spark, sf_dir)
    least = lines.groupBy("h").agg(F.min("doc_id").alias("least"))
    return _pairs(lines.join(least, "h").filter("doc_id <> least"), F.col("doc_id"), F.col("least"))


def emb_sim(spark: SparkSession, sf_dir: str, block: int = 500) -> DataFrame:
    """All pairs of the vectors, exactly and at any size: about ``block`` rows are compared at once, as a matrix product."""
    vectors = load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").alias("v"))
    pairs = cosine_pairs(vectors, COSINE, block)
    return _pairs(pairs, F.col("src"), F.col("dst"))


def conv_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Node ids are conv_id * 1000 + turn, with a larger multiplier where a conversation has more turns than that."""
    turns = load(spark, sf_dir, "conversations").select("conv_id", "turn")
    least, most = turns.agg(F.min("turn"), F.max("turn")).first()
    low = min(least or 0, 0)
    span = max(1000, (most or 0) - low + 1)
    node = lambda t: F.col("conv_id") * span + t - low
    after = turns.select("conv_id", (F.col("turn") - 1).alias("turn"))
    return _pairs(turns.join(after, ["conv_id", "turn"]), node(F.col("turn")), node(F.col("turn") + 1))


def page_host_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The graph with its own, textual ids (page, host)."""
    pages = load(spark, sf_dir, "pages")
    host = F.regexp_extract("url", r"//([^/]*)", 1)
    return pages.select(F.concat(F.lit("p:"), F.col("page_id").cast("string")).alias("page"), F.concat(F.lit("h:"), host).alias("host"))


def page_host(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_ids(page_host_names(spark, sf_dir), "page", "host")[0]


def _lag_sql(columns: str, condition: str = "") -> str:
    w = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"
    return f"SELECT event_id AS src, before AS dst FROM (SELECT event_id, ts, lag(event_id) {w} AS before, lag(ts) {w} AS prev FROM events) WHERE before IS NOT NULL {condition}"


_LINES_SQL = f"""SELECT DISTINCT doc_id, md5(line) AS h FROM (SELECT doc_id, trim(unnest(string_split(text, chr(10)))) AS line FROM documents) WHERE length(line) >= {LINE_CHARS}"""
_PAGES_SQL = "SELECT 'p:' || page_id AS page, 'h:' || regexp_extract(url, '//([^/]*)', 1) AS host FROM pages"
#: All pairs of documents that share a line; the same components as the links of g09.
LINE_PAIRS_SQL = f"WITH l AS ({_LINES_SQL}) SELECT a.doc_id AS src, b.doc_id AS dst FROM l a JOIN l b ON a.h = b.h AND a.doc_id < b.doc_id"
DICTIONARY_SQL = f"""SELECT raw, row_number() OVER (ORDER BY raw) - 1 AS id FROM (SELECT page AS raw FROM ({_PAGES_SQL}) UNION SELECT host FROM ({_PAGES_SQL}))"""


def _rmat(scale: int, factor: int) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: rmat(spark, scale, factor)


GRAPHS: dict[str, Graph] = {g.name[:3]: g for g in (
    Graph("g01_order_part", order_part, f"SELECT l_orderkey * 4 + {ORDER} AS src, l_partkey * 4 + {PART} AS dst FROM lineitem", "social graphs with one giant component"),
    Graph("g02_cust_order", cust_order, f"SELECT c_custkey * 4 + {CUSTOMER} AS src, o_orderkey * 4 + {ORDER} AS dst FROM orders JOIN customer ON o_custkey = c_custkey", "many shallow stars"),
    Graph("g03_order_part_sparse", order_part_sparse, f"SELECT l_orderkey * 4 + {ORDER} AS src, l_partkey * 4 + {PART} AS dst FROM lineitem WHERE l_quantity <= {SMALL_QUANTITY} AND l_returnflag = 'R'", "sparse citations"),
    Graph("g04_copurchase", copurchase, f"SELECT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey WHERE a.l_quantity <= {SMALL_QUANTITY} AND b.l_quantity <= {SMALL_QUANTITY}", "mixed sizes"),
    Graph("g05_geo_hub", geo_hub, "SELECT c_custkey * 8 + 2 AS src, c_nationkey::BIGINT * 8 + 1 AS dst FROM customer UNION ALL SELECT s_suppkey * 8 + 3, s_nationkey::BIGINT * 8 + 1 FROM supplier UNION ALL SELECT n_nationkey::BIGINT * 8 + 1, n_regionkey::BIGINT * 8 FROM nation", "extreme hubs"),
    Graph("g06_event_chain", event_chain, _lag_sql(""), "long paths"),
    Graph("g07_event_session", event_session, _lag_sql("", f"AND ts - prev <= INTERVAL {GAP_HOURS} HOURS"), "sessions"),
    Graph("g08_doc_exact", doc_exact, "SELECT doc_id AS src, min(doc_id) OVER (PARTITION BY md5(text)) AS dst FROM documents", "stars of exact copies"),
    Graph("g09_doc_line", doc_line, f"SELECT * FROM (SELECT doc_id AS src, min(doc_id) OVER (PARTITION BY h) AS dst FROM ({_LINES_SQL})) WHERE src <> dst", "documents that share lines"),
    Graph("g10_emb_sim", emb_sim, f"WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings) SELECT a.vec_id AS src, b.vec_id AS dst FROM e a JOIN e b ON a.vec_id < b.vec_id WHERE list_cosine_similarity(a.v, b.v) >= {COSINE}", "similarity"),
    Graph("g11_conv_chain", conv_chain, "SELECT a.conv_id * 1000 + a.turn AS src, b.conv_id * 1000 + b.turn AS dst FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1", "short paths"),
    Graph("g12_page_host", page_host, f"WITH d AS ({DICTIONARY_SQL}) SELECT a.id AS src, b.id AS dst FROM ({_PAGES_SQL}) p JOIN d a ON p.page = a.raw JOIN d b ON p.host = b.raw", "hyperlinks with hubs"),
    Graph("g13_rmat", _rmat(10, 15), rmat_sql(10, 15), "synthetic power-law graphs"),
    Graph("g14_rmat_sparse", _rmat(12, 2), rmat_sql(12, 2), "one giant component and crumbs"),
)}
