"""Graphs derived from the given tables, on external ids: edges (src, dst, w) and their SQL.

Every builder drops self loops and repeated edges.  Self-joins are equi-joins on the shared
thing (order, line, token); group sizes are bounded where the definition bounds them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.frames import cut
from ..operators import nearest
from .tables import table

DOC_LINE_CHARS, DOC_LINE_MOST = 20, 50


def path_weight(src="src", dst="dst"):
    """Whole weights 1 to 5 from the ids of an edge."""
    return (1 + (7 * F.col(src) + 13 * F.col(dst)) % 5).cast("long")


def part_next(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey")
    after = items.select("l_orderkey", (F.col("l_linenumber") - 1).alias("l_linenumber"), F.col("l_partkey").alias("dst"))
    pairs = items.withColumnRenamed("l_partkey", "src").join(after, ["l_orderkey", "l_linenumber"]).where("src <> dst")
    return pairs.select("src", "dst").distinct().withColumn("w", path_weight())


def _together(rows: DataFrame, by: str, item: str) -> DataFrame:
    """Pairs of items that share ``by``, both directions, with the number of shared values."""
    rows = rows.select(by, item).distinct()
    other = rows.select(by, F.col(item).alias("dst"))
    pairs = rows.withColumnRenamed(item, "src").join(other, by).where("src <> dst")
    return pairs.groupBy("src", "dst").agg(F.count("*").alias("w"))


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _together(table(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey")


def copurchase_w2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return copurchase(spark, sf_dir).where("w >= 2")


def cosupply(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _together(table(spark, sf_dir, "lineitem"), "l_orderkey", "l_suppkey")


def doc_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line"))
    lines = lines.where(F.length("line") >= DOC_LINE_CHARS).select("doc_id", F.md5("line").alias("line")).distinct()
    known = lines.groupBy("line").agg(F.count("*").alias("n")).where(F.col("n").between(2, DOC_LINE_MOST))
    return _together(lines.join(known.select("line"), "line"), "line", "doc_id")


def cust_supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders, items = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
    offset = table(spark, sf_dir, "customer").agg((F.max("c_custkey") + 1).alias("shift"))
    pairs = orders.join(items, F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_custkey").alias("src"), "l_suppkey").distinct()
    return pairs.join(F.broadcast(offset)).select("src", (F.col("l_suppkey") + F.col("shift")).alias("dst"), F.lit(1).cast("long").alias("w"))


def ordered_next(rows: DataFrame, order: list[str], value: str) -> DataFrame:
    """rows with ``next``: the value of the row that follows in the global order, without a global window.

    Rows are range-partitioned and led within each partition; the last row of a partition gets
    the first value of the next one from a table with one row a partition.
    """
    ranged = cut(rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("pid", F.spark_partition_id()))
    heads = ranged.groupBy("pid").agg(F.min(F.struct(*order, value)).alias("head")).select("pid", F.col(f"head.{value}").alias("head"))
    heads = heads.select((F.dense_rank().over(Window.partitionBy(F.lit(0)).orderBy("pid"))).alias("at"), "pid", "head")
    follows = heads.join(heads.select((F.col("at") - 1).alias("at"), F.col("head").alias("after")), "at", "left").select("pid", "after")
    led = ranged.withColumn("next", F.lead(value).over(Window.partitionBy("pid").orderBy(*order)))
    return led.join(F.broadcast(follows), "pid").select(*rows.columns, F.coalesce("next", "after").alias("next"))


def user_relay(spark: SparkSession, sf_dir: str) -> DataFrame:
    led = ordered_next(table(spark, sf_dir, "events").select("ts", "event_id", "user_id"), ["ts", "event_id"], "user_id")
    pairs = led.where("next is not null and user_id <> next")
    return pairs.groupBy(F.col("user_id").alias("src"), F.col("next").alias("dst")).agg(F.count("*").alias("w"))


def emb_knn(spark: SparkSession, sf_dir: str, k: int = 5, block_rows: int = 2048) -> DataFrame:
    """k nearest vectors by inner product of floor(64 x), every vector against every other.

    Whole vectors of 64 small numbers are multiplied as matrices; pairs with any other vector (null, of another
    length, with null or large components) are scored row by row.
    """
    rows = table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.floor(64 * x.cast("double"))).alias("e"))
    plain = F.coalesce((F.size("e") == nearest.DIM) & F.forall("e", lambda x: x.isNotNull() & (F.abs(x) < nearest.LARGE)) & F.col("vec_id").isNotNull(), F.lit(False))
    found = nearest.nearest(rows.where(plain), k, block_rows)
    n, odd = rows.agg(F.count("*"), F.count_if(~plain)).first()
    if odd:
        blocks = max(8, -(-n // block_rows))
        found = found.union(_scored(rows.where(~plain), rows, blocks)).union(_scored(rows.where(plain), rows.where(~plain), blocks))
    best = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("w"), "dst"))
    return found.withColumn("at", best).where(F.col("at") <= k).select("src", "dst", "w")


def _scored(own: DataFrame, mate: DataFrame, blocks: int) -> DataFrame:
    """(src, dst, w) of all pairs, in a grid of blocks."""
    across = lambda name: F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias(name)
    own = own.select(F.col("vec_id").alias("src"), F.col("e").alias("a"), F.pmod("vec_id", F.lit(blocks)).alias("x"), across("y"))
    mate = mate.select(F.col("vec_id").alias("dst"), F.col("e").alias("b"), F.pmod("vec_id", F.lit(blocks)).alias("y"), across("x"))
    score = F.aggregate(F.zip_with("a", "b", lambda p, q: p * q), F.lit(0).cast("long"), lambda s, v: s + v)
    return own.join(mate, ["x", "y"]).where("src <> dst").select("src", "dst", score.alias("w"))


def page_nav(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    tokens = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).alias("token")).distinct()
    known = tokens.groupBy("token").agg(F.count("*").alias("n")).where(F.col("n").between(2, 20))
    return _together(tokens.join(known.select("token"), "token"), "token", "page_id")


def geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Region -> nation -> customer and supplier, each kind of id in a range of its own."""
    r, n = F.col("n_regionkey").cast("long"), F.col("n_nationkey").cast("long") + 1_000
    nation = table(spark, sf_dir, "nation").select(r.alias("src"), n.alias("dst"))
    leaf = lambda name, key, nat, shift: table(spark, sf_dir, name).select((F.col(nat).cast("long") + 1_000).alias("src"), (F.col(key) + shift).alias("dst"))
    every = nation.union(leaf("supplier", "s_suppkey", "s_nationkey", 1_000_000)).union(leaf("customer", "c_custkey", "c_nationkey", 1_000_000_000))
    return every.withColumn("w", F.lit(1).cast("long"))


def conv_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turn -> next turn of a conversation; a turn's id is conv_id * 10000 + turn."""
    own = F.col("conv_id") * 10_000 + F.col("turn")
    led = table(spark, sf_dir, "conversations").select(own.alias("src"), F.lead(own).over(Window.partitionBy("conv_id").orderBy("turn")).alias("dst"))
    return led.where("dst is not null").withColumn("w", F.lit(1).cast("long"))


GRAPHS = {f.__name__: f for f in (part_next, copurchase, copurchase_w2, cosupply, doc_line, cust_supp, user_relay, emb_knn, page_nav, geo, conv_chain)}


def _sql_together(rows: str, by: str, item: str) -> str:
    return f"SELECT a.{item} AS src, b.{item} AS dst, count(*) AS w FROM ({rows}) a JOIN ({rows}) b ON a.{by} = b.{by} AND a.{item} <> b.{item} GROUP BY 1, 2"


_LINES = f"""SELECT DISTINCT doc_id, md5(trim(line)) AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line)) >= {DOC_LINE_CHARS}"""
_TOKENS = """SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS token FROM pages"""
_COPURCHASE = _sql_together("SELECT DISTINCT l_orderkey, l_partkey FROM lineitem", "l_orderkey", "l_partkey")

#: DuckDB SQL of each graph.
GRAPH_SQL = {
    "part_next": "SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst, 1 + (7 * a.l_partkey + 13 * b.l_partkey) % 5 AS w FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND b.l_linenumber = a.l_linenumber + 1 WHERE a.l_partkey <> b.l_partkey",
    "copurchase": _COPURCHASE,
    "copurchase_w2": f"SELECT * FROM ({_COPURCHASE}) WHERE w >= 2",
    "cosupply": _sql_together("SELECT DISTINCT l_orderkey, l_suppkey FROM lineitem", "l_orderkey", "l_suppkey"),
    "doc_line": _sql_together(f"SELECT * FROM ({_LINES}) WHERE line IN (SELECT line FROM ({_LINES}) GROUP BY line HAVING count(*) BETWEEN 2 AND {DOC_LINE_MOST})", "line", "doc_id"),
    "cust_supp": "SELECT DISTINCT o_custkey AS src, l_suppkey + (SELECT max(c_custkey) + 1 FROM customer) AS dst, 1::BIGINT AS w FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "user_relay": "SELECT user_id AS src, nxt AS dst, count(*) AS w FROM (SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events) WHERE user_id <> nxt GROUP BY 1, 2",
    "emb_knn": """SELECT src, dst, w FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) AS r FROM (
  SELECT a.vec_id AS src, b.vec_id AS dst, list_sum(list_transform(range(1, 65), lambda i: floor(64 * a.embedding[i]::DOUBLE)::BIGINT * floor(64 * b.embedding[i]::DOUBLE)::BIGINT))::BIGINT AS w
  FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id)) WHERE r <= 5""",
    "page_nav": _sql_together(f"SELECT * FROM ({_TOKENS}) WHERE token IN (SELECT token FROM ({_TOKENS}) GROUP BY token HAVING count(*) BETWEEN 2 AND 20)", "token", "page_id"),
    "geo": """SELECT n_regionkey::BIGINT AS src, n_nationkey::BIGINT + 1000 AS dst, 1::BIGINT AS w FROM nation UNION ALL SELECT s_nationkey::BIGINT + 1000, s_suppkey + 1000000, 1 FROM supplier
  UNION ALL SELECT c_nationkey::BIGINT + 1000, c_custkey + 1000000000, 1 FROM customer""",
    "conv_chain": "SELECT src, dst, 1::BIGINT AS w FROM (SELECT conv_id * 10000 + turn AS src, lead(conv_id * 10000 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM conversations) WHERE dst IS NOT NULL",
}

__all__ = ["GRAPHS", "GRAPH_SQL", "path_weight", "ordered_next"]
