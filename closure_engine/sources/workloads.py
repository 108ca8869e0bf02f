"""Edge relations on the given tables, as DataFrames and as SQL text over the same tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..operators import edges as E
from .tables import load


def order_chain(spark: SparkSession, d: str) -> DataFrame:
    return E.next_edges(load(spark, d, "orders"), "o_custkey", ["o_orderdate", "o_orderkey"], "o_orderkey")


def turn_chain(spark: SparkSession, d: str) -> DataFrame:
    t = load(spark, d, "conversations").select("conv_id", "turn", (F.col("conv_id") * 1000 + F.col("turn")).alias("node"))
    return E.next_edges(t, "conv_id", ["turn"], "node")


def session_chain(spark: SparkSession, d: str) -> DataFrame:
    return E.session_edges(load(spark, d, "events"), "user_id", "ts", "event_id", "6 hours")


def nation_trade(spark: SparkSession, d: str) -> DataFrame:
    line = load(spark, d, "lineitem").where("l_quantity >= 50 and l_returnflag = 'R'").select("l_orderkey", "l_suppkey")
    rows = line.join(load(spark, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(load(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return E.edges_of(rows, "s_nationkey", "c_nationkey")


def part_follow(least: int) -> Callable[[SparkSession, str], DataFrame]:
    def build(spark: SparkSession, d: str) -> DataFrame:
        order = ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate"]
        follows = Window.partitionBy("l_orderkey").orderBy(*order)
        rows = load(spark, d, "lineitem").select("l_quantity", F.col("l_partkey").alias("a"), F.lead("l_partkey").over(follows).alias("b"))
        return E.edges_of(rows.where((F.col("l_quantity") >= least) & (F.col("a") != F.col("b"))), "a", "b")

    return build


def doc_copies(spark: SparkSession, d: str) -> DataFrame:
    return E.copies(load(spark, d, "documents").select("doc_id", "text"), "text", "doc_id")


def containment(spark: SparkSession, d: str) -> DataFrame:
    name = lambda letter, c: F.concat(F.lit(letter), F.col(c).cast("string"))
    parts = (
        E.edges_of(load(spark, d, "nation"), name("N", "n_nationkey"), name("R", "n_regionkey")),
        E.edges_of(load(spark, d, "customer"), name("C", "c_custkey"), name("N", "c_nationkey")),
        E.edges_of(load(spark, d, "orders"), name("O", "o_orderkey"), name("C", "o_custkey")),
    )
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def part_tree4(spark: SparkSession, d: str) -> DataFrame:
    return E.tree(load(spark, d, "part"), "p_partkey", 4)


def part_cylinder(spark: SparkSession, d: str) -> DataFrame:
    part = load(spark, d, "part").select(F.col("p_partkey").alias("k"))
    n = part.count()
    w = n // 20
    rows = part.where(F.col("k") < n - w).select("k", F.explode(F.array(F.lit(0), F.lit(1))).alias("j"))
    return E.edges_of(rows, F.col("k"), ((F.floor(F.col("k") / w) + 1) * w + (F.col("k") % w + F.col("j")) % w).cast("bigint"))


def nearest_vec(spark: SparkSession, d: str) -> DataFrame:
    return E.nearest(load(spark, d, "embeddings"), "vec_id", "embedding")


def page_folders(spark: SparkSession, d: str) -> DataFrame:
    return E.url_edges(load(spark, d, "pages"), "url")


WORKLOADS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "order_chain": order_chain,
    "turn_chain": turn_chain,
    "session_chain": session_chain,
    "nation_trade": nation_trade,
    "part_follow_49": part_follow(49),
    "part_follow_48": part_follow(48),
    "part_follow_46": part_follow(46),
    "nearest_vec": nearest_vec,
    "page_folders": page_folders,
    "doc_copies": doc_copies,
    "containment": containment,
    "part_tree4": part_tree4,
    "part_cylinder": part_cylinder,
}

_FOLLOW = """SELECT DISTINCT a AS x, b AS y FROM (SELECT l_quantity, l_partkey AS a, lead(l_partkey) OVER (PARTITION BY l_orderkey
 ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_shipdate) AS b FROM lineitem) WHERE l_quantity >= {least} AND a <> b"""

SQL: dict[str, str] = {
    "order_chain": "SELECT DISTINCT x, y FROM (SELECT o_orderkey AS x, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS y FROM orders) WHERE y IS NOT NULL",
    "turn_chain": "SELECT DISTINCT x, y FROM (SELECT conv_id * 1000 + turn AS x, lead(conv_id * 1000 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS y FROM conversations) WHERE y IS NOT NULL",
    "session_chain": "SELECT DISTINCT x, y FROM (SELECT event_id AS x, ts, lead(event_id) OVER w AS y, lead(ts) OVER w AS u FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE u <= ts + INTERVAL 6 HOUR",
    "nation_trade": "SELECT DISTINCT CAST(s_nationkey AS BIGINT) AS x, CAST(c_nationkey AS BIGINT) AS y FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE l_quantity >= 50 AND l_returnflag = 'R'",
    "part_follow_49": _FOLLOW.format(least=49),
    "part_follow_48": _FOLLOW.format(least=48),
    "part_follow_46": _FOLLOW.format(least=46),
    "nearest_vec": """SELECT x, y FROM (SELECT a.vec_id AS x, b.vec_id AS y, row_number() OVER (PARTITION BY a.vec_id
 ORDER BY round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 9) DESC, b.vec_id) AS k FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE k = 1""",
    "page_folders": """SELECT DISTINCT list_aggregate(p[1:k], 'string_agg', '/') AS x, list_aggregate(p[1:k - 1], 'string_agg', '/') AS y FROM (SELECT p, unnest(range(2, len(p) + 1)) AS k FROM (
 SELECT list_concat([regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)], list_filter(string_split(regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1), '/'), lambda s: s <> '')) AS p FROM pages WHERE regexp_matches(url, '^[a-z]+://[^/?#]')))""",
    "doc_copies": "SELECT DISTINCT a.doc_id AS x, b.doc_id AS y FROM documents a JOIN documents b ON a.text = b.text AND a.doc_id <> b.doc_id",
    "containment": "SELECT 'N' || n_nationkey AS x, 'R' || n_regionkey AS y FROM nation UNION SELECT 'C' || c_custkey, 'N' || c_nationkey FROM customer UNION SELECT 'O' || o_orderkey, 'C' || o_custkey FROM orders",
    "part_tree4": "SELECT DISTINCT p_partkey AS x, p_partkey // 4 AS y FROM part WHERE p_partkey > 0",
    "part_cylinder": "SELECT DISTINCT p_partkey AS x, (p_partkey // w + 1) * w + (p_partkey % w + j) % w AS y FROM part, (SELECT count(*) AS c, count(*) // 20 AS w FROM part), (VALUES (0), (1)) AS t(j) WHERE p_partkey < c - w",
}
