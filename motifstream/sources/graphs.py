"""Graphs derived from the given tables, as EDGES(u < v), each with SQL text for DuckDB.

Vertices of several kinds are told apart by id * kinds + kind.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.streams import as_edges


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _kind(column: str, kinds: int, kind: int) -> Column:
    return F.col(column).cast("bigint") * kinds + kind


def _together(df: DataFrame, group: str, item: str) -> DataFrame:
    """Pairs of items that share a group."""
    rows = df.select(F.col(group).alias("g"), F.col(item).cast("bigint").alias("i")).distinct()
    return as_edges(rows.alias("a").join(rows.alias("b"), (F.col("a.g") == F.col("b.g")) & (F.col("a.i") < F.col("b.i"))).select(F.col("a.i").alias("a"), F.col("b.i").alias("b")), "a", "b")


def copurchase(spark, d):
    return _together(table(spark, d, "lineitem"), "l_orderkey", "l_partkey")


def cosupplier(spark, d):
    return _together(table(spark, d, "lineitem"), "l_orderkey", "l_suppkey")


def _bought(spark, d):
    orders = table(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", "o_orderstatus")
    return table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey").join(orders, "l_orderkey")


def cust_part(spark, d):
    return as_edges(_bought(spark, d).select(_kind("o_custkey", 2, 0).alias("a"), _kind("l_partkey", 2, 1).alias("b")), "a", "b")


def supp_part(spark, d):
    return as_edges(table(spark, d, "lineitem").select(_kind("l_suppkey", 2, 0).alias("a"), _kind("l_partkey", 2, 1).alias("b")), "a", "b")


def cust_supp(spark, d):
    return as_edges(_bought(spark, d).select(_kind("o_custkey", 2, 0).alias("a"), _kind("l_suppkey", 2, 1).alias("b")), "a", "b")


def order_part(spark, d):
    return as_edges(table(spark, d, "lineitem").select(_kind("l_orderkey", 2, 0).alias("a"), _kind("l_partkey", 2, 1).alias("b")), "a", "b")


def cust_part_supp(spark, d):
    ends = F.explode(F.array(*(F.struct(_kind(a, 3, i).alias("a"), _kind(b, 3, j).alias("b")) for a, i, b, j in (("o_custkey", 0, "l_partkey", 1), ("l_suppkey", 2, "l_partkey", 1), ("o_custkey", 0, "l_suppkey", 2)))))
    return as_edges(_bought(spark, d).select(ends.alias("e")).select("e.a", "e.b"), "a", "b")


def user_seq(spark, d):
    """Users of consecutive events; event ids follow the time order, which makes the step an equi-join, not a global window."""
    e = table(spark, d, "events").select("event_id", F.col("user_id").cast("bigint").alias("a"))
    return as_edges(e.join(e.select((F.col("event_id") - 1).alias("event_id"), F.col("a").alias("b")), "event_id").select("a", "b"), "a", "b")


def user_key(spark, d):
    k = F.get_json_object("props", "$.k").cast("bigint")
    return as_edges(table(spark, d, "events").select(_kind("user_id", 2, 0).alias("a"), (k * 2 + 1).alias("b")), "a", "b")


def near_docs(spark, d):
    lines = table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line")).filter(F.length("line") > 10)
    return _together(lines, "line", "doc_id")


def hierarchy(spark, d):
    c = table(spark, d, "customer").select(_kind("c_custkey", 3, 0).alias("a"), _kind("c_nationkey", 3, 2).alias("b"))
    s = table(spark, d, "supplier").select(_kind("s_suppkey", 3, 1).alias("a"), _kind("s_nationkey", 3, 2).alias("b"))
    return as_edges(c.unionByName(s), "a", "b")


def geo_books(spark, d):
    nation = table(spark, d, "nation")
    c = table(spark, d, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    s = table(spark, d, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
    parts = [
        nation.select(_kind("n_nationkey", 4, 2).alias("a"), _kind("n_regionkey", 4, 3).alias("b")),
        *(x.select(_kind(k, 4, i).alias("a"), _kind(t, 4, j).alias("b")) for x, k, i in ((c, "c_custkey", 0), (s, "s_suppkey", 1)) for t, j in (("n_nationkey", 2), ("n_regionkey", 3))),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return as_edges(out, "a", "b")


def page_links(spark, d):
    """Pages and the targets that they link to; a target's id comes from a hash of its text."""
    links = table(spark, d, "pages").select(F.col("page_id").alias("a"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("target"))
    names = links.select("target").distinct().select("target", F.conv(F.substring(F.md5("target"), 1, 7), 16, 10).cast("bigint").alias("t"))
    return as_edges(links.join(names, "target").select((F.col("a") * 2).alias("a"), (F.col("t") * 2 + 1).alias("b")), "a", "b")


GRAPHS: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (copurchase, cosupplier, cust_part, supp_part, cust_supp, order_part, cust_part_supp, user_seq, user_key, near_docs, hierarchy, geo_books, page_links)}

_BOUGHT = "lineitem JOIN orders ON l_orderkey = o_orderkey"


def _edges_sql(pairs: str) -> str:
    return f"SELECT DISTINCT least(a, b)::BIGINT AS u, greatest(a, b)::BIGINT AS v FROM ({pairs}) WHERE a <> b"


def _together_sql(rows: str) -> str:
    return _edges_sql(f"SELECT x.i AS a, y.i AS b FROM ({rows}) x JOIN ({rows}) y ON x.g = y.g AND x.i < y.i")


#: DuckDB text of each graph's edges.
EDGES_SQL = {
    "copurchase": _together_sql("SELECT DISTINCT l_orderkey AS g, l_partkey AS i FROM lineitem"),
    "cosupplier": _together_sql("SELECT DISTINCT l_orderkey AS g, l_suppkey AS i FROM lineitem"),
    "cust_part": _edges_sql(f"SELECT o_custkey * 2 AS a, l_partkey * 2 + 1 AS b FROM {_BOUGHT}"),
    "supp_part": _edges_sql("SELECT l_suppkey * 2 AS a, l_partkey * 2 + 1 AS b FROM lineitem"),
    "cust_supp": _edges_sql(f"SELECT o_custkey * 2 AS a, l_suppkey * 2 + 1 AS b FROM {_BOUGHT}"),
    "order_part": _edges_sql("SELECT l_orderkey * 2 AS a, l_partkey * 2 + 1 AS b FROM lineitem"),
    "cust_part_supp": _edges_sql(f"SELECT o_custkey * 3 AS a, l_partkey * 3 + 1 AS b FROM {_BOUGHT} UNION ALL SELECT l_suppkey * 3 + 2, l_partkey * 3 + 1 FROM lineitem UNION ALL SELECT o_custkey * 3, l_suppkey * 3 + 2 FROM {_BOUGHT}"),
    "user_seq": _edges_sql("SELECT user_id AS a, lead(user_id) OVER (ORDER BY ts, event_id) AS b FROM events"),
    "user_key": _edges_sql("SELECT user_id * 2 AS a, (props->>'$.k')::BIGINT * 2 + 1 AS b FROM events"),
    "alive_orders": _edges_sql(f"SELECT o_custkey * 2 AS a, l_partkey * 2 + 1 AS b FROM {_BOUGHT} WHERE o_orderstatus <> 'F'"),
    "alive_events": _edges_sql("SELECT user_id * 2 AS a, (props->>'$.k')::BIGINT * 2 + 1 AS b FROM events WHERE event_type <> 'error'"),
    "user_key_odd": _edges_sql("SELECT user_id * 2 AS a, (props->>'$.k')::BIGINT * 2 + 1 AS b FROM events") + " AND greatest(a, b) % 4 <> 1",
    "near_docs": _together_sql("SELECT DISTINCT trim(line) AS g, doc_id AS i FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line)) > 10"),
    "hierarchy": _edges_sql("SELECT c_custkey * 3 AS a, c_nationkey * 3 + 2 AS b FROM customer UNION ALL SELECT s_suppkey * 3 + 1, s_nationkey * 3 + 2 FROM supplier"),
    "geo_books": _edges_sql(
        "SELECT n_nationkey * 4 + 2 AS a, n_regionkey * 4 + 3 AS b FROM nation UNION ALL SELECT c_custkey * 4, c_nationkey * 4 + 2 FROM customer UNION ALL SELECT c_custkey * 4, n_regionkey * 4 + 3 FROM customer JOIN nation ON c_nationkey = n_nationkey "
        "UNION ALL SELECT s_suppkey * 4 + 1, s_nationkey * 4 + 2 FROM supplier UNION ALL SELECT s_suppkey * 4 + 1, n_regionkey * 4 + 3 FROM supplier JOIN nation ON s_nationkey = n_nationkey"
    ),
    "page_links": _edges_sql("SELECT page_id * 2 AS a, ('0x' || substr(md5(target), 1, 7))::BIGINT * 2 + 1 AS b FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages)"),
}
