"""Relational operators around the methods, each as a query on the given tables with its DuckDB twin."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators import exact, moments, streams
from ..sources.graphs import EDGES_SQL, GRAPHS, table

_E = f"WITH e AS MATERIALIZED ({EDGES_SQL['user_seq']}), a AS (SELECT u AS src, v AS dst FROM e UNION ALL SELECT v, u FROM e), w AS (SELECT i.dst AS p, j.dst AS q, i.src AS mid FROM a i JOIN a j ON i.src = j.src AND i.dst < j.dst) "


def _g(spark, d):
    return GRAPHS["user_seq"](spark, d)


def _hinted(hint):
    def run(spark, d):
        a = streams.arcs(_g(spark, d))
        left, right = a.select(F.col("src").alias("mid"), F.col("dst").alias("p")), a.select(F.col("src").alias("mid"), F.col("dst").alias("q")).hint(hint)
        return left.join(right, "mid").filter("p < q").agg(F.count("*").alias("wedges"))

    return run


def _closing(how):
    def run(spark, d):
        e = _g(spark, d)
        return exact.wedges(e).join(e.select(F.col("u").alias("p"), F.col("v").alias("q")), ["p", "q"], how).agg(F.count("*").alias("wedges"))

    return run


def _places(spark, d):
    """Each triangle of customer or supplier, nation and region, with its names."""
    t = exact.triangle_rows(GRAPHS["geo_books"](spark, d)).select(F.array("a", "b", "c").alias("x"))

    def of_kind(k: int):
        return F.floor(F.get(F.filter("x", lambda v: v % 4 == k), F.lit(0)) / 4).cast("int")

    at = [of_kind(2).alias("nation"), of_kind(3).alias("region")]
    n, r = table(spark, d, "nation").select("n_nationkey", "n_name"), table(spark, d, "region").select("r_regionkey", "r_name")
    return t.select(*at).join(n, F.col("nation") == F.col("n_nationkey")).join(r, F.col("region") == F.col("r_regionkey"))


def _grouped(kind):
    def run(spark, d):
        return getattr(_places(spark, d), kind)("r_name", "n_name").agg(F.grouping_id().cast("bigint").alias("gid"), F.count("*").alias("triangles"))

    return run


def _by_arrays(edges):
    """Codegrees by intersecting neighbour lists, for the pairs that some wedge joins."""
    lists = streams.neighbour_lists(edges)
    pairs = exact.wedges(edges).select("p", "q").distinct()
    both = pairs.join(lists.select(F.col("src").alias("p"), F.col("nbrs").alias("x")), "p").join(lists.select(F.col("src").alias("q"), F.col("nbrs").alias("y")), "q")
    return both.select("p", "q", F.size(F.array_intersect("x", "y")).cast("bigint").alias("x"))


def _asof(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return table(spark, d, "events").select("event_id", F.last("event_id").over(w).alias("before"))


def _components(spark, d):
    """Clusters of documents that share lines, by least labels until nothing changes."""
    e = streams.arcs(GRAPHS["near_docs"](spark, d)).persist()
    labels = e.groupBy(F.col("src").alias("id")).agg(F.least(F.first("src"), F.min("dst")).alias("label"))
    while True:
        labels = labels.persist()
        near = e.join(labels.withColumnRenamed("id", "dst"), "dst").groupBy(F.col("src").alias("id")).agg(F.min("label").alias("other"))
        fresh = labels.join(near, "id").select("id", F.least("label", "other").alias("label"), F.col("label").alias("was")).checkpoint()
        done = fresh.filter("label <> was").isEmpty()
        labels = fresh.select("id", "label")
        if done:
            return labels


def _checkpointed(run):
    def with_dir(spark, d):
        if spark.sparkContext.getCheckpointDir() is None:
            import tempfile

            folder = spark.conf.get("spark.checkpoint.dir", None) or (tempfile.mkdtemp() if spark.sparkContext.master.startswith("local") else None)
            spark.sparkContext.setCheckpointDir(folder)
        return run(spark, d)

    return with_dir


_PLACES = (
    f"WITH e AS MATERIALIZED ({EDGES_SQL['geo_books']}), t AS (SELECT [i.u, i.v, j.v] AS x FROM e i JOIN e j ON i.v = j.u JOIN e k ON k.u = i.u AND k.v = j.v), "
    "g AS (SELECT r_name, n_name FROM t JOIN nation ON n_nationkey = list_filter(x, lambda v: v % 4 = 2)[1] // 4 JOIN region ON r_regionkey = list_filter(x, lambda v: v % 4 = 3)[1] // 4) "
)
CATALOGUE = {
    "op_edges_canonical": (_g, EDGES_SQL["user_seq"]),
    "op_degree_topk": (lambda s, d: exact.vertices(GRAPHS["copurchase"](s, d)).orderBy(F.desc("degree"), "id").limit(20), f"SELECT id, count(*)::BIGINT AS degree FROM (SELECT u AS id FROM ({EDGES_SQL['copurchase']}) UNION ALL SELECT v FROM ({EDGES_SQL['copurchase']})) GROUP BY id ORDER BY degree DESC, id LIMIT 20"),
    "op_degree_histogram": (lambda s, d: exact.vertices(GRAPHS["cust_part"](s, d)).groupBy((F.length(F.bin("degree")) - 1).cast("bigint").alias("level")).agg(F.count("*").alias("vertices")), f"SELECT floor(log2(k))::BIGINT AS level, count(*)::BIGINT AS vertices FROM (SELECT count(*) AS k FROM (SELECT u AS id FROM ({EDGES_SQL['cust_part']}) UNION ALL SELECT v FROM ({EDGES_SQL['cust_part']})) GROUP BY id) GROUP BY 1"),
    **{f"op_wedge_join_{h}": (_hinted(h), _E + "SELECT count(*)::BIGINT AS wedges FROM w") for h in ("merge", "shuffle_hash", "broadcast")},
    "op_closing_semi": (_closing("left_semi"), _E + "SELECT count(*)::BIGINT AS wedges FROM w WHERE EXISTS (SELECT 1 FROM e WHERE e.u = w.p AND e.v = w.q)"),
    "op_open_wedges_anti": (_closing("left_anti"), _E + "SELECT count(*)::BIGINT AS wedges FROM w WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.u = w.p AND e.v = w.q)"),
    **{f"op_{kind}_triangles": (_grouped(kind), _PLACES + f"SELECT r_name, n_name, grouping_id(r_name, n_name)::BIGINT AS gid, count(*)::BIGINT AS triangles FROM g GROUP BY {kind.upper()} (r_name, n_name)") for kind in ("rollup", "cube")},
    "op_asof_last_event": (_asof, "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events"),
    "op_distinct_aggs": (lambda s, d: table(s, d, "lineitem").agg(F.countDistinct("l_orderkey").alias("orders"), F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers")), "SELECT count(DISTINCT l_orderkey)::BIGINT AS orders, count(DISTINCT l_partkey)::BIGINT AS parts, count(DISTINCT l_suppkey)::BIGINT AS suppliers FROM lineitem"),
    "op_approx_vertices": (lambda s, d: table(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("about_parts")), None),
    "op_window_running": (lambda s, d: table(s, d, "orders").select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, 0)).alias("nth")), "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING)::BIGINT AS nth FROM orders"),
    "op_array_codegree": (lambda s, d: _by_arrays(_g(s, d)), _E + "SELECT p, q, count(*)::BIGINT AS x FROM w GROUP BY ALL"),
    "op_explode_pairs": (lambda s, d: moments.list_updates(streams.neighbour_lists(_g(s, d))).groupBy("p", "q").agg(F.count("*").alias("x")), _E + "SELECT p, q, count(*)::BIGINT AS x FROM w GROUP BY ALL"),
    "op_json_props": (lambda s, d: table(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast("bigint").alias("k")).agg(F.count("*").alias("n")), "SELECT (props->>'$.k')::BIGINT AS k, count(*)::BIGINT AS n FROM events GROUP BY 1"),
    "op_string_lines": (lambda s, d: table(s, d, "documents").select("doc_id", F.size(F.filter(F.split("text", "\n"), lambda x: F.length(F.trim(x)) > 10)).cast("bigint").alias("lines")), "SELECT doc_id, len(list_filter(string_split(text, chr(10)), lambda x: length(trim(x)) > 10))::BIGINT AS lines FROM documents"),
    "op_date_buckets": (lambda s, d: table(s, d, "orders").groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("month")).agg(F.count("*").alias("orders")), "SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*)::BIGINT AS orders FROM orders GROUP BY 1"),
    "op_hash4": (lambda s, d: table(s, d, "lineitem").select(F.col("l_partkey").alias("k")).distinct().agg(F.sum(_hash("k")).alias("total"), F.min(_hash("k")).alias("least"), F.max(_hash("k")).alias("most")), None),
    "op_components": (_checkpointed(_components), f"WITH RECURSIVE e AS MATERIALIZED ({EDGES_SQL['near_docs']}), a AS MATERIALIZED (SELECT u AS src, v AS dst FROM e UNION ALL SELECT v, u FROM e), r(id, label) AS (SELECT DISTINCT src, src FROM a UNION SELECT a.dst, r.label FROM r JOIN a ON a.src = r.id WHERE r.label < a.dst) SELECT id, min(label)::BIGINT AS label FROM r GROUP BY id"),
}


def _hash(x):
    from ..functions.hashing import vertex_hash

    return vertex_hash(x, 1, "parity")


def _parity_sql():
    from ..functions.hashing import vertex_hash_sql

    h = vertex_hash_sql("k", 1, "parity")
    return f"SELECT sum({h})::BIGINT AS total, min({h})::BIGINT AS least, max({h})::BIGINT AS most FROM (SELECT DISTINCT l_partkey AS k FROM lineitem)"


CATALOGUE["op_hash4"] = (CATALOGUE["op_hash4"][0], _parity_sql())
