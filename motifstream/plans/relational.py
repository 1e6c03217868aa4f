"""Further relational operators that the methods are made of, each as a query with its DuckDB twin."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .. import twins
from ..functions import hashing as H
from ..operators import exact, moments, streams
from ..sources.graphs import EDGES_SQL, GRAPHS, table
from ..sources.shared import shared_folder
from ..tuning import level_grid
from .catalogue import _PLACES, _places


def _g(spark, d, graph="user_seq"):
    return GRAPHS[graph](spark, d)


def _outer_support(spark, d):
    return exact.triangles_per_edge(_g(spark, d, "cust_part_supp")).groupBy("t").agg(F.count("*").alias("edges"))


def _inweights(spark, d):
    """Arcs into each vertex from two vertex samples, with vertices that only one sample reaches."""
    a = streams.arcs(_g(spark, d, "user_key"))
    one, two = (a.filter(H.vertex_hash("src", 1, f"side{s}") < H.cut(0.05)).groupBy(F.col("dst").alias("head")).agg(F.count("*").alias(f"w{s}")) for s in (1, 2))
    return one.join(two, "head", "full_outer").select("head", F.coalesce("w1", F.lit(0)).alias("w1"), F.coalesce("w2", F.lit(0)).alias("w2"))


_SIDES = ", ".join(f"s{s} AS (SELECT dst AS head, count(*) AS w{s} FROM a WHERE {twins.sampled(H.vertex_hash_sql('src', 1, f'side{s}'), 0.05)} GROUP BY dst)" for s in (1, 2))
_GRID = level_grid(0.3, 2_100)
_BANDS = ", ".join(f"({i}, {twins.real((1 + 0.05) * z)}, {twins.real(2 * (1 - 0.05) * z)})" for i, (_, _, z) in enumerate(_GRID))


def _bands(spark):
    return spark.createDataFrame([(i, (1 + 0.05) * z, 2 * (1 - 0.05) * z) for i, (_, _, z) in enumerate(_GRID)], "grp int, lo double, hi double")


def _band_join(spark, d):
    """Diamonds with the levels whose band holds their size; levels are few."""
    x = exact.codegree(_g(spark, d, "supp_part")).filter("x > 1")
    return x.join(F.broadcast(_bands(spark)), (F.col("x") >= F.col("lo")) & (F.col("x") < F.col("hi"))).groupBy("grp").agg(F.count("*").alias("diamonds"))


def _overlaps(spark, d):
    """Pairs of the numbers of lines that parts have whose bands, as those of diamond sizes, overlap."""
    sizes = table(spark, d, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("g")).select("g").distinct()
    one, two = (sizes.select(F.col("g").alias(f"g{i}"), (F.col("g") * (1 + 0.05)).alias(f"lo{i}"), (F.col("g") * (2 * (1 - 0.05))).alias(f"hi{i}")) for i in (1, 2))
    return one.join(two, (F.col("lo1") < F.col("hi2")) & (F.col("lo2") < F.col("hi1")) & (F.col("g1") < F.col("g2"))).select("g1", "g2")


def _max_by_shift(spark, d):
    x = exact.codegree(_g(spark, d, "supp_part")).filter("x > 1")
    totals = x.join(F.broadcast(_bands(spark)), (F.col("x") >= F.col("lo")) & (F.col("x") < F.col("hi"))).groupBy("grp").agg(F.expr("sum(x * (x - 1)) div 2").alias("pairs"))
    return totals.agg(F.max_by("grp", F.struct("pairs", "grp")).alias("grp"), F.max("pairs").alias("pairs"))


def _customers(spark, d):
    return table(spark, d, "orders").select(F.col("o_custkey").alias("id")).dropna().distinct()


_CUSTOMERS = "(SELECT DISTINCT o_custkey AS id FROM orders WHERE o_custkey IS NOT NULL)"


def _median_of_means(spark, d):
    rows = _customers(spark, d).select("id", F.expr(f"{H.vertex_hash_sql('id', 1, 'demo')} % 1000").alias("x"))
    return rows.groupBy((F.col("id") % 3).alias("g")).agg(F.avg("x").alias("m")).agg(F.round(F.median("m"), 6).alias("f2"))


def _matrix_cells(spark, d):
    """All cells of a matrix of customers and priorities."""
    return _customers(spark, d).crossJoin(table(spark, d, "orders").select("o_orderpriority").dropna().distinct()).select(F.col("id").alias("i"), F.col("o_orderpriority").alias("j"))


def _samples(spark, d):
    e = _g(spark, d, "copurchase")
    return (streams.sample_edges(e, 0.1, 1, f"set{i}") for i in (1, 2))


def _set_op(kind):
    def run(spark, d):
        one, two = _samples(spark, d)
        return getattr(one, kind)(two).agg(F.count("*").alias("edges"), F.sum("u").alias("ids"))

    return run


def _set_sql(word):
    one, two = (f"SELECT u, v FROM ({EDGES_SQL['copurchase']}) WHERE {twins.sampled(H.pair_hash_sql('u', 'v', 1, f'set{i}'), 0.1)}" for i in (1, 2))
    return f"SELECT count(*)::BIGINT AS edges, sum(u)::BIGINT AS ids FROM ({one} {word} {two})"


def _confusion(spark, d):
    """What a sample says of vertices of high degree against their degree, as a crosstab."""
    v = exact.vertices(_g(spark, d)).select((F.col("degree") >= 87).alias("heavy"), (H.vertex_hash("id", 1, "said") < H.cut(0.5)).alias("said"))
    return v.groupBy("heavy").pivot("said", [False, True]).agg(F.count(F.lit(1))).select("heavy", F.coalesce(F.col("false"), F.lit(0)).alias("said_no"), F.coalesce(F.col("true"), F.lit(0)).alias("said_yes"))


def _unpivot(spark, d):
    return exact.graph_stats(_g(spark, d)).unpivot([], ["n", "m", "max_degree", "wedges"], "component", "items")


def _hof(spark, d):
    """Neighbour lists by higher-order functions: how many are even, their sum of squares, and the largest gap."""
    n = streams.neighbour_lists(_g(spark, d))
    gaps = F.zip_with(F.slice("nbrs", F.lit(2), F.size("nbrs")), F.slice("nbrs", F.lit(1), F.size("nbrs") - 1), lambda y, x: y - x)
    return n.select("src", F.size(F.filter("nbrs", lambda x: x % 2 == 0)).cast("bigint").alias("even"), F.aggregate(F.transform("nbrs", lambda x: x * x), F.lit(0).cast("bigint"), lambda a, x: a + x).alias("squares"), F.coalesce(F.array_max(gaps), F.lit(0)).alias("gap"))


def _map_parts(spark, d):
    s = exact.graph_stats(_g(spark, d))
    m = F.map_from_arrays(F.array(F.lit("n"), F.lit("m")), F.array("n", "m"))
    return s.select(F.explode(F.map_entries(m)).alias("e")).select(F.col("e.key").alias("part"), F.col("e.value").alias("value"))


def _links(spark, d):
    return table(spark, d, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).cast("bigint").alias("links"))


def _decimal_products(spark, d):
    s = moments.sign_sums(_g(spark, d), 1, 1)
    return s.agg(F.sum(F.col("a0").cast("decimal(38,0)") * F.col("b0") - F.col("c0")).cast("bigint").alias("s"))


def _round_trip(kind):
    def run(spark, d):
        e, path = _g(spark, d), shared_folder(spark, kind)
        if kind == "csv":
            e.write.option("header", True).csv(path)
            back = spark.read.schema("u bigint, v bigint").option("header", True).csv(path)
        else:
            e.write.json(path)
            back = spark.read.schema("u bigint, v bigint").json(path)
        return back.select("u", "v")

    return run


def _bucketed(spark, d):
    """Edges in a table bucketed and sorted by one end, read back; joins on that end then need no exchange."""
    import uuid

    name, path = f"edges_{uuid.uuid4().hex}", shared_folder(spark, "bucketed")
    _g(spark, d).write.bucketBy(8, "u").sortBy("u").option("path", path).saveAsTable(name)
    return spark.table(name).select("u", "v")


def _table_function(spark, d):
    """Wedges of each neighbour list by a SQL table function over a view."""
    import uuid

    view, fn = f"lists_{uuid.uuid4().hex}", f"pairs_of_{uuid.uuid4().hex}"
    streams.neighbour_lists(_g(spark, d)).createOrReplaceTempView(view)
    spark.sql(f"create temporary function {fn}(n bigint) returns bigint return n * (n - 1) div 2")
    return spark.sql(f"select src, {fn}(cast(size(nbrs) as bigint)) as wedges from {view}")


def _filter_agg(spark, d):
    t = exact.triangles_per_edge(_g(spark, d))
    return t.agg(F.count_if(F.col("t") >= 40).alias("heavy"), F.sum(F.when(F.col("t") < 40, F.col("t")).otherwise(0)).alias("light_mass"))


_W = "SELECT event_id, {0}::BIGINT AS x FROM events"
_USER_E = f"WITH e AS MATERIALIZED ({EDGES_SQL['user_seq']}), a AS (SELECT u AS src, v AS dst FROM e UNION ALL SELECT v, u FROM e) "


def _window(column):
    def run(spark, d):
        return table(spark, d, "events").select("event_id", column().cast("bigint").alias("x"))

    return run


_BY_USER = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
CATALOGUE = {
    "op_edge_support_outer": (_outer_support, twins.with_edges("cust_part_supp", twins.TRIANGLES, twins.PER_EDGE) + "SELECT coalesce(te.t, 0)::BIGINT AS t, count(*)::BIGINT AS edges FROM e LEFT JOIN te USING (u, v) GROUP BY 1"),
    "op_inweights_full": (_inweights, twins.with_edges("user_key") .rstrip() + f", {_SIDES} SELECT coalesce(s1.head, s2.head) AS head, coalesce(w1, 0)::BIGINT AS w1, coalesce(w2, 0)::BIGINT AS w2 FROM s1 FULL JOIN s2 ON s1.head = s2.head"),
    "op_band_range_join": (_band_join, twins.with_edges("supp_part", twins.CODEGREE, f"l(grp, lo, hi) AS (VALUES {_BANDS})") + "SELECT grp, count(*)::BIGINT AS diamonds FROM x JOIN l ON x.x >= lo AND x.x < hi WHERE x.x > 1 GROUP BY grp"),
    "op_interval_overlap": (_overlaps, f"WITH l AS (SELECT DISTINCT g, g * {twins.real(1 + 0.05)} AS lo, g * {twins.real(2 * (1 - 0.05))} AS hi FROM (SELECT count(*) AS g FROM lineitem GROUP BY l_partkey)) SELECT i.g AS g1, j.g AS g2 FROM l i JOIN l j ON i.lo < j.hi AND j.lo < i.hi AND i.g < j.g"),
    "op_max_by_shift": (_max_by_shift, twins.with_edges("supp_part", twins.CODEGREE, f"l(grp, lo, hi) AS (VALUES {_BANDS})", "k AS (SELECT grp, sum(x.x * (x.x - 1)) // 2 AS pairs FROM x JOIN l ON x.x >= lo AND x.x < hi WHERE x.x > 1 GROUP BY grp)") + "SELECT grp, pairs::BIGINT AS pairs FROM k ORDER BY pairs DESC, grp DESC LIMIT 1"),
    "op_median_of_means": (_median_of_means, f"SELECT round(median(m), 6) AS f2 FROM (SELECT id % 3 AS g, avg({H.vertex_hash_sql('id', 1, 'demo')} % 1000) AS m FROM {_CUSTOMERS} GROUP BY 1)"),
    "op_nested_loop_pairs": (lambda s, d: (lambda n: n.alias("a").join(n.alias("b"), F.col("a.n_nationkey") < F.col("b.n_nationkey")).select(F.col("a.n_nationkey").alias("p"), F.col("b.n_nationkey").alias("q")))(table(s, d, "nation")), "SELECT a.n_nationkey AS p, b.n_nationkey AS q FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey"),
    "op_cross_hard": (_matrix_cells, f"SELECT id AS i, j FROM {_CUSTOMERS}, (SELECT DISTINCT o_orderpriority AS j FROM orders WHERE o_orderpriority IS NOT NULL)"),
    "op_sets_triangles": (lambda s, d: _places(s, d).groupingSets([["r_name"], ["n_name"], []], "r_name", "n_name").agg(F.grouping_id().cast("bigint").alias("gid"), F.count("*").alias("triangles")), _PLACES + "SELECT r_name, n_name, grouping_id(r_name, n_name)::BIGINT AS gid, count(*)::BIGINT AS triangles FROM g GROUP BY GROUPING SETS ((r_name), (n_name), ())"),
    "op_filter_agg": (_filter_agg, twins.with_edges("user_seq", twins.TRIANGLES, twins.PER_EDGE) + "SELECT count(*) FILTER (WHERE t >= 40)::BIGINT AS heavy, coalesce(sum(t) FILTER (WHERE t < 40), 0)::BIGINT AS light_mass FROM te"),
    "op_window_rank": (_window(lambda: F.rank().over(_BY_USER())), _W.format("rank() OVER (PARTITION BY user_id ORDER BY ts, event_id)")),
    "op_window_lag": (_window(lambda: F.lag("event_id", 2, -1).over(_BY_USER())), _W.format("lag(event_id, 2, -1) OVER (PARTITION BY user_id ORDER BY ts, event_id)")),
    "op_window_range": (_window(lambda: F.count("*").over(Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-50, 0))), _W.format("count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 50 PRECEDING AND CURRENT ROW)")),
    "op_ntile_prefix": (lambda s, d: table(s, d, "orders").select("o_orderkey", F.ntile(10).over(Window.partitionBy("o_orderpriority").orderBy("o_orderdate", "o_orderkey")).alias("part")), "SELECT o_orderkey, ntile(10) OVER (PARTITION BY o_orderpriority ORDER BY o_orderdate, o_orderkey)::INT AS part FROM orders"),
    "op_prefix_limit": (lambda s, d: streams.exact_prefix(streams.random_order(_g(s, d, "copurchase"), 1), 500).select("u", "v"), f"SELECT u, v FROM ({EDGES_SQL['copurchase']}) ORDER BY {H.pair_hash_sql('u', 'v', 1, 'order')}, u, v LIMIT 500"),
    "op_union_samples": (_set_op("union"), _set_sql("UNION ALL")),
    "op_intersect_samples": (_set_op("intersect"), _set_sql("INTERSECT")),
    "op_except_heavy": (_set_op("exceptAll"), _set_sql("EXCEPT ALL")),
    "op_pivot_confusion": (_confusion, _USER_E + f"SELECT heavy, count(*) FILTER (WHERE NOT said)::BIGINT AS said_no, count(*) FILTER (WHERE said)::BIGINT AS said_yes FROM (SELECT count(*) >= 87 AS heavy, {twins.sampled(H.vertex_hash_sql('src', 1, 'said'), 0.5)} AS said FROM a GROUP BY src) GROUP BY heavy"),
    "op_unpivot_space": (_unpivot, _USER_E + ", d AS (SELECT count(*) AS k FROM a GROUP BY src), w AS (SELECT count(*)::BIGINT AS n, (sum(k) // 2)::BIGINT AS m, max(k)::BIGINT AS max_degree, (sum(k * (k - 1)) // 2)::BIGINT AS wedges FROM d) SELECT component, items FROM (UNPIVOT w ON n, m, max_degree, wedges INTO NAME component VALUE items)".replace(", d AS", ", d AS", 1)),
    "op_array_hof": (_hof, _USER_E + ", n AS (SELECT src, list_sort(list(dst)) AS l FROM a GROUP BY src) SELECT src, len(list_filter(l, lambda x: x % 2 = 0))::BIGINT AS even, list_sum(list_transform(l, lambda x: x * x))::BIGINT AS squares, coalesce(list_max(list_transform(range(1, len(l)), lambda i: l[i + 1] - l[i])), 0)::BIGINT AS gap FROM n"),
    "op_map_parts": (_map_parts, _USER_E + "SELECT 'n' AS part, count(DISTINCT src)::BIGINT AS value FROM a UNION ALL SELECT 'm', count(*) FROM e"),
    "op_regex_links": (_links, "SELECT page_id, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))::BIGINT AS links FROM pages"),
    "op_decimal_products": (_decimal_products, twins.with_edges("user_seq", *twins.probe_sums(1)) + "SELECT s0::BIGINT AS s FROM y"),
    "op_bitops": (lambda s, d: _customers(s, d).select("id", F.bit_count("id").alias("ones"), F.shiftright("id", 3).alias("high"), F.col("id").bitwiseXOR(F.shiftleft("id", 1)).alias("gray")), f"SELECT id, bit_count(id)::INT AS ones, id >> 3 AS high, xor(id, id << 1) AS gray FROM {_CUSTOMERS}"),
    "op_hash2": (lambda s, d: _g(s, d).agg(F.sum(H.pair_hash("u", "v", 1, "parity2")).alias("total")), f"SELECT sum({H.pair_hash_sql('u', 'v', 1, 'parity2')})::BIGINT AS total FROM ({EDGES_SQL['user_seq']})"),
    "op_sign_balance": (lambda s, d: exact.vertices(_g(s, d)).agg(*(F.expr(f"sum({H.sign_sql('id', 1, 'alpha', r)})").alias(f"s{r}") for r in range(8))), _USER_E + "SELECT " + ", ".join(f"sum({H.sign_sql('id', 1, 'alpha', r)})::BIGINT AS s{r}" for r in range(8)) + " FROM (SELECT DISTINCT src AS id FROM a)"),
    "op_sql_table_function": (_table_function, _USER_E + "SELECT src, (count(*) * (count(*) - 1) // 2)::BIGINT AS wedges FROM a GROUP BY src"),
    **{f"op_{kind}_roundtrip": (_round_trip(kind), EDGES_SQL["user_seq"]) for kind in ("csv", "json")},
    "op_bucketed_roundtrip": (_bucketed, EDGES_SQL["user_seq"]),
}
