"""Registered queries: every method on graphs of the given tables, and DuckDB SQL that computes the same."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import twins
from .functions import hashing as H
from .operators import baselines, diamonds, exact, hard, lemmas, moments, streams, threepass, triangles
from .operators.bounded_weight import bounded_weight, guarantee
from .plans import catalogue, meter, relational
from .sources.graphs import GRAPHS, table
from .sources.shared import settled
from .streaming import edges as live
from .tuning import Tuning, l2_budget, pair_rate
from .twins import CODEGREE, CYCLES_ON, FOUR_CYCLES, TRIANGLES, sampled, tri_sql, with_edges

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
SEED = 1


def register(name: str, fn: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql:
        ORACLE_SQL[name] = sql


def on(graph: str, method: Callable[[DataFrame], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, d: method(GRAPHS[graph](spark, d))


def brief(df: DataFrame) -> DataFrame:
    return df.select("method", F.round("estimate", 3).alias("estimate"), "passes")


# ------------------------------------------------------------------ exact counts

for g in ("copurchase", "user_seq", "cust_part_supp", "cust_part", "hierarchy", "geo_books", "near_docs"):
    register(f"tri_exact_{g}", on(g, exact.triangles_exact), with_edges(g, TRIANGLES) + "SELECT count(*)::BIGINT AS triangles FROM t")
for g in ("copurchase", "cosupplier", "cust_part", "supp_part", "cust_supp", "order_part", "user_seq", "user_key", "hierarchy", "geo_books", "page_links"):
    register(f"c4_exact_{g}", on(g, exact.four_cycles_exact), with_edges(g, CODEGREE) + "SELECT coalesce(sum(x * (x - 1)) // 4, 0)::BIGINT AS four_cycles FROM x")
    register(f"stats_{g}", on(g, exact.graph_stats), with_edges(g, "d AS (SELECT src, count(*) AS k FROM a GROUP BY src)") + "SELECT count(*)::BIGINT AS n, (sum(k) // 2)::BIGINT AS m, max(k)::BIGINT AS max_degree, (sum(k * (k - 1)) // 2)::BIGINT AS wedges FROM d")
register("c4_by_codegree_user_key", on("user_key", exact.four_cycles_by_codegree), ORACLE_SQL["c4_exact_user_key"])
register("c4_near_docs", on("near_docs", exact.four_cycles_exact), with_edges("near_docs", CODEGREE) + "SELECT coalesce(sum(x * (x - 1)) // 4, 0)::BIGINT AS four_cycles FROM x")
for g in ("user_seq", "geo_books"):
    register(f"transitivity_{g}", on(g, lambda e: exact.transitivity(e).withColumn("transitivity", F.round("transitivity", 6))), with_edges(g, TRIANGLES, "w AS (SELECT sum(k * (k - 1)) // 2 AS wedges FROM (SELECT count(*) AS k FROM a GROUP BY src))") + "SELECT (SELECT count(*) FROM t)::BIGINT AS triangles, wedges::BIGINT AS wedges, round((SELECT count(*) FROM t) * 3 / wedges, 6) AS transitivity FROM w")
_PER_EDGE = "te AS (SELECT u, v, count(*) AS t FROM (SELECT a AS u, b AS v FROM t UNION ALL SELECT a, c FROM t UNION ALL SELECT b, c FROM t) GROUP BY ALL)"
register("tri_per_edge_user_seq", on("user_seq", exact.triangles_per_edge), with_edges("user_seq", TRIANGLES, _PER_EDGE) + "SELECT e.u, e.v, coalesce(te.t, 0)::BIGINT AS t FROM e LEFT JOIN te USING (u, v)")
register("heavy_geo_books", on("geo_books", lambda e: exact.heavy_triangle_edges(e, 40)), with_edges("geo_books", TRIANGLES, _PER_EDGE) + "SELECT u, v FROM te WHERE t >= 40")
_HEAVY = "h AS (SELECT u, v FROM te WHERE t >= 40)"
register("tri_classes_geo_books", on("geo_books", lambda e: exact.triangle_classes(e, exact.heavy_triangle_edges(e, 40)).withColumn("heavy_edges", F.col("heavy_edges").cast("bigint"))), with_edges("geo_books", TRIANGLES, _PER_EDGE, _HEAVY) + "SELECT n AS heavy_edges, count(*)::BIGINT AS triangles FROM (SELECT ((EXISTS (SELECT 1 FROM h WHERE u = a AND v = b))::BIGINT + (EXISTS (SELECT 1 FROM h WHERE u = a AND v = c))::BIGINT + (EXISTS (SELECT 1 FROM h WHERE u = b AND v = c))::BIGINT) AS n FROM t) GROUP BY n")
register("tri_split_geo_books", on("geo_books", lambda e: exact.triangles_per_edge_split(e, exact.heavy_triangle_edges(e, 40)).agg(*(F.sum(c).alias(c) for c in ("t0", "t1", "t2")))), with_edges("geo_books", TRIANGLES, _PER_EDGE, _HEAVY, "o AS (SELECT a AS u, b AS v, c AS w FROM t UNION ALL SELECT a, c, b FROM t UNION ALL SELECT b, c, a FROM t)", f"k AS (SELECT {twins.heavy_in('o.', 'u', 'w', 'h').replace('FROM h h', 'FROM h')}::INT + {twins.heavy_in('o.', 'v', 'w', 'h').replace('FROM h h', 'FROM h')}::INT AS k FROM o)") + "SELECT " + ", ".join(f"count(*) FILTER (WHERE k = {i})::BIGINT AS t{i}" for i in range(3)) + " FROM k")
register("c4_per_edge_user_key", on("user_key", exact.four_cycles_per_edge), with_edges("user_key", CODEGREE) + "SELECT e.u, e.v, coalesce(sum(x.x - 1), 0)::BIGINT AS t FROM e LEFT JOIN a ON a.src = e.u AND a.dst <> e.v LEFT JOIN x ON x.p = least(a.dst, e.v) AND x.q = greatest(a.dst, e.v) GROUP BY e.u, e.v")
for eta in (1.0, 1.4, 3.0):
    register(f"c4_classes_user_key_eta_{eta}".replace(".", "_"), on("user_key", lambda e, eta=eta: exact.four_cycle_classes(e, exact.four_cycles_per_edge(e).filter(F.col("t") >= eta * math.sqrt(3_113_180)).select("u", "v"))), twins.cycle_classes("user_key", eta * math.sqrt(3_113_180)))
register("codegree_user_key", on("user_key", exact.codegree_in_blocks), with_edges("user_key", CODEGREE) + "SELECT p, q, x::BIGINT AS x FROM x")
register("diamond_histogram_supp_part", on("supp_part", exact.diamond_histogram), with_edges("supp_part", CODEGREE) + "SELECT floor(log2(x))::BIGINT AS level, count(*)::BIGINT AS diamonds, (sum(x * (x - 1)) // 2)::BIGINT AS twice_cycles FROM x WHERE x > 1 GROUP BY 1")
register("moments_exact_user_seq", on("user_seq", lambda e: exact.moments_exact(e, 10)), with_edges("user_seq", CODEGREE) + "SELECT count(*)::BIGINT AS f0, sum(x)::BIGINT AS f1, sum(x * x)::BIGINT AS f2, sum(least(x, 10))::BIGINT AS f1_capped FROM x")
register("local_clustering_user_seq", on("user_seq", lambda e: exact.local_clustering(e).withColumn("coefficient", F.round("coefficient", 6))), with_edges("user_seq", TRIANGLES, "tv AS (SELECT id, count(*) AS t FROM (SELECT a AS id FROM t UNION ALL SELECT b FROM t UNION ALL SELECT c FROM t) GROUP BY id)") + "SELECT src AS id, count(*)::BIGINT AS degree, coalesce(any_value(tv.t), 0)::BIGINT AS t, CASE WHEN count(*) > 1 THEN round(coalesce(any_value(tv.t), 0) * 2 / (count(*) * (count(*) - 1)), 6) ELSE 0 END AS coefficient FROM a LEFT JOIN tv ON tv.id = a.src GROUP BY src")

# ------------------------------------------------------------------ triangle estimates


#: (graph, guess of T at sf0.01, vertices) and rates that make real samples at that size.
TRI = {"user_seq": (110_000.0, 150, 0.3, 60.0), "copurchase": (413_000.0, 2_000, 0.15, 120.0), "geo_books": (1_600.0, 1_630, 0.5, 40.0)}
for g, (tau, n, r, scale) in TRI.items():
    tuning = Tuning.practical(prefix=r, vertex_scale=scale)
    options = {"tau": tau, "eps": 0.2, "n": n, "tuning": tuning}
    register(f"tri_random_{g}", lambda spark, d, g=g, o=options: brief(triangles.triangles_random_order(streams.random_order(GRAPHS[g](spark, d), SEED), **o)), tri_sql(g, one_pass=True, complete=False, **options))
    register(f"tri_two_pass_{g}", on(g, lambda e, o=options: brief(triangles.triangles_two_pass(e, **o))), tri_sql(g, one_pass=False, complete=True, **options))
    register(f"tri_prefix_capped_{g}", on(g, lambda e, o=options: brief(triangles.triangles_prefix_capped(e, **{k: v for k, v in o.items() if k != "n"}))), twins.triangles_capped(g, **options))
    rate = 0.2
    own = sampled(H.pair_hash_sql("u", "v", SEED, "wedge"), rate)
    register(f"tri_wedge_{g}", on(g, lambda e: brief(triangles.triangles_wedge_sampling(e, rate=0.2))), with_edges(g, f"s AS (SELECT u, v FROM e WHERE {own})", "sx AS (SELECT u AS src, v AS dst FROM s UNION ALL SELECT v, u FROM s)") + f"SELECT 'triangles_wedge_sampling' AS method, round(count(*) / {3 * rate * rate!r}, 3) AS estimate, 2 AS passes FROM sx i JOIN sx j ON i.src = j.src AND i.dst < j.dst JOIN e ON e.u = i.dst AND e.v = j.dst")
_OPT = {"tau": 110_000.0, "eps": 0.2, "n": 150, "tuning": Tuning.practical(prefix=0.3, vertex_scale=60.0)}
for name, extra in {"complete": {"p_mode": "all"}, "edge_set": {"apex_mode": "edge_set"}, "split": {"split_oracle": True}, "exact_prefix": {"prefix_mode": "exact", "m": 6_518}}.items():
    twin = {"complete": name == "complete"} | {k: v for k, v in extra.items() if k in ("apex_mode", "split_oracle", "m")}
    register(f"tri_random_user_seq_{name}", lambda spark, d, x=extra: brief(triangles.triangles_random_order(streams.random_order(GRAPHS["user_seq"](spark, d), SEED), **_OPT, **x)), tri_sql("user_seq", one_pass=True, **_OPT, **twin))
_LITERAL = {"tau": 110_000.0, "eps": 0.2, "n": 150, "tuning": Tuning(c=0.5, prefix_eps_power=1, overrides={"vertex_scale": 60.0})}
register("tri_random_user_seq_literal_prefix", lambda spark, d: brief(triangles.triangles_random_order(streams.random_order(GRAPHS["user_seq"](spark, d), SEED), **_LITERAL)), tri_sql("user_seq", one_pass=True, complete=False, **_LITERAL))
register("tri_zero_bipartite", lambda spark, d: brief(triangles.triangles_random_order(streams.random_order(GRAPHS["cust_part"](spark, d), SEED), tau=10_000.0, eps=0.2, n=3_500, tuning=Tuning.practical(prefix=0.5, vertex_scale=60.0))), "SELECT 'triangles_random_order' AS method, 0.0::DOUBLE AS estimate, 1 AS passes")
register("tri_at_least_user_seq", lambda spark, d: triangles.triangles_at_least(triangles.triangles_two_pass(GRAPHS["user_seq"](spark, d), **_OPT), 50_000, 0.2), "SELECT method, estimate >= 55000 AS at_least FROM (" + tri_sql("user_seq", one_pass=False, complete=True, **_OPT) + ")")

# ------------------------------------------------------------------ four-cycle estimates

C4 = {"user_key": (3_113_180.0, 250), "supp_part": (44_138_394.0, 2_100), "copurchase": (25_582_524.0, 2_000)}
for g, (tau, n) in C4.items():
    o = {"tau": tau, "eps": 0.3, "n": n, "tuning": Tuning.practical(diamond_vertex_scale=40.0, diamond_edge_scale=20.0)}
    register(f"diamond_{g}", on(g, lambda e, o=o: brief(diamonds.four_cycles_diamonds(e, **o))), twins.diamond_estimate(g, **o))
_D = {"tau": 3_113_180.0, "eps": 0.3, "n": 250}
_FULL, _SAMPLED = Tuning.practical(diamond_vertex_scale=1e9, diamond_edge_scale=1e9), Tuning.practical(diamond_vertex_scale=40.0, diamond_edge_scale=20.0)
register("diamond_user_key_mean", on("user_key", lambda e: brief(diamonds.four_cycles_diamonds(e, shift_mode="mean", weight="unbiased", tuning=_FULL, **_D))), twins.diamond_estimate("user_key", shift_mode="mean", weight="unbiased", tuning=_FULL, **_D))
register("diamond_user_key_shifts", on("user_key", lambda e: diamonds.shift_estimates(e, tuning=_SAMPLED, **_D).select(F.round("shift", 6).alias("shift"), F.round("estimate", 3).alias("estimate"))), with_edges("user_key", *twins.diamond_totals("user_key", tuning=_SAMPLED, **_D)) + "SELECT round(shift, 6) AS shift, round(estimate, 3) AS estimate FROM shifts")
register("diamond_levels_user_key", on("user_key", lambda e: diamonds.diamonds_levels_exact(e, 0.3, 250).select(F.col("shift").cast("bigint").alias("shift"), F.round("estimate", 3).alias("estimate"), F.round("loss", 3).alias("loss"))), twins.diamond_losses("user_key", 0.3, 250))
register("diamond_bands_supp_part", on("supp_part", lambda e: diamonds.band_sets(e, 24.0, 0.3)), with_edges("supp_part", CODEGREE) + "SELECT " + ", ".join(f"count(*) FILTER (WHERE x >= {twins.real(lo)} AND x < {twins.real(hi)})::BIGINT AS {name}" for name, (lo, hi) in diamonds.bands(24.0, 0.3).items()) + " FROM x")
_NEAR = {"size": 8.0, "p_v": 0.5, "p_e": 0.6}
register("diamonds_near_user_key", on("user_key", lambda e: diamonds.diamonds_near(e, **_NEAR).select("u", "v", F.round("d", 6).alias("d"))), twins.diamonds_near("user_key", **_NEAR))

REPS = 24


for g in ("cosupplier", "user_key", "supp_part", "order_part"):
    register(f"f2_{g}", on(g, lambda e: moments.f2_estimate(e, reps=REPS).select(F.round("f2", 3).alias("f2"))), twins.f2(g, REPS))
    register(f"moments_{g}", on(g, lambda e: brief(moments.four_cycles_moments(e, eps=0.1, reps=REPS, groups=3))), twins.moments(g, eps=0.1, reps=REPS, groups=3))
register("f2_adjacency_user_key", on("user_key", lambda e: moments.f2_adjacency(e, reps=REPS).select(F.round("f2", 3).alias("f2"))), twins.f2("user_key", REPS))
for form in ("halve_then_square", "half_c"):
    register(f"f2_{form}_user_key", on("user_key", lambda e, form=form: moments.median_of_means(moments.probes(moments.sign_sums(e, REPS, SEED), REPS, form), 1).select(F.round("f2", 3).alias("f2"))), twins.f2("user_key", REPS, form=form))
register("f1_truncated_user_key", on("user_key", lambda e: moments.f1_truncated(e, rate=0.25, cap=10).select(F.round("f1", 3).alias("f1"))), with_edges("user_key", CODEGREE) + f"SELECT round(sum(least(x, 10)) / 0.25, 3) AS f1 FROM x WHERE {sampled(H.pair_hash_sql('p', 'q', SEED, 'pairs'), 0.25)}")
for g in ("cosupplier", "user_key", "cust_part"):
    register(f"moments_exact_{g}", on(g, lambda e: brief(moments.four_cycles_moments_exact(e, 0.1))), with_edges(g, CODEGREE) + "SELECT 'four_cycles_moments_exact' AS method, round((sum(x * x) - sum(least(x, 10))) / 4, 3) AS estimate, 1 AS passes FROM x")
for g in ("cust_part", "user_key", "copurchase"):
    register(f"l2_{g}", on(g, lambda e: brief(moments.four_cycles_l2(e, draws=48))), twins.l2(g, 48))
register("l2_coin_user_key", on("user_key", lambda e: brief(moments.four_cycles_l2(e, draws=48, averaged=False))), twins.l2("user_key", 48, averaged=False))
_DRAWS = l2_budget(0.5, 3_113_180.0, 250)
register("l2_budgeted_user_key", on("user_key", lambda e: brief(moments.four_cycles_l2(e, draws=_DRAWS))), twins.l2("user_key", _DRAWS))
_SKETCH = {"draws": 8, "rows": 5, "buckets": 256, "reps": REPS}
for g in ("user_key", "cosupplier"):
    register(f"l2_sketched_{g}", on(g, lambda e: brief(moments.four_cycles_l2_sketched(e, **_SKETCH))), twins.l2_sketched(g, **_SKETCH))
_PAIRS = pair_rate(0.9, 415_687.0, 3_500)
register("moments_budgeted_cust_part", on("cust_part", lambda e: brief(moments.four_cycles_moments(e, eps=0.9, reps=REPS, groups=3, rate=_PAIRS))), twins.moments("cust_part", eps=0.9, reps=REPS, groups=3, rate=_PAIRS))
for g, draws in {"cosupplier": 3_000, "supp_part": 40_000, "user_key": 6_000}.items():
    o = {"eps": 0.1, "reps": REPS, "draws": draws, "groups": 3}
    register(f"moments_drawn_{g}", on(g, lambda e, o=o: brief(moments.four_cycles_drawn(e, **o))), twins.drawn(g, **o))
register("f2_vector_orders", lambda spark, d: moments.f2_vector(table(spark, d, "orders"), "o_custkey", "1", REPS).select(F.round("f2", 3).alias("f2")), "WITH w AS (SELECT " + ", ".join(f"sum({H.sign_sql('o_custkey', SEED, 'plain', r)})::DOUBLE AS s{r}" for r in range(REPS)) + " FROM orders) SELECT round((" + " + ".join(f"s{r} * s{r}" for r in range(REPS)) + f") / {REPS}, 3) AS f2 FROM w")


def _signed_orders(spark, d):
    """Insert all customer-part edges, delete those that only orders with status F have."""
    lines = table(spark, d, "lineitem").join(table(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    pairs = lines.select((F.col("o_custkey") * 2).alias("a"), (F.col("l_partkey") * 2 + 1).alias("b"), "o_orderstatus")
    every = streams.as_edges(pairs, "a", "b")
    alive = streams.as_edges(pairs.filter("o_orderstatus <> 'F'"), "a", "b")
    gone = every.join(alive, ["u", "v"], "left_anti")
    return every.withColumn("delta", F.lit(1)).unionByName(gone.withColumn("delta", F.lit(-1))), alive


def _dynamic(signed, alive):
    return moments.f2_estimate(signed, reps=8).crossJoin(moments.f2_estimate(alive, reps=8).withColumnRenamed("f2", "survivors")).select(F.round("f2", 3).alias("f2"), F.round("survivors", 3).alias("survivors"))


def _signed_events(spark, d):
    """All user-key edges come, then those that only events of type error have go."""
    rows = table(spark, d, "events").select((F.col("user_id").cast("bigint") * 2).alias("a"), (F.get_json_object("props", "$.k").cast("bigint") * 2 + 1).alias("b"), "event_type")
    every, alive = streams.as_edges(rows, "a", "b"), streams.as_edges(rows.filter("event_type <> 'error'"), "a", "b")
    gone = every.join(alive, ["u", "v"], "left_anti")
    return every.withColumn("delta", F.lit(1)).unionByName(gone.withColumn("delta", F.lit(-1))), alive


def _twice(sql: str, first: str, second: str) -> str:
    return f"SELECT f2 AS {first}, f2 AS {second} FROM ({sql})"


for g, signed in {"alive_orders": _signed_orders, "alive_events": _signed_events}.items():
    register(f"moments_dynamic_{g.split('_')[1]}", lambda spark, d, signed=signed: _dynamic(*signed(spark, d)), _twice(twins.f2(g, 8), "f2", "survivors"))
register("net_edges_orders", lambda spark, d: streams.net_edges(_signed_orders(spark, d)[0]), "SELECT DISTINCT o_custkey * 2 AS u_, l_partkey * 2 + 1 AS v_ FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderstatus <> 'F'".join(("SELECT least(u_, v_)::BIGINT AS u, greatest(u_, v_)::BIGINT AS v FROM (", ")")))


def _merged(e):
    """Counters of two parts of the stream, added, and those of the whole."""
    part = F.expr("u % 2 = 0 and v % 4 = 1")
    added = moments.merge_sign_sums(moments.sign_sums(e.filter(part), 8, SEED), moments.sign_sums(e.filter(~part), 8, SEED))
    both = moments.median_of_means(moments.probes(added, 8), 1).crossJoin(moments.f2_estimate(e, reps=8).withColumnRenamed("f2", "whole"))
    return both.select(F.round("f2", 3).alias("f2"), F.round("whole", 3).alias("whole"))


register("merged_sketch_user_key", on("user_key", _merged), _twice(twins.f2("user_key", 8), "f2", "whole"))

THREE = {"user_key": (3_113_180.0, 250, 0.15), "cust_part": (415_687.0, 3_500, 0.35), "order_part": (3_578.0, 16_743, 0.5), "copurchase": (25_582_524.0, 2_000, 0.06)}


def three_pass(name: str, graph: str, eta: float, p: float, **more) -> None:
    tau, n, _ = THREE[graph]
    o = {"tau": tau, "eps": 0.3, "n": n, "eta": eta, "tuning": Tuning.practical(three_pass=p)} | more
    register(f"threepass_{name}", on(graph, lambda e: brief(threepass.four_cycles_three_pass(e, **o))), twins.three_pass(graph, **o))


for g, (_, _, p) in THREE.items():
    for c in ("exact", "none", "sampled"):
        three_pass(f"{g}_{c}", g, 1.4, p, classifier=c)
three_pass("user_key", "user_key", 3.0, 0.1)
three_pass("user_key_correlated", "user_key", 3.0, 0.1, thin=False)
for eta in (1.0, 1.4, 2.0, 3.0):
    three_pass(f"user_key_eta_{eta}".replace(".", "_"), "user_key", eta, 0.15, classifier="exact")


def detect_sql(graph: str, tau: float, c: float) -> str:
    return with_edges(graph, *twins.detect_kept(graph, tau, c), "kx AS (SELECT count(*) AS x FROM ka i JOIN ka j ON i.src = j.src AND i.dst < j.dst GROUP BY i.dst, j.dst)") + "SELECT coalesce((SELECT max(x) FROM kx), 0) > 1 AS found, (SELECT count(*) FROM k)::BIGINT AS kept, (SELECT count(*) FROM vs)::BIGINT AS vertices"


for g, tau in {"hierarchy": 3_600.0, "order_part": 3_578.0, "copurchase": 25_582_524.0}.items():
    register(f"detect_{g}", on(g, lambda e, tau=tau: threepass.four_cycle_presence(e, tau=tau)), detect_sql(g, tau, 4.0))
register("detect_witness_order_part", on("order_part", lambda e: threepass.witness(e, tau=3_578.0, c=12.0)), twins.witness("order_part", 3_578.0, 12.0))

_RATE = 0.3
_SW = sampled(H.pair_hash_sql("u", "v", SEED, "sampled-wedges"), _RATE)
register("baseline_sampled_wedges_user_key", on("user_key", lambda e: brief(baselines.four_cycles_sampled_wedges(e, rate=0.3))), with_edges("user_key", CODEGREE, f"s AS (SELECT u, v FROM e WHERE {_SW})", "sx AS (SELECT u AS src, v AS dst FROM s UNION ALL SELECT v, u FROM s)") + f"SELECT 'four_cycles_sampled_wedges' AS method, round(sum(x.x - 1) / {4 * _RATE * _RATE!r}, 3) AS estimate, 2 AS passes FROM sx i JOIN sx j ON i.src = j.src AND i.dst < j.dst JOIN x ON x.p = i.dst AND x.q = j.dst")
register("baseline_edge_pairs_user_key", on("user_key", lambda e: brief(baselines.four_cycles_edge_pairs(e, rate=0.1))), twins.edge_pairs("user_key", 0.1))
_PL = sampled(H.vertex_hash_sql("src", SEED, "plain"), 0.2)
register("baseline_plain_sampling_supp_part", on("supp_part", lambda e: brief(baselines.four_cycles_plain_sampling(e, rate=0.2))), with_edges("supp_part", f"w AS (SELECT i.src AS u, j.dst AS v, count(*) AS x FROM (SELECT * FROM a WHERE {_PL}) i JOIN a j ON j.src = i.dst AND j.dst <> i.src GROUP BY ALL)") + f"SELECT 'four_cycles_plain_sampling' AS method, round((sum(x * (x - 1)) // 2) / {4 * 0.2!r}, 3) AS estimate, 2 AS passes FROM w")
register("baseline_store_all_copurchase", on("copurchase", baselines.trivial_space), with_edges("copurchase") + "SELECT count(*)::BIGINT AS edges FROM e")

# ------------------------------------------------------------------ hard instances, lemmas, subroutine


def _ids(spark, d, column: str) -> DataFrame:
    return table(spark, d, "orders").select(F.col(column).cast("bigint").alias("id")).dropna().distinct()


def _cells(spark, d) -> DataFrame:
    """Cells of a bit matrix: customers and the priorities of their orders."""
    return table(spark, d, "orders").select(F.col("o_custkey").cast("bigint").alias("i"), (F.substring("o_orderpriority", 1, 1).cast("bigint") - 1).alias("j")).dropna().distinct()


#: Cells, customers and the string of bits over them in SQL.
_CELLS_SQL = "c AS (SELECT DISTINCT o_custkey AS i, substr(o_orderpriority, 1, 1)::BIGINT - 1 AS j FROM orders WHERE o_custkey IS NOT NULL AND o_orderpriority IS NOT NULL)"
_IDS_SQL = "SELECT DISTINCT o_custkey AS id FROM orders WHERE o_custkey IS NOT NULL"


def _planted_sql(bit: int, t: int) -> str:
    pairs = f"SELECT i * 3 AS a, j * 3 + 1 AS b FROM c WHERE (i <> 0 OR j <> 0) AND {H.pair_hash_sql('i', 'j', SEED, 'matrix')} % 2 = 1 UNION ALL SELECT 0, 1 FROM range({bit}) UNION ALL SELECT k, r * 3 + 2 FROM range({t}) w(r), range(2) e(k)"
    return f"WITH {_CELLS_SQL}, e AS MATERIALIZED (SELECT DISTINCT least(a, b)::BIGINT AS u, greatest(a, b)::BIGINT AS v FROM ({pairs})), {TRIANGLES} SELECT count(*)::BIGINT AS triangles FROM t"


for bit in (0, 1):
    register(f"hard_triangles_{bit}", lambda spark, d, bit=bit: exact.triangles_exact(hard.planted_triangles(_cells(spark, d), spark.range(20), 20, bit)), _planted_sql(bit, 20))
    common = f"CASE WHEN id = 0 THEN {bit} = 1 ELSE false END"  # other bits of the second string are the first's turned round
    register(f"hard_c4_{bit}", lambda spark, d, bit=bit: exact.four_cycles_exact(hard.planted_four_cycles(_ids(spark, d, "o_custkey"), 12, bool(bit))), f"SELECT (m * (m - 1) // 2)::BIGINT AS four_cycles FROM (SELECT 12 * count(*) FILTER (WHERE {common}) AS m FROM ({_IDS_SQL}))")
_EARLY = " AND ".join(f"{H.pair_hash_sql(str(end), '(id * 3 + 2)', SEED, 'tokens')} < {int(0.1 * H.PRIME)}" for end in (0, 1))
register("hard_prefix_leak", lambda spark, d: hard.prefix_leak(hard.planted_triangles(_cells(spark, d), _ids(spark, d, "o_custkey"), 20, 1), 0.1), f"SELECT count(*) FILTER (WHERE {_EARLY})::BIGINT AS leaked, round(count(*) * {twins.real(0.1 * 0.1)}, 6) AS expected FROM ({_IDS_SQL})")
_T = "(SELECT count(*) FROM f)"
_LEMMAS = {
    "moment_sandwich": ("user_key", lambda e: lemmas.moment_sandwich(e, 0.1), [CODEGREE, FOUR_CYCLES], f"round(sum(x * x) - 0.4 * {_T}, 3)::DOUBLE AS low, (sum(least(x, 10)) + 4 * {_T})::BIGINT AS mid, sum(x * x)::BIGINT AS high, sum(x * x) - 0.4 * {_T} <= sum(least(x, 10)) + 4 * {_T} AND sum(least(x, 10)) + 4 * {_T} <= sum(x * x) AS holds FROM x"),
    "diamond_identity": ("user_key", lemmas.diamond_identity, [CODEGREE, FOUR_CYCLES], f"(sum(x * (x - 1)) // 2)::BIGINT AS pairs, {_T}::BIGINT AS cycles, sum(x * (x - 1)) // 2 = 2 * {_T} AS holds FROM x"),
    "f2_identity": ("user_key", lemmas.f2_identity, [CODEGREE, FOUR_CYCLES], f"sum(x * x)::BIGINT AS f2, sum(x)::BIGINT AS f1, {_T}::BIGINT AS cycles, sum(x * x) - sum(x) = 4 * {_T} AS holds FROM x"),
    "dense_graph": ("cosupplier", lemmas.dense_graph, [CODEGREE, "w AS (SELECT (SELECT count(*) FROM e) AS m, 2 * pow((SELECT count(DISTINCT src) FROM a), 1.5) AS bar, (SELECT sum(x * (x - 1)) // 4 FROM x) AS t)"], "m::BIGINT AS m, round(bar, 3) AS forced_from, t::BIGINT AS four_cycles, m < bar OR t > 0 AS holds FROM w"),
    "heavy_edges_few": ("geo_books", lambda e: lemmas.heavy_edges_few(e, 1_600.0), [TRIANGLES, _PER_EDGE], "count(*)::BIGINT AS heavy, 160.0::DOUBLE AS most, count(*) <= 160 AS holds FROM te WHERE t >= 40"),
    "triangle_split": ("geo_books", lambda e: lemmas.triangle_split_identity(e, exact.heavy_triangle_edges(e, 40)), [TRIANGLES, _PER_EDGE], "(SELECT count(*) FROM t)::BIGINT AS over_classes, sum(t)::BIGINT AS over_edges, 3 * (SELECT count(*) FROM t) = sum(t) AS holds FROM te"),
    "pair_multiplicity": ("page_links", lemmas.pair_multiplicity, [FOUR_CYCLES, "o AS (SELECT least(a, b) AS u1, greatest(a, b) AS v1, least(c, d) AS u2, greatest(c, d) AS v2 FROM f UNION ALL SELECT least(b, c), greatest(b, c), least(a, d), greatest(a, d) FROM f)", "n AS (SELECT count(*) AS n FROM o GROUP BY least((u1, v1), (u2, v2)), greatest((u1, v1), (u2, v2)))"], "max(n)::BIGINT AS most, count(*)::BIGINT AS pairs, count(*) FILTER (WHERE n > 1)::BIGINT AS twice, (SELECT count(*) FROM e)::BIGINT AS m, max(n) <= 2 AS holds FROM n"),
    "light_disjoint_pairs": ("user_key", lambda e: lemmas.light_disjoint_pairs(e, 3_113_180.0 / 4), [CODEGREE, CYCLES_ON, FOUR_CYCLES, f"heavy AS MATERIALIZED (SELECT u, v FROM ce WHERE t >= {twins.real((3_113_180.0) ** 0.5)})"], "count(*)::BIGINT AS light_cycles, (2 * count(*))::BIGINT AS light_pairs FROM f WHERE " + " AND ".join(f"NOT {twins.heavy_in('f.', x, y)}" for x, y in (("a", "b"), ("b", "c"), ("c", "d"), ("a", "d")))),
}
for name, (g, check, ctes, select) in _LEMMAS.items():
    register(f"lemma_{name}", on(g, check), with_edges(g, *ctes) + "SELECT " + select)
register("lemma_bad_edge_share", lambda spark, d: lemmas.bad_edge_share(hard.matched_pages(spark, 400), 15.0, 400.0), "SELECT 400::BIGINT AS good, round(400 * (1 - 82 / 15e0), 3) AS least_good, 1::BIGINT AS bad, round(80 / 15e0, 3) AS most_bad, true AS holds")


def weighted_pairs(spark: SparkSession, d: str, rate: float) -> DataFrame:
    """PAIRS of the customer-part graph weighted by quantity, cut to [1, 50]; the graph is bipartite, so its parts alone are sampled ends of one kind or the other."""
    lines = table(spark, d, "lineitem").join(table(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    w = lines.groupBy((F.col("o_custkey") * 2).alias("u"), (F.col("l_partkey") * 2 + 1).alias("v")).agg(F.greatest(F.lit(1.0), F.least(F.lit(50.0), F.sum("l_quantity"))).alias("weight"))
    both = streams.arcs(w, "weight")
    sides = [both.filter(H.vertex_hash("src", SEED, f"side{s}") < H.cut(rate)).select(F.lit(0).alias("grp"), F.lit(s).alias("side"), F.col("src").alias("sampled"), F.col("dst").alias("other"), "weight") for s in (1, 2)]
    return sides[0].unionByName(sides[1]).withColumn("r_sampled", H.vertex_hash("sampled", SEED, "rank").cast("double")).withColumn("r_other", H.vertex_hash("other", SEED, "rank").cast("double"))


def _weighted_total(spark, d, rate: float, threshold: float):
    limits = spark.createDataFrame([(0, rate, threshold)], "grp int, rate double, threshold double")
    return bounded_weight(settled(weighted_pairs(spark, d, rate)), F.broadcast(limits)).select(F.round("estimate", 2).alias("estimate"))


def weighted_sql(rate: float, limits: str) -> list[str]:
    """CTEs up to `totals` (grp, estimate) of weighted_pairs under limits (grp, rate, threshold)."""
    sides = " UNION ALL ".join(f"SELECT grp, {s} AS side, src AS sampled, dst AS other, weight FROM wa, limits WHERE {sampled(H.vertex_hash_sql('src', SEED, f'side{s}'), rate)}" for s in (1, 2))
    return [
        "w AS MATERIALIZED (SELECT o_custkey * 2 AS u, l_partkey * 2 + 1 AS v, greatest(1.0, least(50.0, sum(l_quantity))) AS weight FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL)",
        "wa AS (SELECT u AS src, v AS dst, weight FROM w UNION ALL SELECT v, u, weight FROM w)", f"limits AS (SELECT * FROM (VALUES {limits}) l(grp, rate, threshold))",
        f"pairs AS (SELECT *, {H.vertex_hash_sql('sampled', SEED, 'rank')} AS rs, {H.vertex_hash_sql('other', SEED, 'rank')} AS ro FROM ({sides}))", *twins.bounded("grp", "rate", "threshold"),
    ]


for name, rate, threshold in (("", 1.0, 400.0), ("_sampled", 0.5, 150.0), ("_all_light", 0.2, 1e18)):
    register(f"weighted_total_orders{name}", lambda spark, d, r=rate, t=threshold: _weighted_total(spark, d, r, t), "WITH " + ", ".join(weighted_sql(rate, f"(0, {twins.real(rate)}, {twins.real(threshold)})")) + " SELECT round(estimate, 2) AS estimate FROM totals")
#: Caps below and above the total (about 1.5 million at sf0.01), with the heads' threshold that each implies.
_CAPS = {1: 4e5, 2: 3e6}


def _weighted_guarantee(spark, d):
    """Both promises: within eps of the cap if the total is at most the cap, and on the right side of it within a factor of two."""
    rate = 0.5
    limits = F.broadcast(spark.createDataFrame([(g, rate, rate * cap**0.5 / 2) for g, cap in _CAPS.items()], "grp int, rate double, threshold double"))
    pairs = settled(weighted_pairs(spark, d, rate)).drop("grp").crossJoin(limits.select("grp"))
    lines = table(spark, d, "lineitem").join(table(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    total = lines.groupBy("o_custkey", "l_partkey").agg(F.greatest(F.lit(1.0), F.least(F.lit(50.0), F.sum("l_quantity"))).alias("w")).agg(F.sum("w").alias("total"))
    estimates, out = settled(bounded_weight(pairs, limits)), None
    for g, cap in _CAPS.items():
        one = guarantee(estimates.filter(F.col("grp") == g), total.select(F.lit(g).alias("grp"), "total"), cap, 0.2)
        out = one if out is None else out.unionByName(one)
    return out.join(estimates.select("grp", F.round("estimate", 2).alias("estimate")), "grp")


register(
    "weighted_guarantee_orders", _weighted_guarantee,
    "WITH " + ", ".join(weighted_sql(0.5, ", ".join(f"({g}, 0.5e0, {twins.real(0.5 * cap**0.5 / 2)})" for g, cap in _CAPS.items()))) + ", c(grp, cap) AS (VALUES " + ", ".join(f"({g}, {twins.real(cap)})" for g, cap in _CAPS.items()) + "), s AS (SELECT sum(weight) AS total FROM w) "
    "SELECT grp::INT AS grp, (total > cap OR abs(estimate - total) <= 0.2 * cap) AS additive, CASE WHEN estimate < cap THEN total <= 2 * cap ELSE total >= cap / 2 END AS factor_two, round(estimate, 2) AS estimate FROM totals JOIN c USING (grp), s",
)

# ------------------------------------------------------------------ measures, live streams, operators around the methods

for name, (fn, sql) in meter.MEASURES.items():
    register(name, fn, sql)
register("stream_triangles_daily", live.triangles_daily, live.TRIANGLES_DAILY_SQL)
register("stream_c4_sliding", live.four_cycles_sliding, live.FOUR_CYCLES_SLIDING_SQL)
register("stream_counts_sliding", live.counts_sliding, live.COUNTS_SLIDING_SQL)
register("stream_closing_within", live.closing_within, live.CLOSING_SQL)
register("stream_triangle_state", live.stream_triangle_state, live.triangle_state_sql())
register("stream_f2", live.stream_f2_query, twins.f2("user_seq", 4))
register("stream_f2_signed", live.stream_f2_signed, twins.f2("user_key_odd", 4))
for name, (fn, sql) in (catalogue.CATALOGUE | relational.CATALOGUE).items():
    register(name, fn, sql)
