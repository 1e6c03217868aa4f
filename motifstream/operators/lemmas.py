"""Checks of structural facts on real graphs: one-row tables with both sides of each fact, and whether it holds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import settled
from .exact import codegree, four_cycle_classes, four_cycle_rows, four_cycles_by_codegree, four_cycles_per_edge, graph_stats, moments_exact, triangle_classes, triangles_per_edge


def moment_sandwich(edges: DataFrame, eps: float) -> DataFrame:
    """F2 - 4 eps T <= F1(cut) + 4 T <= F2."""
    row = moments_exact(edges, int(1 / eps)).crossJoin(four_cycles_by_codegree(edges))
    low, mid = F.round(F.col("f2") - 4 * eps * F.col("four_cycles"), 3), F.col("f1_capped") + 4 * F.col("four_cycles")
    return row.select(low.alias("low"), mid.alias("mid"), F.col("f2").alias("high"), ((low <= mid) & (mid <= F.col("f2"))).alias("holds"))


def diamond_identity(edges: DataFrame) -> DataFrame:
    """Pairs of common neighbours are twice the four-cycles."""
    pairs = codegree(edges).agg(F.coalesce(F.expr("sum(x * (x - 1)) div 2"), F.lit(0)).alias("pairs"))
    return pairs.crossJoin(four_cycle_rows(edges).agg(F.count("*").alias("cycles"))).select("pairs", "cycles", (F.col("pairs") == 2 * F.col("cycles")).alias("holds"))


def f2_identity(edges: DataFrame) -> DataFrame:
    """F2 - F1 = 4 T."""
    return moments_exact(edges, 1).crossJoin(four_cycle_rows(edges).agg(F.count("*").alias("cycles"))).select("f2", "f1", "cycles", (F.col("f2") - F.col("f1") == 4 * F.col("cycles")).alias("holds"))


def bad_edge_share(edges: DataFrame, eta: float, tau: float) -> DataFrame:
    """At least a share 1 - 82 / eta of the four-cycles has at most one bad edge, one with eta sqrt(T) cycles or more; and bad edges are few."""
    edges = settled(edges)
    bad = four_cycles_per_edge(edges).filter(F.col("t") >= eta * tau**0.5).select("u", "v")
    rows = four_cycle_classes(edges, bad).agg(F.coalesce(F.sum(F.when(F.col("heavy_edges") <= 1, F.col("four_cycles"))), F.lit(0)).alias("good"), F.coalesce(F.sum("four_cycles"), F.lit(0)).alias("total"))
    least, most = F.round(F.col("total") * (1 - 82 / eta), 3), F.lit(round(4 * tau**0.5 / eta, 3))
    return rows.crossJoin(bad.agg(F.count("*").alias("bad"))).select("good", least.alias("least_good"), "bad", most.alias("most_bad"), ((F.col("good") >= least) & (F.col("bad") <= most)).alias("holds"))


def dense_graph(edges: DataFrame) -> DataFrame:
    """Two n^1.5 edges force a four-cycle."""
    forced = F.round(2 * F.pow(F.col("n").cast("double"), F.lit(1.5)), 3)
    return graph_stats(edges).crossJoin(four_cycles_by_codegree(edges)).select("m", forced.alias("forced_from"), "four_cycles", ((F.col("m") < forced) | (F.col("four_cycles") > 0)).alias("holds"))


def heavy_edges_few(edges: DataFrame, tau: float) -> DataFrame:
    """Edges with sqrt(T) triangles are at most 4 sqrt(T)."""
    return triangles_per_edge(edges).agg(F.count(F.when(F.col("t") >= tau**0.5, 1)).alias("heavy")).select("heavy", F.lit(4 * tau**0.5).alias("most"), (F.col("heavy") <= 4 * tau**0.5).alias("holds"))


def triangle_split_identity(edges: DataFrame, heavy: DataFrame) -> DataFrame:
    """Classes add up to all triangles, which are a third of the sum over edges."""
    total = triangles_per_edge(edges).agg(F.sum("t").alias("over_edges"))
    return triangle_classes(edges, heavy).agg(F.sum("triangles").alias("over_classes")).crossJoin(total).select("over_classes", "over_edges", (3 * F.col("over_classes") == F.col("over_edges")).alias("holds"))


def pair_multiplicity(edges: DataFrame) -> DataFrame:
    """A disjoint pair of edges lies in at most two four-cycles, so T is at most the square of m."""
    t = four_cycle_rows(edges)
    pairs = F.explode(F.array(F.struct(F.least("a", "b").alias("u1"), F.greatest("a", "b").alias("v1"), F.least("c", "d").alias("u2"), F.greatest("c", "d").alias("v2")), F.struct(F.least("b", "c").alias("u1"), F.greatest("b", "c").alias("v1"), F.least("a", "d").alias("u2"), F.greatest("a", "d").alias("v2"))))
    e = t.select(pairs.alias("x")).select("x.*")
    first = (F.col("u1") < F.col("u2")) | ((F.col("u1") == F.col("u2")) & (F.col("v1") < F.col("v2")))
    key = [F.when(first, F.col(a)).otherwise(F.col(b)).alias(a) for a, b in (("u1", "u2"), ("v1", "v2"), ("u2", "u1"), ("v2", "v1"))]
    counts = e.select(*key).groupBy("u1", "v1", "u2", "v2").count().agg(F.coalesce(F.max("count"), F.lit(0)).alias("most"), F.count("*").alias("pairs"), F.count(F.when(F.col("count") > 1, 1)).alias("twice"))
    return counts.crossJoin(graph_stats(edges).select("m")).select("most", "pairs", "twice", "m", (F.col("most") <= 2).alias("holds"))


def light_disjoint_pairs(edges: DataFrame, tau: float) -> DataFrame:
    """Pairs of disjoint edges that face each other in a four-cycle of light edges (fewer than 2 sqrt(T) cycles each): T / 4 at least if most cycles are light."""
    edges = settled(edges)
    heavy = four_cycles_per_edge(edges).filter(F.col("t") >= 2 * tau**0.5).select("u", "v")
    t = four_cycle_rows(edges)
    for x, y in (("a", "b"), ("b", "c"), ("c", "d"), ("a", "d")):
        t = t.join(heavy.select(F.col("u").alias("hu"), F.col("v").alias("hv")), (F.least(x, y) == F.col("hu")) & (F.greatest(x, y) == F.col("hv")), "left_anti")
    return t.agg(F.count("*").alias("light_cycles")).select("light_cycles", (2 * F.col("light_cycles")).alias("light_pairs"))


def missed_mass(edges: DataFrame, kept: DataFrame, heavy: DataFrame) -> DataFrame:
    """missed, triangles: triangles on heavy edges that a one-pass method has not kept, and all triangles."""
    t = settled(triangles_per_edge(edges))
    gone = t.join(heavy, ["u", "v"], "left_semi").join(kept, ["u", "v"], "left_anti").agg(F.coalesce(F.sum("t"), F.lit(0)).alias("missed"))
    return gone.crossJoin(t.agg(F.expr("sum(t) div 3").alias("triangles")))
