"""Triangle estimates: one pass over random order with heavy and light edges apart, two passes, and plain wedge sampling.

Retained prefixes of all levels live in one table: an edge is in the prefixes from level `lo` on, a vertex in
the samples up to level `top`, so that one join serves every level.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import cut, vertex_hash
from ..sources.shared import settled
from ..tuning import Tuning, level_schedule, prefix_rate
from .estimate import estimate_row
from .streams import arcs, random_order, sample_edges


def _level_of_edge(schedule) -> Column:
    """The first level whose prefix holds the edge."""
    return sum((F.when(F.col("pos") >= cut(q), 1).otherwise(0) for _, q, _ in schedule), F.lit(0))


def _level_of_vertex(column: str, schedule, seed: int) -> Column:
    """The last level whose sample holds the vertex, -1 for none; one nested hash serves all levels."""
    h = vertex_hash(column, seed, "level")
    return sum((F.when(h < cut(p), 1).otherwise(0) for _, _, p in schedule), F.lit(0)) - 1


def _keyed(edges: DataFrame, x: str, y: str, *extra: str) -> DataFrame:
    return edges.select(F.col("u").alias(x), F.col("v").alias(y), *extra)


def retained_arcs(stream: DataFrame, schedule, seed: int) -> DataFrame:
    """apex, end, lo, top: prefix edges kept for sampled apexes."""
    a = arcs(stream.withColumn("lo", _level_of_edge(schedule)), "lo").select(F.col("src").alias("apex"), F.col("dst").alias("end"), "lo")
    return a.withColumn("top", _level_of_vertex("apex", schedule, seed)).filter("lo <= top")


def potentially_heavy(stream: DataFrame, schedule, seed: int) -> DataFrame:
    """Edges that arrive after some retained wedge closed by them; intervals of levels must overlap."""
    r = retained_arcs(stream, schedule, seed)
    w = r.select("apex", F.col("end").alias("u"), F.col("lo").alias("l1"), "top").join(r.select("apex", F.col("end").alias("v"), F.col("lo").alias("l2")), "apex").filter("u < v")
    e = stream.select("u", "v", _level_of_edge(schedule).alias("le"))
    return w.join(e, ["u", "v"]).filter("greatest(l1, l2) <= least(top, le - 1)").select("u", "v").distinct()


def sampled_apexes(edges: DataFrame, rate: float, seed: int, purpose: str) -> DataFrame:
    """u, v, apex: edges closed by wedges at sampled apexes. Counting third vertices gives an exact binomial; counting
    every triangle that touches the sample would not."""
    a = arcs(edges).filter(vertex_hash("src", seed, purpose) < cut(rate))
    w = a.select(F.col("src").alias("apex"), F.col("dst").alias("u")).join(a.select(F.col("src").alias("apex"), F.col("dst").alias("v")), "apex").filter("u < v")
    return w.join(edges.select("u", "v"), ["u", "v"], "left_semi")


def edge_set_counts(edges: DataFrame, rate: float, seed: int, purpose: str) -> DataFrame:
    """u, v, n by the literal reading: all triangles of an edge within the edges that touch the sample."""
    touched = edges.filter((vertex_hash("u", seed, purpose) < cut(rate)) | (vertex_hash("v", seed, purpose) < cut(rate))).select("u", "v")
    a = arcs(touched)
    w = a.select(F.col("src").alias("apex"), F.col("dst").alias("u")).join(a.select(F.col("src").alias("apex"), F.col("dst").alias("v")), "apex").filter("u < v")
    return w.join(edges.select("u", "v"), ["u", "v"], "left_semi").groupBy("u", "v").agg(F.count("*").alias("n"))


def heavy_edges(closed: DataFrame, rate: float, tau: float) -> DataFrame:
    return closed.groupBy("u", "v").agg(F.count("*").alias("n")).filter(F.col("n") >= rate * tau**0.5).select("u", "v")


def closing_rows(sample: DataFrame, edges: DataFrame) -> DataFrame:
    """u, v, apex: wedges of the sample that edges close."""
    a = arcs(sample.select("u", "v"))
    w = a.select(F.col("src").alias("apex"), F.col("dst").alias("u")).join(a.select(F.col("src").alias("apex"), F.col("dst").alias("v")), "apex").filter("u < v")
    return w.join(edges.select("u", "v"), ["u", "v"], "left_semi")


def _sides(rows: DataFrame, heavy: DataFrame) -> DataFrame:
    """Adds how many of the two edges at the apex are heavy."""
    for i, end in enumerate(("u", "v")):
        side = _keyed(heavy, f"x{i}", f"y{i}").withColumn(f"h{i}", F.lit(1))
        rows = rows.join(side, (F.least(end, "apex") == F.col(f"x{i}")) & (F.greatest(end, "apex") == F.col(f"y{i}")), "left")
    return rows.select("u", "v", "apex", (F.coalesce("h0", F.lit(0)) + F.coalesce("h1", F.lit(0))).alias("others"))


def light_part(closers: DataFrame, heavy: DataFrame | None) -> DataFrame:
    """Closed wedges without a heavy edge."""
    if heavy is None:
        return closers.agg(F.count("*").alias("light"))
    return _sides(closers.join(heavy, ["u", "v"], "left_anti"), heavy).filter("others = 0").agg(F.count("*").alias("light"))


def heavy_part(closed: DataFrame, heavy: DataFrame, kept: DataFrame | None) -> DataFrame:
    """Six times the share of triangles that heavy edges account for: whole, half or a third by other heavy edges."""
    on = closed.join(heavy, ["u", "v"], "left_semi")
    if kept is not None:
        on = on.join(kept, ["u", "v"], "left_semi")
    weight = F.when(F.col("others") == 0, 6).when(F.col("others") == 1, 3).otherwise(2)
    return _sides(on, heavy).agg(F.coalesce(F.sum(weight), F.lit(0)).alias("heavy6"))


def triangles_random_order(stream: DataFrame, *, tau: float, eps: float, n: int, tuning: Tuning | None = None, seed: int = 1, apex_mode: str = "apex", p_mode: str = "prefix", split_oracle: bool = False, prefix_mode: str = "hash", m: int | None = None) -> DataFrame:
    """One pass over a randomly ordered stream (u, v, pos).

    apex_mode 'edge_set', p_mode 'all', split_oracle (a second sample measures what the first classifies)
    and prefix_mode 'exact' (hypergeometric scaling, needs m) are the variants.
    """
    tuning = tuning or Tuning.practical()
    schedule = level_schedule(tau, eps, n, tuning)
    r, p = prefix_rate(tau, eps, tuning), schedule[-1][2]
    stream = settled(stream, "stream")
    edges = stream.select("u", "v")
    edges._settled = True
    closed = settled(sampled_apexes(edges, p, seed, "level"), "closed")
    heavy = heavy_edges(closed, p, tau) if apex_mode == "apex" else edge_set_counts(edges, p, seed, "level").filter(F.col("n") >= p * tau**0.5).select("u", "v")
    measured = sampled_apexes(edges, p, seed, "measure") if split_oracle else closed
    kept = None if p_mode == "all" else potentially_heavy(stream, schedule, seed)
    if prefix_mode == "exact":
        k = int(r * m)
        from .streams import exact_prefix

        sample, scale = exact_prefix(stream, k), 3 * k * (k - 1) / (m * (m - 1))
    else:
        sample, scale = stream.filter(F.col("pos") < cut(r)), 3 * r * r
    light = light_part(closing_rows(sample, edges), heavy)
    return estimate_row([light, heavy_part(measured, heavy, kept)], F.col("light") / scale + F.col("heavy6") / (6 * p), "triangles_random_order", 1)


def triangles_two_pass(edges: DataFrame, *, tau: float, eps: float, n: int, tuning: Tuning | None = None, seed: int = 1) -> DataFrame:
    """Arbitrary order: the second pass sees every heavy edge again, so none can be missed."""
    tuning = tuning or Tuning.practical()
    r, p = prefix_rate(tau, eps, tuning), level_schedule(tau, eps, n, tuning)[-1][2]
    edges = settled(edges)
    closed = settled(sampled_apexes(edges, p, seed, "level"), "closed")
    heavy = heavy_edges(closed, p, tau)
    light = light_part(closing_rows(sample_edges(edges, r, seed, "two-pass"), edges), heavy)
    return estimate_row([light, heavy_part(closed, heavy, None)], F.col("light") / (3 * r * r) + F.col("heavy6") / (6 * p), "triangles_two_pass", 2)


def triangles_wedge_sampling(edges: DataFrame, *, rate: float, seed: int = 1) -> DataFrame:
    """Sampled wedges that an edge closes, with no classifier."""
    edges = settled(edges)
    light = light_part(closing_rows(sample_edges(edges, rate, seed, "wedge"), edges), None)
    return estimate_row([light], F.col("light") / (3 * rate * rate), "triangles_wedge_sampling", 2)


def triangles_at_least(estimate: DataFrame, t: float, eps: float) -> DataFrame:
    """The decision between at most t and at least (1 + eps) t."""
    return estimate.select("method", (F.col("estimate") >= (1 + eps / 2) * t).alias("at_least"))


def triangles_prefix_capped(edges: DataFrame, *, tau: float, eps: float, tuning: Tuning | None = None, seed: int = 1) -> DataFrame:
    """A stand-in for the earlier one-pass method: closers of a prefix, each capped, so that heavy edges are undercounted."""
    r = prefix_rate(tau, eps, tuning or Tuning.practical())
    edges = settled(edges)
    stream = random_order(edges, seed)
    c = closing_rows(stream.filter(F.col("pos") < cut(r)), edges).groupBy("u", "v").agg(F.count("*").alias("t"))
    cap = max(1, int(r * r * tau**0.5))  # what an edge at the heavy threshold is expected to close
    return estimate_row([c.agg(F.coalesce(F.sum(F.least("t", F.lit(cap))), F.lit(0)).alias("capped"))], F.col("capped") / (3 * r * r), "triangles_prefix_capped", 1)
