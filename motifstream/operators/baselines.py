"""Stand-ins of the shape of earlier results, which are known by accuracy, space and passes only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import cut, pair_hash, vertex_hash
from .estimate import estimate_row
from .exact import top_wedges


def _flag(condition):
    return condition.cast("int")


def four_cycles_sampled_wedges(edges: DataFrame, *, rate: float, seed: int = 1) -> DataFrame:
    """Two passes over adjacency lists: wedges of sampled edges, then the cycles on each; every cycle has four wedges.

    Cycles through top, end and two middles: a wedge at a middle is on a cycle with each other middle, one at top or end joins two middles.
    """
    w = top_wedges(edges.withColumn("s", _flag(pair_hash("u", "v", seed, "sampled-wedges") < cut(rate))), "s")
    x = w.groupBy("top", "end").agg(F.count("*").alias("x"), F.sum(F.col("t_s") * F.col("e_s")).alias("both"), F.sum("t_s").alias("t"), F.sum("e_s").alias("e"))
    cycles = F.expr("(x - 1) * both + t * (t - 1) div 2 + e * (e - 1) div 2")
    return estimate_row([x.agg(F.coalesce(F.sum(cycles), F.lit(0)).alias("cycles"))], F.col("cycles") / (4 * rate * rate), "four_cycles_sampled_wedges", 2)


def four_cycles_edge_pairs(edges: DataFrame, *, rate: float, seed: int = 1) -> DataFrame:
    """Four passes over any order: disjoint pairs of edges from two samples, each closed in two ways; every cycle has two disjoint pairs.

    Such a pair of a cycle is an edge from the top to one middle and one from the end to another.
    """
    e = edges.select("u", "v", *(_flag(pair_hash("u", "v", seed, f"pairs{i}") < cut(rate)).alias(f"s{i}") for i in (1, 2)))
    w = top_wedges(e, "s1", "s2")
    sums = [F.sum(c).alias(c) for c in ("t_s1", "t_s2", "e_s1", "e_s2")]
    x = w.groupBy("top", "end").agg(*sums, F.sum(F.col("t_s1") * F.col("e_s2") + F.col("e_s1") * F.col("t_s2")).alias("same"))
    closed = F.expr("t_s1 * e_s2 + e_s1 * t_s2 - same")
    return estimate_row([x.agg(F.coalesce(F.sum(closed), F.lit(0)).alias("closed"))], F.col("closed") / (4 * rate * rate), "four_cycles_edge_pairs", 4)


def four_cycles_plain_sampling(edges: DataFrame, *, rate: float, seed: int = 1) -> DataFrame:
    """Sampled vertices and all cycles in which they lie opposite some vertex; no grouping by diamonds.

    A vertex lies opposite just one other in each of its cycles, so these are the cycles on it, whichever of top, end and middle it is.
    """
    w = top_wedges(edges).withColumn("m", _flag(vertex_hash("mid", seed, "plain") < cut(rate)))
    x = w.groupBy("top", "end").agg(F.count("*").alias("x"), F.sum("m").alias("m"))
    ends = _flag(vertex_hash("top", seed, "plain") < cut(rate)) + _flag(vertex_hash("end", seed, "plain") < cut(rate))
    x = x.filter("x > 1").withColumn("ends", ends)
    return estimate_row([x.agg(F.coalesce(F.sum(F.expr("ends * (x * (x - 1) div 2) + m * (x - 1)")), F.lit(0)).alias("c"))], F.col("c") / (4 * rate), "four_cycles_plain_sampling", 2)


def trivial_space(edges: DataFrame) -> DataFrame:
    """Edges that storing everything keeps."""
    return edges.agg(F.count("*").alias("edges"))


