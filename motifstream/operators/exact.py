"""Exact counts: the ground truth of every estimate."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import settled
from .blocks import codegree_counts, codegree_rows, top_counts
from .streams import arcs


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("u", "v")).alias("id")).groupBy("id").agg(F.count("*").alias("degree"))


def graph_stats(edges: DataFrame) -> DataFrame:
    """One row: n, m, max_degree, wedges; no join."""
    d = vertices(edges)
    return d.agg(F.count("*").alias("n"), F.expr("sum(degree) div 2").alias("m"), F.max("degree").alias("max_degree"), F.expr("sum(degree * (degree - 1)) div 2").alias("wedges"))


def wedges(edges: DataFrame) -> DataFrame:
    """(p < q, mid)."""
    a = arcs(edges)
    left, right = a.select(F.col("src").alias("mid"), F.col("dst").alias("p")), a.select(F.col("src").alias("mid"), F.col("dst").alias("q"))
    return left.join(right, "mid").filter("p < q").select("p", "q", "mid")


def _ranked(edges: DataFrame, *extra: str) -> DataFrame:
    """Edges from the end of lower degree (ties by id) to the other: lo, hi, their degrees dlo, dhi, and further columns."""
    d = vertices(edges)
    e = edges.join(d.select(F.col("id").alias("u"), F.col("degree").alias("du")), "u").join(d.select(F.col("id").alias("v"), F.col("degree").alias("dv")), "v")
    low = (F.col("du") < F.col("dv")) | ((F.col("du") == F.col("dv")) & (F.col("u") < F.col("v")))
    return e.select(*(F.when(low, F.col(a)).otherwise(F.col(b)).alias(c) for a, b, c in (("u", "v", "lo"), ("v", "u", "hi"), ("du", "dv", "dlo"), ("dv", "du", "dhi"))), *extra)


def triangle_rows(edges: DataFrame) -> DataFrame:
    """Each triangle once as a < b < c; wedges start at the end of lowest degree, m^1.5 of them at most."""
    edges = settled(edges)
    r = _ranked(edges)
    w = r.select("lo", F.col("hi").alias("x")).join(r.select("lo", F.col("hi").alias("y")), "lo").filter("x < y")
    t = w.join(edges, (F.col("x") == F.col("u")) & (F.col("y") == F.col("v")), "left_semi")
    s = F.sort_array(F.array("lo", "x", "y"))
    return t.select(s[0].alias("a"), s[1].alias("b"), s[2].alias("c"))


def triangles_exact(edges: DataFrame) -> DataFrame:
    return triangle_rows(edges).agg(F.count("*").alias("triangles"))


def _triangle_edges(edges: DataFrame) -> DataFrame:
    pairs = F.array(*(F.struct(F.col(x).alias("u"), F.col(y).alias("v"), F.col(z).alias("apex")) for x, y, z in (("a", "b", "c"), ("a", "c", "b"), ("b", "c", "a"))))
    return triangle_rows(edges).select(F.explode(pairs).alias("e")).select("e.*")


def triangles_per_edge(edges: DataFrame) -> DataFrame:
    """u, v, t; edges without triangles have 0."""
    return edges.join(_triangle_edges(edges).groupBy("u", "v").agg(F.count("*").alias("t")), ["u", "v"], "left").select("u", "v", F.coalesce("t", F.lit(0)).alias("t"))


def triangles_closed_by(edges: DataFrame, among: DataFrame) -> DataFrame:
    """For each edge, the wedges of `among` that it closes."""
    closed = wedges(among).groupBy(F.col("p").alias("u"), F.col("q").alias("v")).agg(F.count("*").alias("t"))
    return edges.join(closed, ["u", "v"], "left").select("u", "v", F.coalesce("t", F.lit(0)).alias("t"))


def heavy_triangle_edges(edges: DataFrame, threshold: float) -> DataFrame:
    return triangles_per_edge(edges).filter(F.col("t") >= threshold).select("u", "v")


def triangle_classes(edges: DataFrame, heavy: DataFrame) -> DataFrame:
    """Triangles by how many of their edges are heavy."""
    t, h = triangle_rows(edges), heavy.withColumn("h", F.lit(1))
    for i, (x, y) in enumerate((("a", "b"), ("a", "c"), ("b", "c"))):
        t = t.join(h.select(F.col("u").alias(x), F.col("v").alias(y), F.col("h").alias(f"h{i}")), [x, y], "left")
    n = sum((F.coalesce(F.col(f"h{i}"), F.lit(0)) for i in range(3)), F.lit(0))
    return t.groupBy(n.alias("heavy_edges")).agg(F.count("*").alias("triangles"))


def triangles_per_edge_split(edges: DataFrame, heavy: DataFrame) -> DataFrame:
    """t0, t1, t2 of each edge: its triangles by how many of the other two edges are heavy."""
    t, h = _triangle_edges(edges), heavy.withColumn("h", F.lit(1))
    for i, end in enumerate(("u", "v")):
        side = h.select(F.col("u").alias(f"x{i}"), F.col("v").alias(f"y{i}"), F.col("h").alias(f"h{i}"))
        t = t.join(side, (F.least(end, "apex") == F.col(f"x{i}")) & (F.greatest(end, "apex") == F.col(f"y{i}")), "left")
    n = F.coalesce("h0", F.lit(0)) + F.coalesce("h1", F.lit(0))
    return t.groupBy("u", "v").agg(*(F.count(F.when(n == k, 1)).alias(f"t{k}") for k in range(3)))


def codegree(edges: DataFrame) -> DataFrame:
    """p < q, x: common neighbours, where there are any."""
    return wedges(edges).groupBy("p", "q").agg(F.count("*").alias("x"))


def codegree_in_blocks(edges: DataFrame) -> DataFrame:
    """The same by ranges of p, for graphs with many wedges for a pair."""
    return codegree_rows(settled(edges))


def top_wedges(edges: DataFrame, *extra: str) -> DataFrame:
    """top, end, mid: wedges that end at their highest-ranked vertex; ranks travel with the arcs.

    Each four-cycle is one pair of those with the same top and end, so that sums over cycles are sums over these groups.
    Columns of edges come as t_name for the edge at the top and e_name for the edge at the end.
    """
    r = _ranked(settled(edges), *extra)
    order = r.select(F.col("lo").alias("mid"), F.col("hi").alias("top"), F.col("dhi").alias("dt"), *(F.col(c).alias(f"t_{c}") for c in extra))  # top outranks mid
    more = [F.col(c).alias(f"e_{c}") for c in extra]
    ends = F.array(F.struct(F.col("lo").alias("mid"), F.col("hi").alias("end"), F.col("dhi").alias("de"), *more), F.struct(F.col("hi").alias("mid"), F.col("lo").alias("end"), F.col("dlo").alias("de"), *more))
    far = r.select(F.explode(ends).alias("x")).select("x.*")
    w = order.join(far, "mid").filter((F.col("dt") > F.col("de")) | ((F.col("dt") == F.col("de")) & (F.col("top") > F.col("end"))))
    return w.select("top", "end", "mid", *(f"{x}_{c}" for c in extra for x in "te"))


def four_cycles_exact(edges: DataFrame) -> DataFrame:
    """Each four-cycle is in two diamonds; top_wedges has it in one of them."""
    return top_counts(settled(edges)).agg(F.coalesce(F.expr("sum(x * (x - 1) * pairs) div 2"), F.lit(0)).alias("four_cycles"))


def _middles(edges: DataFrame) -> DataFrame:
    """top, end, mids: common neighbours of pairs that have two at least."""
    return top_wedges(edges).groupBy("top", "end").agg(F.collect_list("mid").alias("mids")).filter("size(mids) > 1")


def four_cycles_by_codegree(edges: DataFrame) -> DataFrame:
    return codegree_counts(settled(edges)).agg(F.coalesce(F.expr("sum(x * (x - 1) * pairs) div 4"), F.lit(0)).alias("four_cycles"))


def four_cycle_rows(edges: DataFrame) -> DataFrame:
    """Each four-cycle once: a is its least vertex, c lies opposite, b < d."""
    m = _middles(edges).select("top", "end", F.sort_array("mids").alias("mids"))
    one = m.select("top", "end", "mids", F.posexplode("mids").alias("i", "x"))
    two = one.select("top", "end", "x", F.explode(F.slice("mids", F.col("i") + 2, F.size("mids"))).alias("y"))
    p, q = F.least("top", "end"), F.greatest("top", "end")
    inner = F.col("p") < F.col("x")  # x < y and p < q: the least vertex is p or x
    cycle = [F.when(inner, F.col(i)).otherwise(F.col(j)).alias(n) for n, i, j in (("a", "p", "x"), ("b", "x", "p"), ("c", "q", "y"), ("d", "y", "q"))]
    return two.select(p.alias("p"), q.alias("q"), "x", "y").select(*cycle)


def four_cycles_per_edge(edges: DataFrame) -> DataFrame:
    """u, v, t: each edge between a pair and one of its common neighbours is on a cycle with every other one."""
    sides = F.array(F.struct(F.least("top", "mid").alias("u"), F.greatest("top", "mid").alias("v")), F.struct(F.least("end", "mid").alias("u"), F.greatest("end", "mid").alias("v")))
    rows = _middles(edges).select("top", "end", F.explode("mids").alias("mid"), (F.size("mids") - 1).cast("bigint").alias("others"))
    t = rows.select(F.explode(sides).alias("e"), "others").groupBy("e.u", "e.v").agg(F.sum("others").alias("t"))
    return edges.join(t, ["u", "v"], "left").select("u", "v", F.coalesce("t", F.lit(0)).alias("t"))


def four_cycle_classes(edges: DataFrame, heavy: DataFrame) -> DataFrame:
    """Four-cycles by heavy edges; two heavy ones lie opposite or next to each other.

    A common neighbour of top and end has one of four kinds, by which of its two edges are heavy: pairs of kinds are counted, not cycles.
    """
    e = edges.join(heavy.select("u", "v", F.lit(1).alias("h")).distinct(), ["u", "v"], "left").select("u", "v", F.coalesce("h", F.lit(0)).alias("h"))
    n = top_wedges(e, "h").groupBy("top", "end").agg(*(F.count(F.when(F.col("t_h") * 2 + F.col("e_h") == k, 1)).alias(f"n{k}") for k in range(4)))
    pairs = [(i, j) for i in range(4) for j in range(i, 4)]
    sums = n.agg(*(F.sum(F.expr(f"n{i} * n{j}" if i < j else f"n{i} * (n{i} - 1) div 2")).alias(f"s{i}{j}") for i, j in pairs))

    def kind(i: int, j: int):
        (ti, ei), (tj, ej) = divmod(i, 2), divmod(j, 2)
        heavy_edges = ti + ei + tj + ej
        opposite = heavy_edges == 2 and bool(ti and ej or ei and tj)
        return F.struct(F.lit(heavy_edges).alias("heavy_edges"), F.lit(opposite).alias("opposite"), F.col(f"s{i}{j}").alias("n"))

    rows = sums.select(F.explode(F.array(*(kind(i, j) for i, j in pairs))).alias("k")).select("k.*").filter("n > 0")
    return rows.groupBy("heavy_edges", "opposite").agg(F.sum("n").alias("four_cycles"))


def transitivity(edges: DataFrame) -> DataFrame:
    t, s = triangles_exact(edges), graph_stats(edges).select("wedges")
    return t.crossJoin(s).select("triangles", "wedges", (F.col("triangles") * 3 / F.greatest("wedges", F.lit(1))).alias("transitivity"))


def local_clustering(edges: DataFrame) -> DataFrame:
    t = triangle_rows(edges).select(F.explode(F.array("a", "b", "c")).alias("id")).groupBy("id").agg(F.count("*").alias("t"))
    return vertices(edges).join(t, "id", "left").select("id", "degree", F.coalesce("t", F.lit(0)).alias("t"), F.when(F.col("degree") > 1, F.coalesce("t", F.lit(0)) * 2 / (F.col("degree") * (F.col("degree") - 1))).otherwise(0.0).alias("coefficient"))


def moments_exact(edges: DataFrame, cap: int) -> DataFrame:
    """F0, F1 and F2 of the codegree vector, and F1 of it cut at `cap`."""
    x = codegree(edges)
    return x.agg(F.count("*").alias("f0"), F.sum("x").alias("f1"), F.sum(F.col("x") * F.col("x")).alias("f2"), F.sum(F.least("x", F.lit(cap))).alias("f1_capped"))


def diamonds(edges: DataFrame, least: int = 2) -> DataFrame:
    return codegree(edges).filter(F.col("x") >= least)


def diamond_histogram(edges: DataFrame) -> DataFrame:
    """Diamonds by the power of two below their size."""
    level = F.length(F.bin("x")) - 1
    return diamonds(edges).groupBy(level.cast("bigint").alias("level")).agg(F.count("*").alias("diamonds"), F.expr("sum(x * (x - 1)) div 2").alias("twice_cycles"))
