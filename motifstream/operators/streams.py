"""Edge streams: canonical graphs, orders as data, and samples that any pass can repeat.

Order is a column, so results do not depend on partitioning, and every sample is a hash predicate, which
Catalyst pushes to the scan.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.hashing import PRIME, cut, pair_hash, vertex_hash


def as_edges(df: DataFrame, a: str, b: str) -> DataFrame:
    """Simple undirected graph of a pair table: no loops, nulls or repeats, u < v."""
    pairs = df.dropna(subset=[a, b]).select(F.least(a, b).cast("bigint").alias("u"), F.greatest(a, b).cast("bigint").alias("v"))
    return pairs.filter("u <> v").dropDuplicates(["u", "v"])


def arcs(edges: DataFrame, *extra: str) -> DataFrame:
    """Every edge in both directions: src, dst."""
    both = F.explode(F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst"))))
    return edges.select(both.alias("_x"), *extra).select("_x.src", "_x.dst", *extra)


def random_order(edges: DataFrame, seed: int) -> DataFrame:
    """A uniformly random arrival order: `pos` is a keyed hash of the edge; ties are broken by the edge."""
    return edges.withColumn("pos", pair_hash("u", "v", seed, "order"))


def arbitrary_order(edges: DataFrame, by: str) -> DataFrame:
    """Any column as arrival order, scaled to the hash range by its extremes; no global sort."""
    ends = edges.agg(F.min(by).cast("double").alias("lo"), F.max(by).cast("double").alias("hi"))
    span = F.greatest(F.col("hi") - F.col("lo"), F.lit(1e-300))
    return edges.crossJoin(F.broadcast(ends)).withColumn("pos", F.floor((F.col(by).cast("double") - F.col("lo")) / span * (PRIME - 1)).cast("bigint")).drop("lo", "hi")


def prefix(stream: DataFrame, rate: float) -> DataFrame:
    return stream.filter(F.col("pos") < cut(rate))


def exact_prefix(stream: DataFrame, count: int) -> DataFrame:
    """The first `count` arrivals; a top-k, so for prefixes that fit one task."""
    return stream.orderBy("pos", "u", "v").limit(count)


def adjacency_order(edges: DataFrame, seed: int) -> DataFrame:
    """Each edge twice, with the arrival rank of its list's vertex."""
    return arcs(edges).withColumn("rank", vertex_hash("src", seed, "rank"))


def neighbour_lists(edges: DataFrame) -> DataFrame:
    return arcs(edges).groupBy("src").agg(F.sort_array(F.collect_list("dst")).alias("nbrs"))


def is_adjacency_stream(rows: DataFrame) -> DataFrame:
    """One row: whether (pos, src, dst) has each list in one run and each edge once from either end.

    Runs are told by a window over all rows, so this is for checking streams of a size one task can sort.
    """
    w = Window.orderBy("pos")
    runs = rows.withColumn("new", (F.coalesce(F.lag("src").over(w), F.lit(-1)) != F.col("src")).cast("int"))
    pairs = rows.groupBy(F.least("src", "dst").alias("u"), F.greatest("src", "dst").alias("v")).agg(F.count("*").alias("n"), F.countDistinct("src").alias("k"))
    whole = runs.agg((F.sum("new") == F.countDistinct("src")).alias("lists"))
    return whole.crossJoin(pairs.agg(F.bool_and((F.col("n") == 2) & (F.col("k") == 2)).alias("edges"))).select((F.col("lists") & F.col("edges")).alias("valid"))


def net_edges(signed: DataFrame) -> DataFrame:
    """Edges with positive net multiplicity of a stream of insertions and deletions (u, v, delta)."""
    return signed.groupBy("u", "v").agg(F.sum("delta").alias("net")).filter("net > 0").select("u", "v")


def sample_edges(edges: DataFrame, rate: float, seed: int, purpose: str) -> DataFrame:
    return edges.filter(pair_hash("u", "v", seed, purpose) < cut(rate))


def sample_vertices(ids: DataFrame, column: str, rate: float, seed: int, purpose: str) -> DataFrame:
    return ids.filter(vertex_hash(column, seed, purpose) < cut(rate))


def incident_edges(edges: DataFrame, rate: float, seed: int, purpose: str) -> DataFrame:
    """Arcs (sampled, other) at the vertices of a sample."""
    return arcs(edges).filter(vertex_hash("src", seed, purpose) < cut(rate)).select(F.col("src").alias("sampled"), F.col("dst").alias("other"))


def sample_owned_edges(edges: DataFrame, vertex_rate: float, edge_rate: float, seed: int, purpose: str) -> DataFrame:
    """Arcs at sampled vertices, each kept by a choice of its owner: the two ends decide apart."""
    owned = arcs(edges).filter(vertex_hash("src", seed, purpose) < cut(vertex_rate))
    return owned.filter(pair_hash("src", "dst", seed, purpose + "/owned") < cut(edge_rate))


def induced(edges: DataFrame, ids: DataFrame, column: str = "id") -> DataFrame:
    us, vs = ids.select(F.col(column).alias("u")), ids.select(F.col(column).alias("v"))
    return edges.join(us, "u", "left_semi").join(vs, "v", "left_semi").select("u", "v")
