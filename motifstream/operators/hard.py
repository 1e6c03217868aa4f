"""Hard instances: graphs that any small-space method confuses, with known answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import PRIME, pair_hash, vertex_hash
from .streams import as_edges


def _matrix(cells: DataFrame, bit: int, seed: int) -> DataFrame:
    """(i, j) of the cells whose bit is 1; bits are hashes, but for the given one of cell (0, 0), which is there in any case."""
    ones = cells.filter((F.col("i") != 0) | (F.col("j") != 0)).filter(pair_hash("i", "j", seed, "matrix") % 2 == 1)
    return ones.unionByName(cells.sparkSession.range(bit).select(F.col("id").alias("i"), F.col("id").alias("j")))


def planted_triangles(cells: DataFrame, common: DataFrame, private: int, bit: int, seed: int = 1) -> DataFrame:
    """The bits of a table of cells (i, j) as edges between rows and columns, with common neighbours (id) planted at cell (0, 0): one triangle for each if its bit is 1, else none.

    Rows, columns and planted neighbours are apart as id * 3 + kind. All other rows and columns get private neighbours, so that no degree tells.
    """
    matrix = _matrix(cells, bit, seed).select((F.col("i") * 3).alias("a"), (F.col("j") * 3 + 1).alias("b"))
    blocks = common.select(F.explode(F.array(F.lit(0).cast("bigint"), F.lit(1).cast("bigint"))).alias("a"), (F.col("id") * 3 + 2).alias("b"))
    others = cells.select(F.explode(F.array(F.col("i") * 3, F.col("j") * 3 + 1)).alias("a")).filter("a > 1").distinct()
    own = others.select("a", F.explode(F.sequence(F.lit(0), F.lit(private - 1))).alias("c"))
    # below zero, so that no planted neighbour is met
    return as_edges(matrix.unionByName(blocks).unionByName(own.select("a", (-(F.col("a") * private + F.col("c")) - 1).alias("b"))), "a", "b")


def hard_triangle_instance(spark: SparkSession, n: int, t: int, bit: int, seed: int = 1) -> DataFrame:
    """A full bit matrix between two sides of n vertices, with t common neighbours planted."""
    cells = spark.range(n * n).select((F.col("id") % n).alias("i"), F.floor(F.col("id") / n).cast("bigint").alias("j"))
    return planted_triangles(cells, spark.range(t), t, bit, seed)


def planted_four_cycles(indexes: DataFrame, k: int, common: bool, seed: int = 1) -> DataFrame:
    """Two stars over strings of bits with the given indexes (id): index i of a string brings k middle vertices to its centre. A common index gives k(k-1)/2 four-cycles.

    The strings share index 0, or none.
    """
    first = indexes.withColumn("bit", vertex_hash("id", seed, "string") % 2)
    bits = first.select("id", F.when(F.col("id") == 0, 1).otherwise(F.col("bit")).alias("x"), F.when(F.col("id") == 0, int(common)).otherwise(1 - F.col("bit")).alias("y"))
    middle = bits.select("x", "y", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("c"), "id").withColumn("w", F.col("id") * k + F.col("c") + 2)
    a = middle.filter("x = 1").select(F.lit(0).cast("bigint").alias("a"), F.col("w").alias("b"))
    return as_edges(a.unionByName(middle.filter("y = 1").select(F.lit(1).cast("bigint").alias("a"), F.col("w").alias("b"))), "a", "b")


def hard_four_cycle_instance(spark: SparkSession, length: int, k: int, common: bool, seed: int = 1) -> DataFrame:
    return planted_four_cycles(spark.range(length), k, common, seed)


def partition_tokens(edges: DataFrame, rate: float, seed: int = 1) -> DataFrame:
    """The edges with `first`: whether the first player of a random partition holds them."""
    return edges.withColumn("first", pair_hash("u", "v", seed, "tokens") < int(rate * PRIME))


def prefix_leak(edges: DataFrame, rate: float, seed: int = 1) -> DataFrame:
    """leaked, expected: planted neighbours with both edges in the first part."""
    both = partition_tokens(edges, rate, seed).filter("u in (0, 1) and v % 3 = 2").groupBy("v").agg(F.bool_and("first").alias("early"))
    return both.agg(F.count_if("early").alias("leaked"), F.round(F.count("*") * F.lit(rate * rate), 6).alias("expected"))


def matched_pages(spark: SparkSession, h: int) -> DataFrame:
    """One edge on h four-cycles that have nothing else in common: its ends' further neighbours are matched."""
    i = spark.range(h).select((F.col("id") * 2 + 2).alias("x"), (F.col("id") * 2 + 3).alias("y"))
    ends = i.select(F.explode(F.array(F.struct(F.lit(0).cast("bigint").alias("a"), F.col("x").alias("b")), F.struct(F.lit(1).cast("bigint").alias("a"), F.col("y").alias("b")), F.struct(F.col("x").alias("a"), F.col("y").alias("b")))).alias("e")).select("e.*")
    return as_edges(ends.unionByName(spark.range(1).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))), "a", "b")
