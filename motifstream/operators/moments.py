"""Four-cycles from two frequency moments of the codegree vector, in one pass; also under deletions, and by l2 sampling.

F2 of the codegrees exceeds their F1, cut at 1/eps, by four times the cycles up to eps. F2 comes from sign probes: with two four-wise
independent sign vectors, the sum over vertices t of A_t * B_t - C_t, squared and halved, has expectation F2. A, B and C
are linear in the stream, which makes deletions and merging free.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.folds import list_probes
from ..functions.hashing import coefficients, cut, hash4_sql, pair_hash, pair_hash_sql, sign_sql
from ..sources.shared import settled
from .blocks import codegree_counts
from .estimate import estimate_row
from .exact import codegree, moments_exact, vertices, wedges
from .streams import arcs


def sign_sums(stream: DataFrame, reps: int, seed: int) -> DataFrame:
    """t, a0, b0, c0, ...: three counters per vertex and probe; a column `delta`, if any, weighs each edge."""
    signed = "delta" in stream.columns
    a = arcs(stream, "delta") if signed else arcs(stream).withColumn("delta", F.lit(1))
    sums = []
    for r in range(reps):
        one, two = sign_sql("dst", seed, "alpha", r), sign_sql("dst", seed, "beta", r)
        sums += [F.expr(f"sum(delta * {one})").alias(f"a{r}"), F.expr(f"sum(delta * {two})").alias(f"b{r}"), F.expr(f"sum(delta * {one} * {two})").alias(f"c{r}")]
    return a.groupBy(F.col("src").alias("t")).agg(*sums)


def merge_sign_sums(one: DataFrame, two: DataFrame) -> DataFrame:
    """Counters of the joined stream: they add."""
    return one.unionByName(two).groupBy("t").agg(*(F.sum(c).alias(c) for c in one.columns if c != "t"))


def probes(sums: DataFrame, reps: int, form: str = "square_then_halve") -> DataFrame:
    """rep, x: one second-moment probe each. The literal forms (halved inside the square, or C alone halved) are kept to show that they miss.

    Sums of products are decimals: a vertex of degree 10^9 gives products of 10^18.
    """
    inner = {"square_then_halve": "sum(cast(a{r} as decimal(38,0)) * b{r} - c{r})", "halve_then_square": "sum(cast(a{r} as decimal(38,0)) * b{r} - c{r}) / 2", "half_c": "sum(cast(a{r} as decimal(38,0)) * b{r} - c{r} / 2)"}[form]
    row = sums.agg(*(F.expr(inner.format(r=r)).cast("double").alias(f"s{r}") for r in range(reps)))
    half = 2.0 if form == "square_then_halve" else 1.0
    return row.select(F.explode(F.array(*(F.struct(F.lit(r).alias("rep"), (F.coalesce(F.col(f"s{r}"), F.lit(0.0)) * F.coalesce(F.col(f"s{r}"), F.lit(0.0)) / half).alias("x")) for r in range(reps)))).alias("p")).select("p.*")


def median_of_means(probe_rows: DataFrame, groups: int) -> DataFrame:
    return probe_rows.groupBy((F.col("rep") % groups).alias("g")).agg(F.avg("x").alias("mean")).agg(F.median("mean").alias("f2"))


def f2_estimate(stream: DataFrame, *, reps: int, groups: int = 1, seed: int = 1) -> DataFrame:
    """Arbitrary order: three counters per vertex and probe. Streams with `delta` may delete."""
    return median_of_means(probes(sign_sums(stream, reps, seed), reps), groups)


def f2_adjacency(edges: DataFrame, *, reps: int, groups: int = 1, seed: int = 1) -> DataFrame:
    """Adjacency lists: a list's counters are used up as soon as it ends, so the state is three counters and a sum per probe.

    Lists lie together, in order, in a partition, which is folded once; no aggregate over vertices. Ids are below the hash's prime.
    """
    together = arcs(edges).repartition("src").sortWithinPartitions("src")
    sums = together.mapInArrow(list_probes(reps, seed), "rep int, s string").groupBy("rep").agg(F.sum(F.col("s").cast("decimal(38,0)")).cast("double").alias("s"))
    return median_of_means(sums.select("rep", (F.col("s") * F.col("s") / 2).alias("x")), groups)


def f1_truncated(edges: DataFrame, *, rate: float, cap: int, seed: int = 1) -> DataFrame:
    """Sum of capped codegrees over sampled pairs, scaled; the pair hash filters inside the wedge join, absent pairs never exist."""
    if rate >= 1:  # all pairs
        return codegree_counts(settled(edges)).agg(F.coalesce(F.sum(F.least("x", F.lit(cap)) * F.col("pairs")), F.lit(0)).cast("double").alias("f1"))
    w = wedges(edges).filter(pair_hash("p", "q", seed, "pairs") < cut(rate))
    return w.groupBy("p", "q").agg(F.count("*").alias("x")).agg((F.coalesce(F.sum(F.least("x", F.lit(cap))), F.lit(0)) / rate).alias("f1"))


def numbered_vertices(edges: DataFrame) -> DataFrame:
    """id, i: vertices numbered from 0 in order of id, by ranges, without a task that sorts all of them."""
    ranged = settled(vertices(edges).select("id").repartitionByRange("id").withColumn("part", F.spark_partition_id()), "vertices")
    before = ranged.groupBy("part").count().withColumn("before", F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)))  # a row for each partition
    inside = ranged.withColumn("n", F.row_number().over(Window.partitionBy("part").orderBy("id")))
    return inside.join(F.broadcast(before.select("part", F.coalesce("before", F.lit(0)).alias("before"))), "part").select("id", (F.col("before") + F.col("n") - 1).alias("i"))


def drawn_pairs(edges: DataFrame, draws: int, seed: int) -> DataFrame:
    """p < q: distinct pairs of vertices, drawn before any edge is seen, whether or not they have a common neighbour."""
    ids = settled(numbered_vertices(edges), "numbered")
    n = ids.agg(F.count("*").alias("n"))
    picks = edges.sparkSession.range(draws).crossJoin(F.broadcast(n)).select(*(F.expr(f"{hash4_sql('id', coefficients(seed, side))} % n").alias(side) for side in ("left", "right")))
    both = picks.join(ids.select(F.col("i").alias("left"), F.col("id").alias("a")), "left").join(ids.select(F.col("i").alias("right"), F.col("id").alias("b")), "right").filter("a <> b")
    return both.select(F.least("a", "b").alias("p"), F.greatest("a", "b").alias("q")).distinct()


def f1_drawn(edges: DataFrame, *, draws: int, cap: int, seed: int = 1) -> DataFrame:
    """Sum of capped codegrees over pre-drawn pairs, scaled by all pairs; each adjacency list is matched against the pairs, so that no other wedge is formed."""
    edges = settled(edges)
    pairs = settled(drawn_pairs(edges, draws, seed), "drawn")
    a = arcs(edges)
    hit = pairs.join(a.select(F.col("dst").alias("p"), F.col("src").alias("mid")), "p").join(a.select(F.col("dst").alias("q"), F.col("src").alias("mid")), ["q", "mid"])
    total = hit.groupBy("p", "q").agg(F.count("*").alias("x")).agg(F.coalesce(F.sum(F.least("x", F.lit(cap))), F.lit(0)).alias("s"))
    n = vertices(edges).agg(F.count("*").alias("n")).crossJoin(pairs.agg(F.count("*").alias("k")))
    return total.crossJoin(n).select((F.col("s") * (F.col("n") * (F.col("n") - 1) / 2) / F.greatest("k", F.lit(1))).alias("f1"))


def four_cycles_drawn(edges: DataFrame, *, eps: float, reps: int, draws: int, groups: int = 1, seed: int = 1) -> DataFrame:
    """The two moments, with the first one over pre-drawn pairs."""
    edges = settled(edges)
    parts = [f2_estimate(edges, reps=reps, groups=groups, seed=seed), f1_drawn(edges, draws=draws, cap=int(1 / eps), seed=seed)]
    return estimate_row(parts, (F.col("f2") - F.col("f1")) / 4, "four_cycles_drawn", 1)


def l2_sketch(edges: DataFrame, *, draws: int, rows: int, buckets: int, seed: int = 1) -> DataFrame:
    """draw, row, bucket, s: signed counters of the codegrees over the root of a uniform per pair and draw; fed by wedges, so no codegree is ever held."""
    out = None
    for d in range(draws):
        root = f"1 / sqrt(({pair_hash_sql('p', 'q', seed, 'l2', d)} + 1) / 2147483648D)"
        for r in range(rows):
            sign = f"(2 * ({pair_hash_sql('p', 'q', seed, f'l2-sign{r}', d)} % 2) - 1)"
            bucket = f"{pair_hash_sql('p', 'q', seed, f'l2-bucket{r}', d)} % {buckets}"
            cell = F.struct(F.lit(d).alias("draw"), F.lit(r).alias("row"), F.expr(bucket).alias("bucket"), F.expr(f"{sign} * ({root})").alias("z"))
            out = [cell] if out is None else [*out, cell]
    cells = wedges(edges).select(F.explode(F.array(*out)).alias("c")).select("c.*")
    return cells.groupBy("draw", "row", "bucket").agg(F.sum("z").alias("s"))


def four_cycles_l2_sketched(edges: DataFrame, *, draws: int, rows: int = 5, buckets: int = 256, reps: int = 24, seed: int = 1) -> DataFrame:
    """Draws of pairs in proportion to the squared codegree from sketches of fixed size: the largest scaled entry of each, as the median of its rows says.

    A replay of the stream asks each pair that occurs; the counters (draws * rows * buckets numbers) are sent around. F2 comes from sign probes.
    """
    edges = settled(edges)
    sketch = settled(l2_sketch(edges, draws=draws, rows=rows, buckets=buckets, seed=seed), "sketch")
    pairs = settled(wedges(edges).select("p", "q").distinct(), "pairs")
    best = None
    for d in range(draws):
        told, root = pairs, f"sqrt(({pair_hash_sql('p', 'q', seed, 'l2', d)} + 1) / 2147483648D)"
        for r in range(rows):
            row = F.broadcast(sketch.filter((F.col("draw") == d) & (F.col("row") == r)).select(F.col("bucket").alias(f"k{r}"), F.col("s").alias(f"s{r}")))
            told = told.join(row, F.expr(f"{pair_hash_sql('p', 'q', seed, f'l2-bucket{r}', d)} % {buckets}") == F.col(f"k{r}"))
            told = told.withColumn(f"z{r}", F.expr(f"s{r} * (2 * ({pair_hash_sql('p', 'q', seed, f'l2-sign{r}', d)} % 2) - 1)"))
        z = F.sort_array(F.array(*(F.col(f"z{r}") for r in range(rows))))[rows // 2]
        one = told.select(z.alias("z"), F.expr(root).alias("root")).agg(F.max_by(F.round(F.col("z") * F.col("root")), "z").alias("x"))
        best = one if best is None else best.unionByName(one)
    x = F.greatest("x", F.lit(1.0))
    row = best.agg(F.avg((x - 1) / (4 * x)).alias("accepted")).crossJoin(f2_estimate(edges, reps=reps, groups=3, seed=seed))
    return estimate_row([row], F.col("f2") * F.col("accepted"), "four_cycles_l2_sketched", 2)


def four_cycles_moments(edges: DataFrame, *, eps: float, reps: int, groups: int = 1, rate: float = 1.0, seed: int = 1, adjacency: bool = False) -> DataFrame:
    f2 = (f2_adjacency if adjacency else f2_estimate)(edges, reps=reps, groups=groups, seed=seed)
    f1 = f1_truncated(edges, rate=rate, cap=int(1 / eps), seed=seed)
    return estimate_row([f2, f1], (F.col("f2") - F.col("f1")) / 4, "four_cycles_moments", 1)


def four_cycles_moments_exact(edges: DataFrame, eps: float) -> DataFrame:
    """Exact moments: only the bias of the cut is left."""
    return estimate_row([moments_exact(edges, int(1 / eps)).select("f2", F.col("f1_capped").alias("f1"))], (F.col("f2") - F.col("f1")) / 4, "four_cycles_moments_exact", 1)


def four_cycles_l2(edges: DataFrame, *, draws: int, seed: int = 1, averaged: bool = True) -> DataFrame:
    """Draws of pairs in proportion to the squared codegree, each the least of exponential keys; a draw accepts by (x - 1) / 4x.

    `averaged` takes the mean of that chance, which has less variance than the coin.
    """
    x = codegree(edges)
    mins = []
    for r in range(draws):
        key = f"-ln((({pair_hash_sql('p', 'q', seed, 'l2', r)}) + 1) / 2147483648.0) / (x * x)"
        mins.append(F.expr(f"min_by(x, {key})").alias(f"x{r}"))
    row = x.agg(F.sum(F.col("x") * F.col("x")).alias("f2"), *mins)
    chance = [(F.col(f"x{r}") - 1) / (4 * F.col(f"x{r}")) for r in range(draws)]
    if not averaged:
        chance = [F.when(F.lit(coefficients(seed, "coin", r)[0] / 2147483648.0) < c, 1.0).otherwise(0.0) for r, c in enumerate(chance)]
    row = row.select("f2", (sum(chance, F.lit(0.0)) / draws).alias("accepted"))
    return estimate_row([row], F.col("f2") * F.col("accepted"), "four_cycles_l2", 1)


def f2_vector(df: DataFrame, key: str, value: str, reps: int, seed: int = 1) -> DataFrame:
    """Plain second moment of any keyed vector (tug of war)."""
    row = df.agg(*(F.expr(f"sum({sign_sql(key, seed, 'plain', r)} * {value})").cast("double").alias(f"s{r}") for r in range(reps)))
    return row.select((sum((F.col(f"s{r}") * F.col(f"s{r}") for r in range(reps)), F.lit(0.0)) / reps).alias("f2"))


def list_updates(neighbours: DataFrame) -> DataFrame:
    """The pair updates that one adjacency list stands for, with memory for the list alone."""
    pairs = F.expr("flatten(transform(nbrs, (x, i) -> transform(slice(nbrs, i + 2, size(nbrs)), y -> struct(x as p, y as q))))")
    return neighbours.select(F.explode(pairs).alias("z")).select("z.p", "z.q")
