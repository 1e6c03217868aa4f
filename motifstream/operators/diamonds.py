"""Four-cycles from adjacency lists in two passes: cycles grouped by the diamonds they lie in, diamonds by size.

Sizes run over a grid of shifts and powers of two. For each size, vertices are sampled in proportion to it and their edges in
inverse proportion; a second pass estimates codegrees with any other vertex. Sizes close to a band's ends are left out, so that no
diamond falls into two bands, and the best shift loses little. The samples of all sizes are counted in one walk over the wedges.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import cut, pair_hash, pair_hashes, vertex_hash, vertex_hashes
from ..sources.shared import settled
from ..tuning import Tuning, diamond_edge_rate, diamond_vertex_rate, level_grid
from .blocks import codegree_counts
from .bounded_weight import bounded_sums
from .estimate import estimate_row
from .streams import arcs
from .walks import in_ranges, paired, ranges_of, table

#: Wedges that are counted at once, and a count that no pair has.
CHUNK, NEVER = 1 << 20, 1 << 62


def _choose2(x):
    return F.greatest(F.lit(0.0), x * (x - 1) / 2)


def levels(eps: float, n: int, tau: float, tuning: Tuning) -> list[dict]:
    return [{"grp": i, "shift": float(s), "size": size, "p_v": diamond_vertex_rate(size, tau, eps, n, tuning), "p_e": diamond_edge_rate(size, eps, n, tuning)} for i, (s, _, size) in enumerate(level_grid(eps, n))]


def sampled_codegree(edges: DataFrame, grid: list[dict], seed: int) -> DataFrame:
    """side, u, v, a0..: for each level the sampled common neighbours of a sampled u and any v."""
    a, out = arcs(settled(edges)), None
    for side in (1, 2):
        most_v, most_e = max(g["p_v"] for g in grid), max(g["p_e"] for g in grid)
        own = a.withColumn("hv", vertex_hash("src", seed, f"diamond{side}")).withColumn("he", pair_hash("src", "dst", seed, f"owned{side}"))
        own = own.filter((F.col("hv") < cut(most_v)) & (F.col("he") < cut(most_e)))
        w = own.select(F.col("src").alias("u"), F.col("dst").alias("mid"), "hv", "he").join(a.select(F.col("src").alias("mid"), F.col("dst").alias("v")), "mid").filter("u <> v")
        counts = [F.count(F.when((F.col("hv") < cut(g["p_v"])) & (F.col("he") < cut(g["p_e"])), 1)).alias(f"a{g['grp']}") for g in grid]
        part = w.groupBy("u", "v").agg(*counts).select(F.lit(side).alias("side"), "*")
        out = part if out is None else out.unionByName(part)
    return out


def diamond_pairs(counts: DataFrame, grid: list[dict], eps: float, seed: int, weight: str = "biased") -> DataFrame:
    """PAIRS for the subroutine, one group per level, of diamonds whose estimated size lies in the band."""
    per_level = F.explode(F.array(*(F.struct(F.lit(g["grp"]).alias("grp"), F.col(f"a{g['grp']}").alias("a"), F.lit(g["p_e"]).alias("p_e"), F.lit(g["size"]).alias("size")) for g in grid)))
    rows = counts.select("side", "u", "v", per_level.alias("x")).select("side", "u", "v", "x.*").filter("a > 0").withColumn("d", F.col("a") / F.col("p_e"))
    rows = rows.filter((F.col("d") >= (1 + eps / 6) * F.col("size")) & (F.col("d") < 2 * (1 - eps / 6) * F.col("size")))
    w = _choose2(F.col("d")) if weight == "biased" else _choose2(F.col("a").cast("double")) / (F.col("p_e") * F.col("p_e"))
    return rows.select("grp", "side", F.col("u").alias("sampled"), F.col("v").alias("other"), w.alias("weight"), vertex_hash("u", seed, "rank").cast("double").alias("r_sampled"), vertex_hash("v", seed, "rank").cast("double").alias("r_other"))


def _level_sums(grid: list[dict], eps: float, seed: int, weight: str):
    """What diamond_pairs and bounded_weight need of a range: grp, head, w1, w2, own."""
    shares = sorted({cut(g["p_e"]) for g in grid})  # an arc of band j is sampled by the levels of the shares j and up
    band_of = np.array([shares.index(cut(g["p_e"])) for g in grid])
    rates = np.array([cut(g["p_v"]) for g in grid])
    worth, least = [], []
    for g in grid:
        a = np.arange(int(2 * g["size"] * g["p_e"]) + 3)
        d = a / g["p_e"]
        w = np.maximum(0.0, d * (d - 1) / 2) if weight == "biased" else np.maximum(0.0, a * (a - 1) / 2) / (g["p_e"] * g["p_e"])
        w[~((a > 0) & (d >= (1 + eps / 6) * g["size"]) & (d < 2 * (1 - eps / 6) * g["size"]))] = 0.0
        worth.append(w)
        least.append(int(np.argmax(w > 0)) if w.any() else NEVER)
    least, nb = np.array(least), len(shares)

    def by_rank(ids: np.ndarray) -> np.ndarray:
        return np.lexsort((ids, vertex_hashes(ids, seed, "rank")))

    def run(batches):
        for r in ranges_of(batches, by_rank):
            n = len(r.ids)
            own, at = np.unique(r.u, return_inverse=True)
            bands, active = [], []
            for side in (1, 2):
                band = np.searchsorted(shares, pair_hashes(r.ids[r.u], r.ids[r.mid], seed, f"owned{side}"), "right")
                have = np.bincount(at * (nb + 1) + band, minlength=len(own) * (nb + 1)).reshape(-1, nb + 1).cumsum(1)
                some = (vertex_hashes(r.ids[own], seed, f"diamond{side}")[:, None] < rates) & (have[:, band_of] >= least)
                band[band > np.where(some, band_of, -1).max(1)[at]] = nb  # no level of this vertex can use the arc
                bands.append(band)
                active.append(some)
            enough = np.minimum(*(np.where(some, least, NEVER).min(1) for some in active))
            sums = [np.zeros((len(grid), n)) for _ in range(3)]
            for rows, wedge, end in r.walk(np.flatnonzero((bands[0] < nb) | (bands[1] < nb)), CHUNK):
                base = at[rows[0]]
                keys, counts, place = paired((at[rows] - base)[wedge], end, n)
                who, v = np.divmod(keys, n)
                who += base
                good = (counts >= enough[who]) & (own[who] != v)
                if not good.any():
                    continue
                if not good.all():
                    who, v, inside = who[good], v[good], good[place]
                    place, wedge = (np.cumsum(good) - 1)[place[inside]], wedge[inside]
                out = v < own[who]
                for side in (0, 1):
                    a = np.bincount((bands[side][rows] * len(who))[wedge] + place, minlength=len(who) * (nb + 1)).reshape(nb + 1, -1).cumsum(0)
                    for k in np.flatnonzero(active[side][base : at[rows[-1]] + 1].any(0)):
                        c = a[band_of[k]]
                        hit = np.flatnonzero((c >= least[k]) & (c < len(worth[k])))
                        x = np.where(active[side][who[hit], k], worth[k][c[hit]], 0.0)
                        sent = out[hit]
                        np.add.at(sums[side][k], v[hit[sent]], x[sent])
                        if side:
                            np.add.at(sums[2][k], own[who[hit[~sent]]], x[~sent])
            for k, g in enumerate(grid):
                some = np.flatnonzero((sums[0][k] > 0) | (sums[1][k] > 0) | (sums[2][k] > 0))
                if len(some):
                    yield table({"grp": np.full(len(some), g["grp"], np.int32), "head": r.ids[some], "w1": sums[0][k][some], "w2": sums[1][k][some], "own": sums[2][k][some]})

    return run


def level_sums(edges: DataFrame, grid: list[dict], eps: float, seed: int, weight: str = "biased") -> DataFrame:
    """The sums of bounded_sums for diamond_pairs, counted by ranges of the sampled vertices; no wedge or pair is shuffled."""
    return in_ranges(settled(edges), _level_sums(grid, eps, seed, weight), "grp int, head bigint, w1 double, w2 double, own double")


def shift_estimates(edges: DataFrame, *, tau: float, eps: float, n: int, tuning: Tuning | None = None, seed: int = 1, weight: str = "biased") -> DataFrame:
    """shift, estimate."""
    tuning = tuning or Tuning.practical()
    grid = levels(eps, n, tau, tuning)
    spark = edges.sparkSession
    rows = [(g["grp"], g["shift"], float(g["p_v"]), float(g["p_v"] * (2 * tau * max(1.0, g["size"] * (g["size"] - 1) / 2)) ** 0.5)) for g in grid]
    limits = spark.createDataFrame(rows, "grp int, shift double, rate double, threshold double")
    totals = bounded_sums(level_sums(edges, grid, eps, seed, weight), F.broadcast(limits.select("grp", "rate", "threshold")))  # a row for each level
    return totals.join(F.broadcast(limits.select("grp", "shift")), "grp").groupBy("shift").agg((F.sum("estimate") / 2).alias("estimate"))


def four_cycles_diamonds(edges: DataFrame, *, shift_mode: str = "max", eps: float, **options) -> DataFrame:
    """The best shift, or the mean of shifts over the share of sizes that bands cover."""
    import math

    s = shift_estimates(edges, eps=eps, **options)
    covered = 1 - math.log2((1 + eps / 6) / (1 - eps / 6))
    row = s.agg(F.max("estimate").alias("best"), F.avg("estimate").alias("mean"))
    return estimate_row([row], F.col("best") if shift_mode == "max" else F.col("mean") / covered, "four_cycles_diamonds", 2)


def diamonds_levels_exact(edges: DataFrame, eps: float, n: int) -> DataFrame:
    """shift, estimate, loss with true sizes: what the gaps between bands alone cost."""
    grid = level_grid(eps, n)
    x = codegree_counts(settled(edges)).filter("x > 1")
    inside = [sum((F.when((F.col("x") >= (1 + eps / 6) * z) & (F.col("x") < 2 * (1 - eps / 6) * z), 1).otherwise(0) for j, _, z in grid if j == i), F.lit(0)) for i in sorted({i for i, _, _ in grid})]
    rows = F.explode(F.array(*(F.struct(F.lit(i).alias("shift"), k.alias("inside")) for i, k in enumerate(inside))))
    t = F.col("x") * (F.col("x") - 1) * F.col("pairs")
    return x.select("x", "pairs", rows.alias("s")).groupBy(F.col("s.shift").alias("shift")).agg((F.sum(t * F.col("s.inside")) / 4).alias("estimate"), (F.sum(t * (1 - F.col("s.inside"))) / 4).alias("loss"))


def bands(size: float, eps: float) -> dict[str, tuple[float, float]]:
    """Nested ranges of sizes of one level: what is surely counted, what is counted by estimate, what may be."""
    return {"inner": ((1 + eps / 3) * size, 2 * (1 - eps / 3) * size), "counted": ((1 + eps / 6) * size, 2 * (1 - eps / 6) * size), "outer": (size, 2 * size)}


def band_sets(edges: DataFrame, size: float, eps: float) -> DataFrame:
    """One row: diamonds in each of the nested ranges."""
    return codegree_counts(settled(edges)).agg(*(F.coalesce(F.sum(F.when((F.col("x") >= lo) & (F.col("x") < hi), F.col("pairs"))), F.lit(0)).alias(name) for name, (lo, hi) in bands(size, eps).items()))


def diamonds_near(edges: DataFrame, *, size: float, p_v: float, p_e: float, seed: int = 1) -> DataFrame:
    """u, v, d: diamonds of a sampled u whose estimated size is from `size` to twice as much; one level, one shift."""
    grid = [{"grp": 0, "shift": 1.0, "size": size, "p_v": p_v, "p_e": p_e}]
    x = sampled_codegree(edges, grid, seed).filter("side = 1").withColumn("d", F.col("a0") / p_e)
    return x.filter((F.col("d") >= size) & (F.col("d") < 2 * size)).select("u", "v", "d")
