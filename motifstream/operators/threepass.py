"""Four-cycles in arbitrary order by three passes with a classifier of heavy edges, and the two-pass presence test."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import PRIME, cut, pair_hash, pair_hashes, vertex_hash, vertex_hashes
from ..sources.shared import settled
from ..tuning import Tuning, detect_rate, thinning, three_pass_rate
from .bounded_weight import bounded_weight
from .estimate import estimate_row
from .exact import codegree, four_cycles_per_edge
from .streams import arcs, induced, sample_edges
from .walks import in_ranges, paired, ranges_of, table

#: Wedges that are walked at once, and cells of a table of candidates or neighbours.
CHUNK, CELLS = 1 << 18, 1 << 21


def closed_paths(edges: DataFrame, p: float, seed: int) -> DataFrame:
    """a, x, y, b: paths a-x-y-b of three sampled edges that the edge a < b closes."""
    s = arcs(sample_edges(edges, p, seed, "path"))
    path = s.select(F.col("src").alias("a"), F.col("dst").alias("x")).join(s.select(F.col("src").alias("x"), F.col("dst").alias("y")), "x").filter("a <> y")
    path = path.join(s.select(F.col("src").alias("y"), F.col("dst").alias("b")), "y").filter("a < b and b <> x")
    return path.join(edges.select(F.col("u").alias("a"), F.col("v").alias("b")), ["a", "b"], "left_semi").select("a", "x", "y", "b")


def closed_paths_in_ranges(edges: DataFrame, p: float, seed: int) -> DataFrame:
    """The same, walked by ranges of a: only the closed paths leave a range."""

    def run(batches):
        for r in ranges_of(batches):
            n, (own, at) = len(r.ids), np.unique(r.u, return_inverse=True)
            low, high = np.minimum(r.u, r.mid), np.maximum(r.u, r.mid)
            drawn, closing = pair_hashes(r.ids[low], r.ids[high], seed, "path") < cut(p), r.u < r.mid
            for rows, wedge, end in r.walk(np.arange(len(r.u)), CHUNK):
                keys, counts, place = paired((at[rows] - at[rows[0]])[wedge], end, n)
                some = np.flatnonzero((counts[place] > 1) & (r.u[rows][wedge] != end))
                some = some[np.argsort(place[some], kind="stable")]
                arc, pair = rows[wedge[some]], place[some]
                x, b = np.flatnonzero(drawn[arc]), np.flatnonzero(closing[arc])
                first = np.searchsorted(pair[x], pair[b], "left")
                many = np.searchsorted(pair[x], pair[b], "right") - first
                b = np.repeat(b, many)
                x = x[np.repeat(first - (np.cumsum(many) - many), many) + np.arange(len(b))]
                x, b = x[x != b], b[x != b]
                if len(b):
                    yield table({"a": r.ids[r.u[arc[b]]], "x": r.ids[r.mid[arc[x]]], "y": r.ids[end[some[b]]], "b": r.ids[r.mid[arc[b]]]})

    return in_ranges(settled(edges), run, "a bigint, x bigint, y bigint, b bigint", sample_edges(settled(edges), p, seed, "path"))


def heavy_in_ranges(edges: DataFrame, least: float) -> DataFrame:
    """u, v: the edges on so many four-cycles, counted by ranges of u."""

    def run(batches):
        for r in ranges_of(batches):
            at = np.unique(r.u, return_inverse=True)[1]
            for rows, wedge, end in r.walk(np.arange(len(r.u)), CHUNK):
                _, counts, place = paired((at[rows] - at[rows[0]])[wedge], end, len(r.ids))
                others = np.where(r.u[rows][wedge] != end, counts[place] - 1, 0)
                t = np.bincount(wedge, weights=others, minlength=len(rows))
                some = rows[(t >= least) & (r.u[rows] < r.mid[rows])]
                if len(some):
                    yield table({"u": r.ids[r.u[some]], "v": r.ids[r.mid[some]]})

    return in_ranges(settled(edges), run, "u bigint, v bigint")


def candidate_edges(paths: DataFrame) -> DataFrame:
    pairs = F.array(*(F.struct(F.least(i, j).alias("u"), F.greatest(i, j).alias("v")) for i, j in (("a", "x"), ("x", "y"), ("y", "b"), ("a", "b"))))
    return paths.select(F.explode(pairs).alias("e")).select("e.*").distinct()


def edge_neighbour_graph(candidates: DataFrame, edges: DataFrame, p: float, seed: int, thin: bool = True) -> DataFrame:
    """PAIRS of each candidate's graph: nodes are neighbours of its ends, edges the four-cycles on it.

    Sampled vertices that see both ends would bring both nodes at once; thinning lets a hash of vertex and candidate choose the first, the
    second, both or none, so that nodes survive independently.
    """
    a, q = arcs(edges), thinning(p)[0]
    near = a.select(F.col("src").alias("end"), F.col("dst").alias("x"))
    out = None
    for side in (1, 2):
        own = near.filter(vertex_hash("x", seed, f"nodes{side}") < cut(min(p, 0.55) if thin else p))
        for slot, (end, far) in enumerate((("u", "v"), ("v", "u"))):
            rows = candidates.join(own.withColumnRenamed("end", end), end).filter(F.col("x") != F.col(far))
            if thin:
                h = pair_hash("x", "u * 31 + v", seed, f"thin{side}")
                low, high = (0.0, 0.4) if slot == 0 else (0.4, 0.8)
                mine = ((h >= cut(low)) & (h < int(high * PRIME))) | ((h >= int(0.8 * PRIME)) & (h < int((0.8 + q) * PRIME)))
                rows = rows.filter(mine)
            hit = rows.join(near.select(F.col("end").alias(far), F.col("x").alias("y")), far).filter((F.col("y") != F.col(end)) & (F.col("x") != F.col("y")))
            hit = hit.join(edges.select(F.col("u").alias("eu"), F.col("v").alias("ev")), (F.least("x", "y") == F.col("eu")) & (F.greatest("x", "y") == F.col("ev")), "left_semi")
            part = hit.select(F.struct("u", "v").alias("grp"), F.lit(side).alias("side"), (F.col("x") * 2 + slot).alias("sampled"), (F.col("y") * 2 + 1 - slot).alias("other"), F.lit(1.0).alias("weight"))
            out = part if out is None else out.unionByName(part)
    return out.withColumn("r_sampled", pair_hash("sampled", "grp.u", seed, "arrival").cast("double")).withColumn("r_other", pair_hash("other", "grp.u", seed, "arrival").cast("double"))


def edge_heaviness(candidates: DataFrame, edges: DataFrame, *, tau: float, eta: float, p: float, seed: int, thin: bool = True) -> DataFrame:
    """u, v, t: estimated four-cycles on each candidate, all by one run of the subroutine."""
    rate = (thinning(p)[1] if thin and p < 1 else p)
    thin = thin and p < 1
    pairs = settled(edge_neighbour_graph(candidates, edges, p, seed, thin), "neighbour-graphs")
    limits = candidates.select(F.struct("u", "v").alias("grp"), F.lit(float(rate)).alias("rate"), F.lit(float(rate * (eta * tau**0.5) ** 0.5)).alias("threshold"))
    return bounded_weight(pairs, limits).select("grp.u", "grp.v", F.col("estimate").alias("t"))


def _told(tau: float, eta: float, p: float, seed: int, thin: bool):
    """candidate_edges with what edge_heaviness tells of them, and their four-cycles: u, v, about, t."""
    thin = thin and p < 1
    q, rate = thinning(p) if thin else (0.0, p)
    threshold, share = rate * (eta * tau**0.5) ** 0.5, cut(min(p, 0.55) if thin else p)

    def kept(x: np.ndarray, group: np.ndarray, side: int, slot: int) -> np.ndarray:
        if not thin:
            return np.ones(np.broadcast_shapes(x.shape, group.shape), bool)
        h, (low, high) = pair_hashes(x, group, seed, f"thin{side}"), ((0.0, 0.4), (0.4, 0.8))[slot]
        return ((h >= cut(low)) & (h < int(high * PRIME))) | ((h >= int(0.8 * PRIME)) & (h < int((0.8 + q) * PRIME)))

    def estimates(r, u: int, mids: np.ndarray, row: np.ndarray, end: np.ndarray, some: np.ndarray) -> np.ndarray:
        """Of the candidates (u, mids[some]): left nodes are neighbours of u, right ones those of the other end, wedges from u their edges."""
        ids, k, left = r.ids, len(some), len(mids)
        x, group = ids[mids], (ids[u] * 31 + ids[mids[some]])[:, None]
        first, many = r.first[mids[some]], r.first[mids[some] + 1] - r.first[mids[some]]
        far = r.far[np.repeat(first - (np.cumsum(many) - many), many) + np.arange(many.sum())]
        owner = np.repeat(np.arange(k), many)
        owner, far = owner[far != u], far[far != u]
        drawn = []
        for side in (1, 2):
            a, nodes = np.zeros((k, left), np.float32), np.flatnonzero(vertex_hashes(x, seed, f"nodes{side}") < share)
            a[:, nodes] = kept(x[nodes][None, :], group, side, 0)
            a[np.arange(k), some] = 0
            drawn.append(a)
        rank, total = pair_hashes(2 * x, np.full(left, ids[u]), seed, "arrival"), np.zeros(k)
        sent, own = [np.zeros((k, left), np.float32) for _ in range(2)], np.zeros((k, left), np.float32)
        columns, place = np.unique(far), np.full(len(ids), -1)
        width = max(1, CELLS // max(k, left))
        for i in range(0, len(columns), width):
            part = columns[i : i + width]
            place[:] = -1
            place[part] = np.arange(len(part))
            y = ids[part]
            here = place[end] >= 0
            a, b = row[here], place[end[here]]
            r_other = pair_hashes(2 * y + 1, np.full(len(y), ids[u]), seed, "arrival")[b]
            to_right = (r_other < rank[a]) | ((r_other == rank[a]) & (2 * y[b] + 1 < 2 * x[a]))
            right, back = np.zeros((left, len(part)), np.float32), np.zeros((left, len(part)), np.float32)
            right[a[to_right], b[to_right]] = 1
            back[a[~to_right], b[~to_right]] = 1
            inside = place[far] >= 0
            near = np.zeros((k, len(part)), bool)
            near[owner[inside], place[far[inside]]] = True
            into, mine = [], None
            for side in (1, 2):
                c, d = np.nonzero(near & (vertex_hashes(y, seed, f"nodes{side}") < share))
                ok = kept(y[d], group[c, 0], side, 1)
                mine = np.zeros((k, len(part)), np.float32)
                mine[c[ok], d[ok]] = 1
                sent[side - 1] += mine @ back.T
                into.append(drawn[side - 1] @ right)
            own += near.astype(np.float32) @ back.T
            total += np.where(near, np.where(into[0] >= threshold, into[1], mine * (right.sum(0) - right[some])), 0).sum(1, dtype=np.float64)
        for w in sent:
            w[np.arange(k), some] = 0
        return (total + np.where(sent[0] >= threshold, sent[1], drawn[1] * own).sum(1, dtype=np.float64)) / rate

    def run(batches):
        for r in ranges_of(batches):
            lists = np.repeat(np.arange(len(r.ids)), np.diff(r.first))
            low, high = np.minimum(lists, r.far), np.maximum(lists, r.far)
            drawn = pair_hashes(r.ids[low], r.ids[high], seed, "path") < cut(p)
            for u in np.unique(r.u[r.u < r.mid]):
                mids = r.mid[np.searchsorted(r.u, u, "left") : np.searchsorted(r.u, u, "right")]
                many = r.first[mids + 1] - r.first[mids]
                at = np.repeat(r.first[mids] - (np.cumsum(many) - many), many) + np.arange(many.sum())
                row = np.repeat(np.arange(len(mids)), many)
                row, at = row[r.far[at] != u], at[r.far[at] != u]
                end = r.far[at]
                t = np.bincount(row, weights=np.bincount(end, minlength=len(r.ids))[end] - 1, minlength=len(mids)).astype(np.int64)
                # On a closed path: one of four edges at most is not sampled.
                own = pair_hashes(r.ids[np.minimum(u, mids)], r.ids[np.maximum(u, mids)], seed, "path") < cut(p)
                n = own[row].astype(np.int64) + drawn[at]
                two, one = (np.bincount(end[n == i], minlength=len(r.ids))[end] for i in (2, 1))
                on_path = ((n == 2) & (two + one > 1)) | ((n == 1) & (two > 0))
                some = np.flatnonzero((np.bincount(row[on_path], minlength=len(mids)) > 0) & (mids > u))
                step = max(1, CELLS // (4 * len(mids)))
                for i in range(0, len(some), step):
                    few = some[i : i + step]
                    yield table({"u": np.full(len(few), r.ids[u]), "v": r.ids[mids[few]], "about": estimates(r, u, mids, row, end, few), "t": t[few]})

    return run


def told_in_ranges(edges: DataFrame, *, tau: float, eta: float, p: float, seed: int, thin: bool = True) -> DataFrame:
    """u, v, about, t: the candidates of closed_paths, their four-cycles by edge_heaviness, and their true ones, by ranges of u.

    No path or four-cycle is written: those of all candidates at a vertex are counted by products of tables.
    """
    return in_ranges(settled(edges), _told(tau, eta, p, seed, thin), "u bigint, v bigint, about double, t bigint")


def count_classes(paths: DataFrame, heavy: DataFrame) -> DataFrame:
    """none, closing: candidates without a heavy edge, and with only the closing edge heavy."""
    for i, (x, y) in enumerate((("a", "x"), ("x", "y"), ("y", "b"), ("a", "b"))):
        side = heavy.select(F.col("u").alias(f"u{i}"), F.col("v").alias(f"v{i}"), F.lit(1).alias(f"h{i}"))
        paths = paths.join(side, (F.least(x, y) == F.col(f"u{i}")) & (F.greatest(x, y) == F.col(f"v{i}")), "left")
    h = [F.coalesce(F.col(f"h{i}"), F.lit(0)) for i in range(4)]
    path_light = (h[0] + h[1] + h[2]) == 0
    return paths.agg(F.count(F.when(path_light & (h[3] == 0), 1)).alias("none"), F.count(F.when(path_light & (h[3] == 1), 1)).alias("closing"))


def four_cycles_three_pass(edges: DataFrame, *, tau: float, eps: float, n: int, eta: float = 2.0, tuning: Tuning | None = None, seed: int = 1, classifier: str = "sampled", thin: bool = True, heavy: DataFrame | None = None) -> DataFrame:
    """classifier: 'sampled' (the method), 'exact' or 'none'. heavy: the exact classifier's edges, if copies share them; paths are then walked by ranges."""
    p = three_pass_rate(tau, eps, n, tuning or Tuning.practical())
    edges = settled(edges)
    paths = settled((closed_paths if heavy is None else closed_paths_in_ranges)(edges, p, seed), "paths")
    if heavy is not None:
        pass
    elif classifier == "sampled":
        heavy = edge_heaviness(settled(candidate_edges(paths), "candidates"), edges, tau=tau, eta=eta, p=p, seed=seed, thin=thin).filter(F.col("t") >= eta * tau**0.5).select("u", "v")
    elif classifier == "exact":
        heavy = four_cycles_per_edge(edges).filter(F.col("t") >= eta * tau**0.5).select("u", "v")
    else:
        heavy = edges.filter("false").select("u", "v")
    row = count_classes(paths, heavy)
    return estimate_row([row], F.col("none") / (4 * p**3) + F.col("closing") / p**3, f"four_cycles_three_pass_{classifier}", 3)


def four_cycle_presence(edges: DataFrame, *, tau: float, c: float = 4.0, seed: int = 1, cap: bool = True) -> DataFrame:
    """found, kept, vertices: whether the graph induced by the ends of sampled edges has a four-cycle.

    With `cap`, so many induced edges that a four-cycle must exist count as found without a search; a yes is always right.
    """
    edges = settled(edges)
    ends = sample_edges(edges, detect_rate(tau, c), seed, "detect").select(F.explode(F.array("u", "v")).alias("id")).distinct()
    kept = settled(induced(edges, ends), "induced")
    row = kept.agg(F.count("*").alias("kept")).crossJoin(ends.agg(F.count("*").alias("vertices")))
    found = codegree(kept).agg(F.coalesce(F.max("x"), F.lit(0)).alias("most"))
    yes = F.col("most") > 1
    if cap:
        yes = yes | ((F.col("vertices") > 0) & (F.col("kept") >= 2 * F.pow(F.col("vertices").cast("double"), 1.5)))
    return row.crossJoin(found).select(yes.alias("found"), "kept", "vertices")


def witness(edges: DataFrame, *, tau: float, c: float = 4.0, seed: int = 1) -> DataFrame:
    """A four-cycle of the induced graph, the least one (a, b, c, d), or no row."""
    from .exact import four_cycle_rows

    ends = sample_edges(edges, detect_rate(tau, c), seed, "detect").select(F.explode(F.array("u", "v")).alias("id")).distinct()
    return four_cycle_rows(induced(edges, ends)).orderBy("a", "b", "c", "d").limit(1)
