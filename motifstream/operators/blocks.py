"""Common neighbours counted block by block: wedges are formed and summed in a task's memory and never shuffled.

Vertices are dealt to blocks by hash, and each block's arcs are packed once. A cell of two blocks gets the arcs of both, which hold every wedge
with an end in either, whatever the graph looks like: no list travels by itself, and cells run by turns, so that few of them are in shuffle
files at once. At most about `CHUNK` wedges are in memory at a time; where many vertices meet, a cell multiplies tables of 0 and 1 instead.
"""

from __future__ import annotations

import gc

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import settled

#: Wedges that are counted at once, and arcs of a range of walks.py.
CHUNK, ARCS = 1 << 21, 1 << 20
#: Arcs of a block, of a packed piece, and such as are sent to cells in one turn at any rate; numbers in a table of 0 and 1, and most of its rows.
BLOCK, PIECE, SENT, TABLE, WIDE = 1 << 22, 1 << 18, 1 << 24, 1 << 23, 1 << 11
#: Products of two numbers in a table that take as long as one wedge does in a list.
PRODUCTS = 200


def range_of(column: str, bounds: list[int]) -> str:
    """The number of bounds at or below a column, by halving."""

    def tree(lo: int, hi: int) -> str:
        if lo == hi:
            return str(lo)
        at = (lo + hi) // 2
        return f"if({column} < {bounds[at]}L, {tree(lo, at)}, {tree(at + 1, hi)})"

    return tree(0, len(bounds))


def bounds_of(both: DataFrame, n: int) -> list[int]:
    """Least vertices, but for the first, of at most n ranges with about as many arcs each."""
    return sorted({int(x) for x in both.approxQuantile("src", [(i + 1) / n for i in range(n - 1)], 0.1 / n)}) if n > 1 else []


def _packed(batches):
    """The arcs of each block in pieces: ends, middles, and whether the end outranks the middle; sorted by middle, then by end."""
    held: dict[int, list] = {}
    size: dict[int, int] = {}

    def short(x: np.ndarray) -> np.ndarray:
        return x.astype(np.int32) if np.abs(x).max() < 1 << 31 else x

    def piece(b: int) -> pa.RecordBatch:
        end, mid, high = (np.concatenate(x) for x in zip(*held.pop(b), strict=True))
        size.pop(b)
        order = np.lexsort((end, mid))
        columns = short(end[order]), short(np.diff(mid[order], prepend=0)), high[order]
        return pa.RecordBatch.from_arrays([pa.array([b], pa.int32()), *(pa.array([x.tobytes()], pa.binary()) for x in columns)], ["block", "ends", "mids", "high"])

    for batch in batches:
        block, end, mid, high = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
        for b in np.unique(block):
            here = block == b
            held.setdefault(int(b), []).append((end[here], mid[here], high[here].astype(np.uint8)))
            size[int(b)] = size.get(int(b), 0) + int(here.sum())
            if size[int(b)] >= PIECE:
                yield piece(int(b))
    for b in list(held):
        yield piece(b)


def _joined(rows: list[tuple[bytes, bytes, bytes]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    wide = [[np.frombuffer(x, np.int32 if len(x) == 4 * len(r[2]) else np.int64).astype(np.int64) for x in r[:2]] for r in rows]
    return np.concatenate([x for x, _ in wide]), np.concatenate([np.cumsum(x) for _, x in wide]), np.concatenate([np.frombuffer(r[2], np.uint8) for r in rows])


def _counted(top: bool, rows: bool):
    """(p, q, x), or (x, pairs) of each task; a cell's rows are those of its two blocks."""

    def product(left, right, same: bool):
        """Yields ids of pairs, one of each side, and their common neighbours; with `top`, those below one of both at least."""
        p, pm, ph = left
        q, qm, qh = right
        mids = np.intersect1d(pm, qm)
        if not len(mids):
            return
        at = np.minimum(np.searchsorted(mids, pm), len(mids) - 1)
        some = mids[at] == pm
        p, pm, ph = p[some], at[some], ph[some]
        at = np.minimum(np.searchsorted(mids, qm), len(mids) - 1)
        some = mids[at] == qm
        q, qm, qh = q[some], at[some], qh[some]
        ps, p = np.unique(p, return_inverse=True)
        qs, q = np.unique(q, return_inverse=True)
        order = np.lexsort((q, 1 - qh, qm))  # those that outrank the middle come first
        q, qm, qh = q[order], qm[order], qh[order]
        first = np.searchsorted(qm, np.arange(len(mids) + 1))
        order = np.lexsort((pm, p))
        p, pm, ph = p[order], pm[order], ph[order]
        many = (first[1:] - first[:-1])[pm]
        if top:
            above = np.bincount(qm[qh > 0], minlength=len(mids))
            many = np.where(ph > 0, many, above[pm])
        ends = np.concatenate([[0], np.cumsum(many)])
        if len(ps) * len(qs) * len(mids) <= PRODUCTS * int(ends[-1]):
            yield from tables(ps, qs, len(mids), (p, pm, ph), (q, qm, qh), same)
            return
        cut = np.flatnonzero(np.concatenate([[True], p[1:] != p[:-1], [True]]))
        i = 0
        while i < len(cut) - 1:
            j = max(i + 1, int(np.searchsorted(ends[cut], ends[cut[i]] + CHUNK, "right")) - 1)
            a, b = cut[i], cut[j]
            total = int(ends[b] - ends[a])
            if total:
                place = np.repeat(first[pm[a:b]] - (ends[a:b] - ends[a]), many[a:b]) + np.arange(total)
                pair = np.repeat((p[a:b] - p[a]).astype(np.int64) * len(qs), many[a:b]) + q[place]
                if (j - i) * len(qs) <= 4 * total:
                    counts = np.bincount(pair)
                    pair = np.flatnonzero(counts)
                    counts = counts[pair]
                else:
                    pair.sort()
                    new = np.flatnonzero(np.concatenate([[True], pair[1:] != pair[:-1]]))
                    counts, pair = np.diff(np.append(new, total)), pair[new]
                who, other = np.divmod(pair, len(qs))
                yield from told(ps[who + p[a]], qs[other], counts, same)
            i = j

    def tables(ps, qs, n: int, left, right, same: bool):
        wide = max(1, min(WIDE, TABLE // n))

        def some(side, i: int, only: int | None) -> np.ndarray:
            end, mid, high = side
            a, b = np.searchsorted(end, [i, i + wide])
            here = slice(a, b) if only is None else np.flatnonzero(high[a:b] == only) + a
            out = np.zeros((wide, n), np.float32)
            out[end[here] - i, mid[here]] = 1
            return out

        order = np.argsort(right[0], kind="stable")
        right = tuple(x[order] for x in right)
        for i in range(0, len(ps), wide):
            a, low = some(left, i, None), some(left, i, 0) if top else None
            for j in range(0, len(qs), wide):
                x = a @ some(right, j, None).T
                if top:
                    x -= low @ some(right, j, 0).T
                who, other = np.nonzero(x)
                yield from told(ps[who + i], qs[other + j], x[who, other].astype(np.int64), same)

    def told(p, q, x, same: bool):
        """Each pair once."""
        if same:
            once = p < q
            p, q, x = p[once], q[once], x[once]
        if len(x):
            yield p, q, x

    def run(batches):
        held: dict[int, tuple[list, list]] = {}
        for batch in batches:
            cell, side, *columns = (c.to_pylist() for c in batch.columns)
            for c, s, *row in zip(cell, side, *columns, strict=True):
                held.setdefault(c, ([], []))[s].append(row)
        sums = np.zeros(1, np.int64)
        for c in list(held):
            one, two = held.pop(c)
            left = _joined(one)
            same = not two
            for p, q, x in product(left, left if same else _joined(two), same):
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(p, q)), pa.array(np.maximum(p, q)), pa.array(x.astype(np.int64))], ["p", "q", "x"])
                    continue
                more = np.bincount(x)
                if len(more) > len(sums):
                    sums = np.concatenate([sums, np.zeros(len(more) - len(sums), np.int64)])
                sums[: len(more)] += more
        if not rows:
            x = np.flatnonzero(sums)
            yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(sums[x])], ["x", "pairs"])

    return run


def _blocked(edges: DataFrame, top: bool, rows: bool) -> DataFrame:
    from .exact import _ranked
    from .streams import arcs

    spark, m = edges.sparkSession, edges.count()
    cores = spark.sparkContext.defaultParallelism
    n = max(-(-2 * m // BLOCK), int((6 * cores) ** 0.5) + 1)
    deal = F.pmod(F.xxhash64("end", F.lit("block")), F.lit(n)).cast("int").alias("block")
    if top:
        both = F.array(F.struct(F.col("hi").alias("end"), F.col("lo").alias("mid"), F.lit(1).alias("high")), F.struct(F.col("lo").alias("end"), F.col("hi").alias("mid"), F.lit(0).alias("high")))
        sent = _ranked(edges).select(F.explode(both).alias("x")).select("x.*")
    else:
        sent = arcs(edges).select(F.col("src").alias("end"), F.col("dst").alias("mid"), F.lit(1).alias("high"))
    pieces = settled(sent.select(deal, "end", "mid", "high").mapInArrow(_packed, "block int, ends binary, mids binary, high binary"), "blocks")
    schema = "p bigint, q bigint, x bigint" if rows else "x bigint, pairs bigint"
    turns = 1 + 2 * m * n // max(SENT, 4 * m)  # about two copies of the graph at once
    # Cell {i, j}, i <= j, is j * (j + 1) / 2 + i; block b is its side 0 or, in cells with a smaller one, its side 1.
    cells = F.expr(f"transform(sequence(0, {n - 1}), o -> struct(int(greatest(block, o) * (greatest(block, o) + 1) div 2 + least(block, o)) as cell, int(o < block) as side))")
    out = None
    for turn in range(turns):
        few = pieces.select(F.explode(F.filter(cells, lambda c: c["cell"] % turns == turn)).alias("c"), "ends", "mids", "high").select("c.*", "ends", "mids", "high")  # noqa: B023
        part = few.repartitionById(-(-n * (n + 1) // 2 // turns), F.expr(f"cell div {turns}").cast("int")).mapInArrow(_counted(top, rows), schema)
        if turns > 1:
            part = settled(part if rows else part.groupBy("x").agg(F.sum("pairs").alias("pairs")), "counts")
            gc.collect()
            spark._jvm.System.gc()  # lets Spark's cleaner remove this turn's shuffle files
        out = part if out is None else out.unionByName(part)
    return out


def codegree_rows(edges: DataFrame) -> DataFrame:
    """p < q, x: common neighbours, where there are any."""
    return _blocked(edges, False, True)


def codegree_counts(edges: DataFrame) -> DataFrame:
    """x, pairs: how many pairs have so many common neighbours; written, and counted once for a settled table."""
    known = getattr(edges, "_codegrees", None)
    if known is None:
        known = settled(_blocked(edges, False, False).groupBy("x").agg(F.sum("pairs").alias("pairs")), "codegrees")
        if getattr(edges, "_settled", False):
            edges._codegrees = known
    return known


def top_counts(edges: DataFrame) -> DataFrame:
    """x, pairs: how many groups of exact.top_wedges with the same top and end have so many wedges."""
    return _blocked(edges, True, False).groupBy("x").agg(F.sum("pairs").alias("pairs"))
