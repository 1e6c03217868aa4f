"""Wedges walked in a task's memory, by ranges of the vertex at which they start; neighbour lists travel, wedges don't.

A range gets the lists of its own vertices and, once each, the lists of the vertices next to them, which holds every wedge from the range.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import blocks
from .streams import arcs


@dataclass
class Range:
    """Labels instead of ids: the wedge from u over mid ends in the list of mid. Arcs (u, mid) are sorted by u, then by mid."""

    ids: np.ndarray
    u: np.ndarray
    mid: np.ndarray
    first: np.ndarray  # where a label's list begins in `far`, and where the last one ends
    far: np.ndarray

    def many(self) -> np.ndarray:
        """Wedges over each arc."""
        return self.first[self.mid + 1] - self.first[self.mid]

    def walk(self, rows: np.ndarray, chunk: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """For whole vertices at a time, about `chunk` wedges of the arcs `rows`: the arcs, each wedge's place among them, and its end."""
        u, start, many = self.u[rows], self.first[self.mid[rows]], self.many()[rows]
        ends = np.concatenate([[0], np.cumsum(many)])
        cut = np.flatnonzero(np.concatenate([[True], u[1:] != u[:-1], [True]])) if len(u) else np.zeros(1, np.int64)
        i = 0
        while i < len(cut) - 1:
            j = max(i + 1, int(np.searchsorted(ends[cut], ends[cut[i]] + chunk, "right")) - 1)
            a, b = cut[i], cut[j]
            at = np.repeat(np.arange(b - a), many[a:b])
            yield rows[a:b], at, self.far[np.repeat(start[a:b] - (ends[a:b] - ends[a]), many[a:b]) + np.arange(len(at))]
            i = j


def paired(who: np.ndarray, end: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs of a small number and a label below n: their keys who * n + end, how often each occurs, and each row's place among them."""
    key = who * n + end
    cells = (int(who.max()) + 1) * n if len(who) else 0
    if cells > 4 * len(key):
        return tuple(np.unique(key, return_counts=True, return_inverse=True)[i] for i in (0, 2, 1))
    counts = np.bincount(key, minlength=cells)
    keys = np.flatnonzero(counts)
    place = np.zeros(cells, np.int32)
    place[keys] = np.arange(len(keys))
    return keys, counts[keys], place[key]


def ranges_of(batches, order: Callable[[np.ndarray], np.ndarray] | None = None) -> Iterator[Range]:
    """The ranges of a partition; order: gives the places of ids in the order that labels are to have, else that of ids."""
    held: list[list] = [[] for _ in range(5)]
    for batch in batches:
        lists = batch.column(3)
        for column, values in zip(held, (batch.column(0), batch.column(1), batch.column(2)), strict=False):
            column.append(values.to_numpy(zero_copy_only=False))
        held[3].append(np.diff(lists.offsets.to_numpy()))
        held[4].append(lists.flatten().to_numpy(zero_copy_only=False))
    if not held[0]:
        return
    block, own, src, many, values = (np.concatenate(x) for x in held)
    del held
    for b in np.unique(block):
        here = block == b
        x, y, mine = np.repeat(src[here], many[here]), values[np.repeat(here, many)], np.repeat(own[here], many[here])
        ids = np.unique(np.concatenate([x, y]))
        x, y = np.searchsorted(ids, x), np.searchsorted(ids, y)
        if order:
            seat = order(ids)
            label = np.empty(len(ids), np.int64)
            label[seat] = np.arange(len(ids))
            ids, x, y = ids[seat], label[x], label[y]
        near = np.sort(x[mine] * len(ids) + y[mine])
        far = np.sort(x[~mine] * len(ids) + y[~mine])
        u, mid = np.divmod(near, len(ids))
        yield Range(ids, u, mid, np.searchsorted(far, np.arange(len(ids) + 1) * len(ids)), far % len(ids))


def in_ranges(edges: DataFrame, step, schema: str, second: DataFrame | None = None) -> DataFrame:
    """`step` (batches to batches, by ranges_of) over ranges of vertices with about as many arcs each; second: the edges that a wedge may end with, if not all."""
    spark, m = edges.sparkSession, edges.count()
    near = arcs(edges)
    n = max(3 * spark.sparkContext.defaultParallelism, -(-2 * m // blocks.ARCS))
    bounds = blocks.bounds_of(near, n) if m else []
    near = near.withColumn("block", F.expr(blocks.range_of("src", bounds)))
    # A long list comes in pieces, one for each range of its members.
    far = arcs(edges if second is None else second).groupBy(F.col("src").alias("mid"), F.expr(blocks.range_of("dst", bounds)).alias("piece")).agg(F.collect_list("dst").alias("list"))
    far = near.select("block", F.col("dst").alias("mid")).distinct().join(far, "mid").select("block", F.lit(False).alias("own"), F.col("mid").alias("src"), "list")
    near = near.groupBy("block", "src").agg(F.collect_list("dst").alias("list")).select("block", F.lit(True).alias("own"), "src", "list")
    return near.unionByName(far).repartitionById(len(bounds) + 1, F.col("block").cast("int")).mapInArrow(step, schema)


def table(columns: dict) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x) for x in columns.values()], list(columns))
