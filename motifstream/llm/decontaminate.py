"""Benchmark passages in texts, at a small edit distance, by random-walk embedding and bit sampling.

Texts and items are compared in lower case, with runs of anything but letters and digits as one blank. An item of
n characters leaks if some part of the text is within `ratio` * n edits of it.

1. A part that close shares at least n - q + 1 - q * edits of the item's runs of q bytes, so
   only stretches with that many hits of one item can matter. q falls with the items' length, so that this is one run at
   least for every item (exact): first blocks are counted for a class of item lengths, then hits for each item.
2. An item is covered by segments of up to `SEGMENT` bytes, as are the stretches by windows of this size
   from each of their characters. Since the segments hold all of the item, one of them has no more than
   its share of the edits wherever these stand. Segments and windows walk randomly through their bytes: every
   step writes the current byte and moves on or stays by a hash of step and byte. Strings at a small edit distance fall into step and stay so, which turns edits into a few
   Hamming differences. Tables each sample `bits` steps; equal samples make a candidate. The number of
   tables follows from the target `recall`, and they are spread over several independent walks, since what
   fails is mostly a walk that falls out of step early. Equal strings always meet.
3. Candidates are verified by the exact edit distance to the best part of the stretch (bit-parallel).

Items come to the workers in blocks of at most `block` items. Null or empty text: no leak. Items with fewer than
10 bytes are no evidence and are passed over. Repeated rows are judged one by one, long texts whole. An empty table gives
no rows; without items nothing leaks.
"""

from __future__ import annotations

import math
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import byte_chunks, mixed, read_table, tidy

#: Bytes an item has at least, and bytes of a run at most.
LEAST, Q = 10, 8
#: Bytes of a segment at most, and tables that share a walk.
SEGMENT, SHARED = 64, 12
#: Windows that are embedded at once.
BATCH = 1 << 13


@cache
def _plain_bytes() -> np.ndarray:
    """ASCII letters and digits stay, as do bytes over 127; the rest is blank."""
    out = np.full(256, 32, np.uint8)
    for a, b in ((48, 58), (97, 123), (128, 256)):
        out[a:b] = np.arange(a, b)
    out[65:91] = np.arange(97, 123)
    return out


@cache
def _separators() -> np.ndarray:
    """Code points that are neither letters nor digits."""
    return np.array([not chr(i).isalnum() for i in range(0x110000)])


def _lettered(data: np.ndarray) -> np.ndarray:
    """All bytes of characters other than letters and digits become blanks."""
    out = _plain_bytes()[data]
    at = np.flatnonzero(data >= 0xC0)
    if len(at):
        first = data[at].astype(np.int32)
        size = 2 + (first >= 0xE0) + (first >= 0xF0)
        code = first & np.where(size == 2, 0x1F, np.where(size == 3, 0x0F, 0x07))
        for j in range(1, 4):
            code = np.where(size > j, code << 6 | data[np.minimum(at + j, len(data) - 1)] & 0x3F, code)
        gone = _separators()[code]
        at, size = at[gone], size[gone]
        for j in range(4):
            out[at[size > j] + j] = 32
    return out


def _plain(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Compared form of all rows; every row ends with a blank, runs of blanks are one."""
    padded = np.full(len(data) + len(offsets) - 1, 32, np.uint8)
    ends = offsets[1:] + np.arange(len(offsets) - 1)
    mask = np.ones(len(padded), bool)
    mask[ends] = False
    padded[mask] = _lettered(data)
    keep = np.ones(len(padded), bool)
    keep[1:] = (padded[1:] != 32) | (padded[:-1] != 32)
    keep[ends] = True
    kept = np.concatenate([[0], np.cumsum(keep)])
    return padded[keep], kept[np.concatenate([[0], ends + 1])]


def _runs_of(data: np.ndarray, q: int) -> np.ndarray:
    """Hash of the q bytes (8 at most) from each place; different runs have different ones."""
    n = len(data) - q + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    value = np.zeros(n, np.uint64)
    for j in range(q):
        value |= data[j : j + n].astype(np.uint64) << np.uint64(8 * j)
    return mixed(value)


def _shared(n: int, edits: int, q: int) -> int:
    """Runs of q bytes that an item of n bytes shares at least with a part so many edits away."""
    return n - q + 1 - q * edits


def _run_length(items: list[tuple[int, bytes]], ratio: float) -> int:
    """The longest runs of which a tenth as many as bytes, and one at least, must be shared by every item."""
    sizes = {len(b) for _, b in items}
    return next((q for q in range(Q, 1, -1) if all(_shared(n, int(ratio * n), q) >= max(1, n // 10) for n in sizes)), 1)


def _stretches(hit: np.ndarray, need: int, span: int) -> np.ndarray:
    """Places of the hits, without those in blocks of 64 places around which no `span` places can hold `need` hits."""
    padded = np.zeros(-(-len(hit) // 64) * 64, bool)
    padded[: len(hit)] = hit
    counts = np.bitwise_count(np.packbits(padded).view(np.uint64)).astype(np.int64)
    blocks, wide = len(counts), span // 64 + 2
    sums, ahead, at = np.concatenate([[0], np.cumsum(counts)]), np.zeros(blocks + 1, np.int64), np.arange(blocks)
    np.cumsum(sums[np.minimum(at + wide, blocks)] - sums[at] >= need, out=ahead[1:])
    near = np.flatnonzero((ahead[1:] > ahead[np.maximum(at + 1 - wide, 0)]) & (counts > 0))
    block, place = np.nonzero(padded.reshape(-1, 64)[near])
    return near[block] * 64 + place


def _walks(data: np.ndarray, starts: np.ndarray, size: int, plans: list[tuple]) -> np.ndarray:
    """Table keys of the embedded windows of `size` bytes: a row for each window."""
    # A row of bytes for each window, closed by zeros.
    texts = np.zeros((len(starts), size + 1), np.uint8)
    padded = np.concatenate([data, np.zeros(size, np.uint8)])
    texts[:, :size] = np.lib.stride_tricks.sliding_window_view(padded, size)[starts]
    texts, begins = texts.ravel(), (np.arange(len(starts)) * (size + 1)).astype(np.int32)
    ends, out = begins + np.int32(size), []
    for moves, owners, weights, tables in plans:
        at, keys = begins.copy(), np.zeros((tables, len(starts)), np.uint64)
        for step in range(len(moves)):
            c = texts.take(at)
            wide = c.astype(np.uint64) + np.uint64(1) if owners[step] else None
            for table, weight in zip(owners[step], weights[step], strict=True):
                keys[table] += wide * weight
            np.minimum(at + moves[step].take(c), ends, out=at)
        out.append(keys)
    return np.concatenate(out).T


def _plans(size: int, tables: int, bits: int) -> list[tuple]:
    """Moves, and for each step the tables that sample it with their weights; one for each walk."""
    out = []
    for walk in range(-(-tables // SHARED)):
        rng = np.random.Generator(np.random.PCG64(1_000 * walk + size))
        steps, here = 2 * size, min(SHARED, tables - walk * SHARED)
        owners: list[list[int]] = [[] for _ in range(steps)]
        weights: list[list[np.uint64]] = [[] for _ in range(steps)]
        for table in range(here):
            for step in rng.choice(steps, min(bits, steps), replace=False):
                owners[step].append(table)
                weights[step].append(np.uint64(int(rng.integers(1, 1 << 62)) * 2 + 1))
        out.append((rng.integers(0, 2, (steps, 256)).astype(np.int32), owners, weights, here))
    return out


def best_distance(item: bytes, text: bytes, most: int) -> tuple[int, int] | None:
    """Least edit distance between the item and any part of the text, and where that part ends; None over `most`."""
    n = len(item)
    if not n:
        return 0, 0
    full, top = (1 << n) - 1, 1 << (n - 1)
    masks: dict[int, int] = {}
    for i, c in enumerate(item):
        masks[c] = masks.get(c, 0) | 1 << i
    plus, minus, score = full, 0, n
    best, where = n, 0
    for j, c in enumerate(text):
        eq = masks.get(c, 0)
        x = (((eq & plus) + plus) ^ plus) | eq | minus
        up, down = minus | ~(x | plus) & full, plus & x
        if up & top:
            score += 1
        elif down & top:
            score -= 1
        up, down = up << 1 & full, down << 1 & full
        plus, minus = down | ~((eq | minus) | up) & full, up & (eq | minus)
        if score < best:
            best, where = score, j + 1
    return (best, where) if best <= most else None


def tables_for(recall: float, ratio: float, bits: int) -> int:
    """Tables that reach the recall, if embedded strings agree in 1 - 4 * ratio of their steps (as measured over walks)."""
    agree = max(0.35, 1 - 4 * ratio) ** bits
    return max(1, math.ceil(math.log(1 - recall) / math.log(1 - agree))) if agree < 1 else 1


def _segments(body: bytes, size: int) -> list[int]:
    """Places from which segments of a size cover the item; all at characters other than blanks, so up to four bytes at its end may be left."""
    last = len(body) - size
    while body[last] == 32 or body[last] & 0xC0 == 0x80:
        last -= 1
    out, at = [0], 0
    while at < last:
        at = min(at + size, last)
        while body[at] == 32 or body[at] & 0xC0 == 0x80:
            at -= 1
        out.append(at)
    return out


class _Class:
    """Items of similar length."""

    def __init__(self, items: list[tuple[int, bytes]], ratio: float, tables: int, bits: int):
        self.items = items
        self.least, self.most = len(items[0][1]), len(items[-1][1])
        self.span, self.q = self.most + int(ratio * self.most) + 1, _run_length(items, ratio)
        self.lengths = np.array([len(b) for _, b in items])
        self.edits = (ratio * self.lengths).astype(np.int64)
        self.needs = _shared(self.lengths, self.edits, self.q)
        # Which items have a run: entries owners[first[i] : first[i + 1]] for runs[i].
        self.own = own = [np.unique(_runs_of(np.frombuffer(b, np.uint8), self.q)) for _, b in items]
        runs, owners = np.concatenate(own), np.repeat(np.arange(len(own)), [len(x) for x in own])
        order = np.argsort(runs, kind="stable")
        self.runs, counts = np.unique(runs, return_counts=True)
        self.owners, self.first = owners[order], np.concatenate([[0], np.cumsum(counts)])
        self.size = min(SEGMENT, self.least)
        self.plans = _plans(self.size, tables, bits)
        data = np.frombuffer(b"".join(b for _, b in items), np.uint8)
        begins = np.cumsum([0] + [len(b) for _, b in items])
        #: Segments as (item, place of the segment in it).
        self.segments = [(k, at) for k, (_, b) in enumerate(items) for at in _segments(b, self.size)]
        keys = _walks(data, np.array([begins[k] + at for k, at in self.segments]), self.size, self.plans)
        order = np.argsort(keys, axis=0, kind="stable")
        self.order, self.keys = order, np.take_along_axis(keys, order, axis=0)

    def windows(self, runs: np.ndarray, hit: np.ndarray, firsts: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Places from which the segments of some item may start, if hits of runs are where `hit` says or fewer."""
        at = _stretches(hit, int(self.needs.min()), self.span)
        place = np.minimum(np.searchsorted(self.runs, runs[at]), len(self.runs) - 1)
        real = self.runs[place] == runs[at]
        at, place = at[real], place[real]
        row = np.searchsorted(offsets, at, "right") - 1
        inside = at + self.q <= offsets[row + 1]
        at, place, row = at[inside], place[inside], row[inside]
        many = self.first[place + 1] - self.first[place]
        item = self.owners[np.repeat(self.first[place] - np.cumsum(many) + many, many) + np.arange(many.sum())]
        at, row = np.repeat(at, many), np.repeat(row, many)
        order = np.argsort(item, kind="stable")
        item, at, row = item[order], at[order], row[order]
        # So many hits of one item as it needs, near enough to each other for one part.
        ahead = np.arange(len(at)) + self.needs[item] - 1
        last = np.minimum(ahead, max(0, len(at) - 1))
        wide = self.lengths[item] + self.edits[item]
        good = (ahead < len(at)) & (item[last] == item) & (row[last] == row) & (at[last] - at + self.q <= wide)
        lo = np.maximum(offsets[row], at[last] + self.q - wide - self.edits[item])[good]
        hi = np.minimum(offsets[row + 1], at + wide - self.size + 1)[good]
        change = np.zeros(len(firsts) + 1, np.int32)
        np.add.at(change, lo, 1)
        np.add.at(change, hi, -1)
        return np.flatnonzero((np.cumsum(change[:-1]) > 0) & firsts) if len(lo) else np.zeros(0, np.int64)

    def candidates(self, data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Windows and segments that meet in some table."""
        out, keys = [], _walks(data, starts, self.size, self.plans)
        for table in range(keys.shape[1]):
            column, mine = self.keys[:, table], keys[:, table]
            lo = np.minimum(np.searchsorted(column, mine), len(column) - 1)
            w = np.flatnonzero(column[lo] == mine)
            lo, many = lo[w], np.searchsorted(column, mine[w], "right") - lo[w]
            segment = self.order[np.repeat(lo - np.cumsum(many) + many, many) + np.arange(many.sum()), table]
            out.append(np.repeat(w, many) * len(column) + segment)
        return np.divmod(np.unique(np.concatenate(out)), len(self.segments))


def _merged(c: _Class, windows: np.ndarray, segments: np.ndarray, starts: np.ndarray, owner: np.ndarray) -> list[tuple[int, int, int, int]]:
    """(row, item, first, last): where the item would start in a row by its segments' windows, at less than its size from each other."""
    if not len(windows):
        return []
    item, place = np.array(c.segments)[segments].T
    row, at = owner[windows], starts[windows] - place
    order = np.lexsort((at, row, item))
    item, row, at = item[order], row[order], at[order]
    first = np.flatnonzero(np.concatenate([[True], (item[1:] != item[:-1]) | (row[1:] != row[:-1]) | (at[1:] - at[:-1] >= c.lengths[item[1:]])]))
    last = np.append(first[1:], len(at)) - 1
    return list(zip(row[first].tolist(), item[first].tolist(), at[first].tolist(), at[last].tolist(), strict=True))


def _classes(items: list[tuple[int, bytes]], ratio: float, tables: int, bits: int) -> list[_Class]:
    out, part = [], []
    for item in sorted(items, key=lambda x: (len(x[1]), x[0])):
        if part and len(item[1]) > 1.25 * len(part[0][1]):
            out.append(_Class(part, ratio, tables, bits))
            part = []
        part.append(item)
    return out + ([_Class(part, ratio, tables, bits)] if part else [])


def _leaks(items: list[tuple[int, bytes]], ratio: float, tables: int, bits: int, text_at: int):
    """Adds (item_id, distance) pairs to the last column; the text is a field of the first one."""

    def run(batches):
        classes = _classes(items, ratio, tables, bits)
        seen = [np.zeros(1 << max(20, (16 * len(c.runs)).bit_length()), bool) for c in classes]
        for c, slots in zip(classes, seen, strict=True):
            slots[(c.runs & np.uint64(len(slots) - 1)).astype(np.int64)] = True

        def search(data, offsets, found):
            firsts = (data != 32) & (data & 0xC0 != 0x80)
            runs = {q: _runs_of(data, q) for q in {c.q for c in classes}}
            for c, slots in zip(classes, seen, strict=True):
                if not len(runs[c.q]):
                    continue
                hit = slots[(runs[c.q] & np.uint64(len(slots) - 1)).view(np.int64)]
                starts = c.windows(runs[c.q], hit, firsts, offsets)
                owner = np.searchsorted(offsets, starts, "right") - 1
                for i in range(0, len(starts), BATCH):
                    some = starts[i : i + BATCH]
                    for row, k, first, last in _merged(c, *c.candidates(data, some), some, owner[i : i + BATCH]):
                        item, body = c.items[k]
                        if item in found[row]:
                            continue
                        most = int(ratio * len(body))
                        lo = max(int(offsets[row]), first - 2 * most)
                        hi = min(int(offsets[row + 1]), last + len(body) + 2 * most + 1)
                        # The part has to share enough runs with this very item.
                        here, own = runs[c.q][lo : max(lo, hi - c.q + 1)], c.own[k]
                        place = np.minimum(np.searchsorted(own, here), len(own) - 1)
                        if np.count_nonzero(own[place] == here) < c.needs[k]:
                            continue
                        if near := best_distance(body, data[lo:hi].tobytes(), most):
                            found[row][item] = near[0]

        for batch in batches:
            earlier = batch.column(batch.num_columns - 1).to_pylist()
            out = []
            for i, j, data, offsets in byte_chunks(pc.utf8_lower(batch.column(0).field(text_at).cast(pa.string()))):
                found = [{x["item_id"]: x["distance"] for x in earlier[k]} for k in range(i, j)]
                data, offsets = _plain(data, offsets)
                if classes and len(data):
                    search(data, offsets, found)
                out += [[{"item_id": k, "distance": d} for k, d in sorted(f.items())] for f in found]
            kind = pa.list_(pa.struct([("item_id", pa.int64()), ("distance", pa.int64())]))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(out, kind)], batch.schema.names)

    return run


_LEAKS = "array<struct<item_id:bigint,distance:bigint>>"


def _searched(docs: DataFrame, benchmark: DataFrame, *, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", ratio: float = 0.1, recall: float = 0.95, bits: int = 6, block: int = 20_000) -> DataFrame:
    """row (all columns of docs) and leaks."""
    items = benchmark.select(F.col(f"`{item_col}`").cast("string").try_cast("bigint").alias("item_id"), F.col(f"`{item_text_col}`").cast("string").alias("text")).filter("text is not null").distinct()
    blocks = max(1, -(-items.count() // block))
    out = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), F.expr(f"cast(array() as {_LEAKS})").alias("leaks"))
    for b in range(blocks):
        part = []
        for r in items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b).collect():
            raw = np.frombuffer(pc.utf8_lower(r["text"]).as_py().encode(), np.uint8)
            body = _plain(raw, np.array([0, len(raw)]))[0].tobytes().strip(b" ")
            if len(body) >= LEAST:
                part.append((-1 if r["item_id"] is None else r["item_id"], body))
        out = out.mapInArrow(tidy(_leaks(part, ratio, tables_for(recall, ratio, bits), bits, docs.columns.index(text_col))), out.schema)
    return out


def find_leaks(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The rows of docs with a column `leaks`: an array of (item_id, distance), -1 for items whose id is no number. A column of docs of this name comes back as leaks_given. ratio: below 1."""
    out = _searched(docs, benchmark, **options)
    return out.select(*(F.col(f"row.`{c}`").alias("leaks_given" if c == "leaks" else c) for c in docs.columns), "leaks")


def drop_leaking(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The rows of docs without a leak, with their columns."""
    return _searched(docs, benchmark, **options).filter(F.size("leaks") == 0).select("row.*")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    found = find_leaks(docs, read_table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", (F.size("leaks") > 0).alias("leaked"), F.transform("leaks", lambda x: x["item_id"]).alias("item_ids"), F.transform("leaks", lambda x: x["distance"]).alias("distances"))
