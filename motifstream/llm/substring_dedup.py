"""Removal of word passages that stand elsewhere too, found with one FM-index per shard.

Shards are made by content: every window of `window` words belongs to the shard of its smallest
hash of `seed` words (its minimiser), so equal windows meet in one shard wherever they come from,
and a document streams only through the shards of its own windows. Consecutive windows with the same
minimiser travel as one segment, as text. A shard indexes its distinct segments and streams
them through the index: backward search gives the matching statistics, and each window whose interval
in suffix order is wider than one, or whose segment stands in several places, is repeated.

Only windows whose minimiser stands in at least two places travel at all. Rows with the same words are
one content: with enough words, all of them are removed. A minimiser with very many segments
is split by the hash of whole windows.

Null or empty text, or fewer than `window` words: nothing is removed. Rows that repeat count as
documents of their own, thus remove each other. Extra columns are ignored. An empty table gives no rows.
Seeds, words and segments are told apart by 64-bit hashes, contents by 128 bits and their number of words.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, bit_filter, byte_chunks, chained, in_filter, mixed, parallelism, read_table, rows_in, signed, tidy, window_hashes, window_starts, word_hashes, word_spans
from .fm_index import FmIndex

#: Bytes of text handled at a time.
_CHUNK = 1 << 19
_CONTENT = "n_words bigint, sig1 bigint, sig2 bigint"


def _sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """Least value of each run of `width` values."""
    n, have = len(x) - width + 1, 1
    while have * 2 <= width:
        x, have = np.minimum(x[:-have], x[have:]), have * 2
    rest = width - have
    return np.minimum(x[:n], x[rest : rest + n])


def _signatures(hashes, rows, n):
    """128 bits for each row, of its words in their order."""
    counts = np.bincount(rows, minlength=n)
    first = np.cumsum(counts) - counts
    place = (np.arange(len(rows)) - np.repeat(first, counts)).astype(np.uint64)
    some, out = counts > 0, []
    for salt in (np.uint64(0x1234567), np.uint64(0x89ABCDEF0123)):
        sig = np.zeros(n, np.uint64)
        if len(rows):
            sig[some] = np.add.reduceat(mixed((hashes ^ salt) + place * np.uint64(0xD6E8FEB86659FD93)), first[some])
        out.append(sig)
    return counts, first, out[0], out[1]


def _runs(hashes, rows, window, seed):
    """Maximal runs of consecutive windows of a row with one minimiser: first window, count, minimiser."""
    at = window_starts(rows, window)
    if not len(at):
        return at, at, np.zeros(0, np.uint64)
    least = _sliding_least(window_hashes(hashes, seed), window - seed + 1)[at]
    new = np.ones(len(at), bool)
    new[1:] = (at[1:] != at[:-1] + 1) | (least[1:] != least[:-1]) | (rows[at[1:]] != rows[at[:-1]])
    heads = np.flatnonzero(new)
    return at[heads], np.diff(np.append(heads, len(at))), least[heads]


def _seed_places(hashes, rows, window, seed):
    """(row, minimiser) for each place of a minimiser in a row."""
    at = window_starts(rows, window)
    if not len(at):
        return at, np.zeros(0, np.uint64)
    grams, width = window_hashes(hashes, seed), window - seed + 1
    least = np.zeros(len(hashes) - window + 1, np.uint64)
    least[at] = _sliding_least(grams, width)[at]
    # A place is a minimiser's if its hash is the least of some window around it.
    padding = np.zeros(width - 1, np.uint64)
    top = ~_sliding_least(~np.concatenate([padding, least, padding]), width)
    place = np.flatnonzero((grams == top) & (top > 0))
    return rows[place], grams[place]


def _scan(window: int, seed: int):
    """Size and signature of each row, its minimisers, and those that it has in two places."""

    def run(batches):
        for batch in batches:
            for i, j, data, offsets in byte_chunks(batch.column(1), _CHUNK):
                n = j - i
                starts, ends, rows = word_spans(data, offsets)
                hashes = word_hashes(data, starts, ends)
                counts, _, one, two = _signatures(hashes, rows, n)
                owner, least = _seed_places(hashes, rows, window, seed)
                order = np.lexsort((least, owner))
                owner, least = owner[order], least[order]
                same = (owner[1:] == owner[:-1]) & (least[1:] == least[:-1]) if len(owner) else np.zeros(0, bool)
                arrays = []
                for keep in (np.concatenate([[True], ~same])[: len(owner)], np.concatenate([[False], same & ~np.concatenate([[False], same[:-1]])])[: len(owner)] if len(owner) else np.zeros(0, bool)):
                    at = np.concatenate([[0], np.cumsum(np.bincount(owner[keep], minlength=n))]).astype(np.int32)
                    arrays.append(pa.ListArray.from_arrays(pa.array(at), pa.array(signed(least[keep]))))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(i, n), batch.column(2).slice(i, n), pa.array(counts), pa.array(signed(one)), pa.array(signed(two)), *arrays],
                    ["doc_id", "print", "n_words", "sig1", "sig2", "seeds", "twice"],
                )

    return run


def _tidy(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words with one blank after each, and where each begins."""
    lengths = ends - starts
    at = np.concatenate([[0], np.cumsum(lengths + 1)])
    flow = np.full(int(at[-1]), 32, np.uint8)
    inside = np.ones(int(at[-1]), bool)
    inside[at[1:] - 1] = False
    mask = np.zeros(len(data) + 1, np.int8)
    np.add.at(mask, starts, 1)
    np.add.at(mask, ends, -1)
    flow[inside] = data[np.cumsum(mask[:-1], dtype=np.int8).astype(bool)]
    return flow, at


def _segments(window: int, seed: int, bits: bytes, size: int):
    """The runs whose minimiser stands elsewhere, as text."""

    def run(batches):
        table = np.frombuffer(bits, np.uint64)
        for batch in batches:
            for _, _, data, offsets in byte_chunks(batch.column(1), _CHUNK):
                starts, ends, rows = word_spans(data, offsets)
                hashes = word_hashes(data, starts, ends)
                counts, first, one, two = _signatures(hashes, rows, len(offsets) - 1)
                heads, length, least = _runs(hashes, rows, window, seed)
                keep = in_filter(table, size, least) if len(least) else np.zeros(0, bool)
                heads, length, least = heads[keep], length[keep], least[keep]
                if not len(heads):
                    continue
                flow, at = _tidy(data, starts, ends)
                raw = flow.tobytes()
                texts = [raw[a:b] for a, b in zip(at[heads].tolist(), (at[heads + length + window - 1] - 1).tolist(), strict=True)]
                owner = rows[heads]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(counts[owner]), pa.array(signed(one[owner])), pa.array(signed(two[owner])), pa.array(heads - first[owner]), pa.array(signed(least)), pa.array(texts, pa.binary())],
                    ["n_words", "sig1", "sig2", "start", "seed", "words"],
                )

    return run


def _windows(window: int):
    """The windows of segments, each as a segment of its own; key: the hash of the window."""

    def run(batches):
        for batch in batches:
            for i, j, data, offsets in byte_chunks(batch.column(1).cast(pa.string()), _CHUNK):
                starts, ends, rows = word_spans(data, offsets)
                hashes = word_hashes(data, starts, ends)
                at = window_starts(rows, window)
                counts = np.bincount(rows, minlength=j - i)
                raw = data.tobytes()
                texts = [raw[a:b] for a, b in zip(starts[at].tolist(), ends[at + window - 1].tolist(), strict=True)]
                place = at - (np.cumsum(counts) - counts)[rows[at]]
                name = batch.column(0).slice(i, j - i).take(pa.array(rows[at]))
                yield pa.RecordBatch.from_arrays([name, pa.array(place), pa.array(signed(window_hashes(hashes, window)[at])), pa.array(texts, pa.binary())], ["segment", "offset", "seed", "words"])

    return run


def _search(window: int, most: int):
    """Repeated windows of the segments of a shard. At most `most` words make one index; segments come ordered by key."""

    def indexed(parts):
        data = np.frombuffer(b"".join(w + b"\n" for _, w, _, _ in parts), np.uint8)
        ends_of = np.cumsum([len(w) + 1 for _, w, _, _ in parts])
        starts, ends, rows = word_spans(data, np.concatenate([[0], ends_of]))
        _, names = np.unique(word_hashes(data, starts, ends), return_inverse=True)
        lengths = np.bincount(rows, minlength=len(parts))
        text = np.zeros(len(names) + len(parts), np.int64)  # 0 parts the segments
        place = np.arange(len(names)) + rows
        text[place] = names + 1
        first = np.cumsum(lengths + 1) - lengths - 1
        found = FmIndex(text, window).stream(text, first, lengths)
        many = np.repeat(np.array([n for _, _, n, _ in parts]) > 1, lengths)
        here = place - first[rows]
        hit = (here <= lengths[rows] - window) & ((found[place] > 1) | many)
        flat, counts = here[hit], np.bincount(rows[hit], minlength=len(parts))
        at = np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)
        return pa.RecordBatch.from_arrays([pa.array([s for s, _, _, _ in parts], pa.int64()), pa.ListArray.from_arrays(pa.array(at), pa.array(flat))], ["segment", "offsets"])

    def run(batches):
        parts, size = [], 0
        for batch in batches:
            for row in zip(*(batch.column(c).to_pylist() for c in range(4)), strict=True):
                if size > most and row[3] != parts[-1][3]:
                    yield indexed(parts)
                    parts, size = [], 0
                parts.append(row)
                size += row[1].count(b" ") + 2
        if parts:
            yield indexed(parts)

    return run


def _cut(batches):
    """Kept text of each row; the removed words come as covered ranges (null: none)."""
    for batch in batches:
        for i, j, data, offsets in byte_chunks(batch.column(1), _CHUNK):
            starts, ends, rows = word_spans(data, offsets)
            counts = np.bincount(rows, minlength=j - i)
            first = np.cumsum(counts) - counts
            keep = np.ones(len(starts) + 1, bool)
            if batch.num_columns > 2:
                for r, ranges in enumerate(batch.column(2).slice(i, j - i).to_pylist()):
                    for a, b in ranges or ():
                        keep[first[r] + a : first[r] + b] = False
            keep = keep[:-1]
            flow, at = _tidy(data, starts[keep], ends[keep])
            raw, kept = flow.tobytes(), np.bincount(rows[keep], minlength=j - i)
            last = np.cumsum(kept)
            lo, hi = at[last - kept], np.maximum(at[last] - 1, at[last - kept])
            texts = [raw[a:b].decode("utf-8", "replace") for a, b in zip(lo.tolist(), hi.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), pa.array(counts), pa.array(counts - kept), pa.array(texts, pa.string())], ["doc_id", "n_words", "n_removed", "kept"])


def _ranges(window: int):
    """Window starts of a content -> covered word ranges, joined."""

    def run(batches):
        for batch in batches:
            out = []
            for starts in batch.column(3).to_pylist():
                joined: list[list[int]] = []
                for s in sorted(starts):
                    if joined and s <= joined[-1][1]:
                        joined[-1][1] = max(joined[-1][1], s + window)
                    else:
                        joined.append([s, s + window])
                out.append(joined)
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(out, pa.list_(pa.list_(pa.int64())))], ["n_words", "sig1", "sig2", "ranges"])

    return run


def remove_repeats(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", window: int = 35, seed: int = 12, shard_words: int = 1 << 18, store: Scratch | None = None) -> DataFrame:
    """doc_id, n_words, n_removed and kept (the words that stay, joined by one blank) of each row."""
    spark = docs.sparkSession
    store = store or Scratch(spark, "substring-dedup")
    texts = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text")).withColumn("print", F.xxhash64("text"))
    scanned = store.keep(texts.select("doc_id", "text", "print").mapInArrow(tidy(_scan(window, seed)), f"doc_id bigint, print bigint, {_CONTENT}, seeds array<bigint>, twice array<bigint>"), "scanned")

    # Contents that several rows have; all but one of their rows are put aside.
    key = ["n_words", "sig1", "sig2"]
    copied = store.keep(scanned.groupBy(*key).agg(F.count("*").alias("copies"), F.min("doc_id").alias("first")).filter(f"copies > 1 and n_words >= {window}"), "copied")
    aside = store.keep(scanned.select("doc_id", *key).join(copied, key).filter("doc_id <> first").select("doc_id").distinct(), "aside")

    # Minimisers in two contents, or twice in one.
    places = scanned.select("sig1", F.explode("seeds").alias("seed")).groupBy("seed").agg(F.min("sig1").alias("a"), F.max("sig1").alias("b")).filter("a <> b").select("seed")
    shared = store.keep(places.unionByName(scanned.select(F.explode("twice").alias("seed"))).distinct(), "shared")
    bits, size = bit_filter(shared, "seed", shared.count())
    store.release()

    n_aside = aside.count()
    kept_bits, kept_size = bit_filter(aside, "doc_id", n_aside)
    live, schema, segments = texts.select("doc_id", "text"), f"{_CONTENT}, start bigint, seed bigint, words binary", _segments(window, seed, bits, size)
    raw = live.mapInArrow(chained(rows_in(kept_bits, kept_size, False), segments), schema)
    if n_aside:
        maybe = live.mapInArrow(tidy(rows_in(kept_bits, kept_size, True)), "doc_id bigint, text string")
        raw = raw.unionByName(maybe.join(aside, "doc_id", "left_anti").mapInArrow(tidy(segments), schema))
    held = store.keep(raw.withColumn("segment", F.xxhash64("words")), "segments")
    store.release()
    places = held.select(*key, "start", "segment")

    # One of each segment, dealt to shards by minimiser; crowded minimisers by whole windows.
    distinct = held.groupBy("segment", "seed").agg(F.first("words").alias("words"), F.count("*").alias("places"))
    distinct = store.keep(distinct, "distinct")
    total = distinct.agg(F.count("*"), F.sum(F.length("words"))).first()
    shards = max(parallelism(spark), (total[1] or 0) // (6 * shard_words) + 1)
    crowd = distinct.groupBy("seed").count().filter(F.col("count") > max(32, total[0] // (4 * shards))).select("seed")
    crowd = store.keep(crowd, "crowd")
    search = tidy(_search(window, shard_words))
    calm = distinct.join(crowd, "seed", "left_anti").repartition(shards, "seed").sortWithinPartitions("seed")
    hits = calm.select("segment", "words", "places", "seed").mapInArrow(search, "segment bigint, offsets array<bigint>").select("segment", F.explode("offsets").alias("offset"))
    split = store.keep(distinct.join(crowd, "seed", "left_semi").select("segment", "words").mapInArrow(tidy(_windows(window)), "segment bigint, offset bigint, seed bigint, words binary"), "split")
    weight = distinct.select("segment", F.col("places").alias("of_segment"))
    each = split.join(weight, "segment").groupBy("seed").agg(F.first("words").alias("words"), F.sum("of_segment").alias("places"))
    more = each.repartition(shards, "seed").sortWithinPartitions("seed").select(F.col("seed").alias("segment"), "words", "places", "seed").mapInArrow(search, "segment bigint, offsets array<bigint>")
    more = split.join(more.filter(F.size("offsets") > 0).select(F.col("segment").alias("seed")), "seed", "left_semi").select("segment", "offset")
    hits = store.keep(hits.unionByName(more), "hits")

    # Back to contents, then to rows.
    starts = places.join(hits, "segment").select(*key, (F.col("start") + F.col("offset")).alias("at"))
    ranges = starts.groupBy(*key).agg(F.collect_set("at").alias("starts")).mapInArrow(tidy(_ranges(window)), f"{_CONTENT}, ranges array<array<bigint>>")
    whole = copied.select(*key, F.array(F.array(F.lit(0).cast("bigint"), F.col("n_words"))).alias("ranges"))
    ranges = store.keep(ranges.join(whole, key, "left_anti").unionByName(whole), "ranges")
    rows = scanned.select("doc_id", "print", *key).join(ranges, key).select("doc_id", "print", "ranges").dropDuplicates(["doc_id", "print"])
    rows = store.keep(rows, "row-ranges")
    store.drop("segments", "distinct", "split")
    store.release()
    bits, size = bit_filter(rows, "doc_id", rows.select("doc_id").count())
    schema = "doc_id bigint, n_words bigint, n_removed bigint, kept string"
    clean = texts.select("doc_id", "text").mapInArrow(chained(rows_in(bits, size, False), _cut), schema)
    maybe = texts.mapInArrow(tidy(rows_in(bits, size, True)), "doc_id bigint, text string, print bigint")
    cut = maybe.join(rows, ["doc_id", "print"], "left").select("doc_id", "text", "ranges").mapInArrow(tidy(_cut), schema)
    return clean.unionByName(cut)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(read_table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))
