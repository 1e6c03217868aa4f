"""Shared storage and vectorised text hashing for the operators of this subpackage."""

from __future__ import annotations

import ctypes
import gc
import os
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of every word definition here: blank and the control characters 9 to 13.
SPACES = (9, 10, 11, 12, 13, 32)


# ------------------------------------------------------------------ shared storage


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or in local runs a temporary one."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if base:
        return base
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    base = "file://" + tempfile.mkdtemp(prefix="motifstream-")
    spark.conf.set("spark.checkpoint.dir", base)
    return base


class Scratch:
    """Tables written to the shared folder to cut lineage; they survive lost executors."""

    def __init__(self, spark: SparkSession, tag: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/motifstream/{tag}-{uuid.uuid4().hex}"

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.root}/{name}"
        df.write.option("compression", "zstd").mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *names: str) -> None:
        """Deletes tables that no later plan reads."""
        jvm, conf = self.spark._jvm, self.spark._jsc.hadoopConfiguration()
        for name in names:
            path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
            path.getFileSystem(conf).delete(path, True)

    def clear(self) -> None:
        """Deletes all tables, once no later plan reads any."""
        self.drop("")

    def release(self) -> None:
        """Lets Spark's cleaner remove the shuffle files of plans that are no longer referenced, and executors give heap back."""
        gc.collect()
        self.spark._jvm.System.gc()
        shrink_executors(self.spark)


def shrink_executors(spark: SparkSession) -> None:
    """Full collections in the executors, after which a heap that one step has stretched is no longer held beside the next step's Python workers."""
    n = 2 * spark.sparkContext.defaultParallelism
    spark.range(0, n, 1, n).select(F.expr("reflect('java.lang.System', 'gc')")).write.format("noop").mode("overwrite").save()


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def parallelism(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def crc_bucket(column: str, modulus: int):
    """crc32 of the decimal text of an id, modulo a number."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % modulus


def tidy(run):
    """A batch function that gives freed memory back at its end, since idle Python workers stay."""

    def inner(batches):
        yield from run(batches)
        pa.default_memory_pool().release_unused()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
        if trim:
            trim(0)

    return inner


def chained(*steps):
    """Batch functions one after the other in one Python worker."""

    def run(batches):
        for step in steps:
            batches = step(batches)
        return batches

    return tidy(run)


def rows_in(bits: bytes, size: int, wanted: bool, at: int = 0):
    """The rows whose id (column `at`) may be in a filter, or those that can't be."""

    def run(batches):
        table = np.frombuffer(bits, np.uint64)
        for batch in batches:
            ids = batch.column(at).fill_null(0).to_numpy(zero_copy_only=False)
            if len(ids):
                yield batch.filter(pa.array(in_filter(table, size, ids) == wanted))

    return run


# ------------------------------------------------------------------ text as byte arrays


def byte_chunks(column: pa.Array, limit: int = 1 << 21) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Rows [i, j) of a string column with their UTF-8 bytes and offsets; null counts as empty."""
    if len(column) == 0:
        return
    column = pc.fill_null(column, "").cast(pa.large_string())
    _, at, data = column.buffers()
    offsets = np.frombuffer(at, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    i, n = 0, len(column)
    while i < n:
        j = min(n, max(i + 1, int(np.searchsorted(offsets, offsets[i] + limit, "right")) - 1))
        yield i, j, raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]
        i = j


_SPACE = np.zeros(256, bool)
_SPACE[list(SPACES)] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return _LOWER[data]


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and row numbers of all words; a word never crosses a row."""
    if len(data) == 0:
        return (np.zeros(0, np.int64),) * 3
    inside = ~_SPACE[data]
    filled = offsets[1:] > offsets[:-1]
    before = np.empty_like(inside)
    before[0], before[1:] = False, inside[:-1]
    before[offsets[:-1][filled]] = False
    after = np.empty_like(inside)
    after[-1], after[:-1] = False, inside[1:]
    after[offsets[1:][filled] - 1] = False
    starts, ends = np.flatnonzero(inside & ~before), np.flatnonzero(inside & ~after) + 1
    return starts, ends, np.searchsorted(offsets, starts, "right") - 1


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (two xor-shift-multiply rounds)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_RNG = np.random.Generator(np.random.PCG64(20240229))
_BYTE = _RNG.integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_STEP = _RNG.integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15
_POWERS: dict[str, np.ndarray] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS.get("up", ())) < n:
        size = max(n, 1 << 16)
        for name, base in (("up", _BASE), ("down", pow(_BASE, -1, 1 << 64))):
            p = np.full(size, base, np.uint64)
            p[0] = 1
            _POWERS[name] = np.cumprod(p)
    return _POWERS["up"], _POWERS["down"]


_BLOCK = 1 << 21


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of byte ranges, equal for equal bytes wherever they stand."""
    out = np.empty(len(starts), np.uint64)
    i = 0
    while i < len(starts):
        j = max(i + 1, int(np.searchsorted(ends, starts[i] + _BLOCK, "right")))
        lo, hi = int(starts[i]), int(ends[j - 1])
        if hi - lo > 8 * _BLOCK:  # one enormous word: hash it in pieces
            total = np.uint64(0)
            for k, at in enumerate(range(lo, hi, _BLOCK)):
                piece = word_hashes(data, np.array([at]), np.array([min(hi, at + _BLOCK)]))[0]
                total = mixed(np.array([total * np.uint64(3) + piece + np.uint64(k)]))[0]
            out[i] = total
        else:
            up, down = _powers(hi - lo + 1)
            sums = np.zeros(hi - lo + 1, np.uint64)
            np.cumsum(_BYTE[data[lo:hi]] * up[: hi - lo], out=sums[1:])
            s, e = starts[i:j] - lo, ends[i:j] - lo
            out[i:j] = mixed((sums[e] - sums[s]) * down[s] + (e - s).astype(np.uint64))
        i = j
    return out


def window_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of k word hashes; entry i starts at word i."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    total = np.zeros(n, np.uint64)
    for j in range(k):
        total += words[j : j + n] * _STEP[j]
    return mixed(total)


def window_starts(rows: np.ndarray, k: int) -> np.ndarray:
    """Word positions at which k consecutive words belong to one row."""
    if len(rows) < k:
        return np.zeros(0, np.int64)
    return np.flatnonzero(rows[: len(rows) - k + 1] == rows[k - 1 :])


def row_shingles(data: np.ndarray, offsets: np.ndarray, k: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(row, hash) of the k-word shingles of each row; a row with fewer words has one, of all its words."""
    starts, ends, rows = word_spans(data, offsets)
    hashes = word_hashes(data, starts, ends)
    at = window_starts(rows, k)
    full = window_hashes(hashes, k)[at] if len(at) else np.zeros(0, np.uint64)
    counts = np.bincount(rows, minlength=len(offsets) - 1)
    short = np.flatnonzero((counts > 0) & (counts < k))
    firsts = np.cumsum(counts) - counts
    few = np.array([window_hashes(hashes[firsts[r] : firsts[r] + counts[r]], int(counts[r]))[0] ^ np.uint64(counts[r]) for r in short], np.uint64)
    return np.concatenate([rows[at], short]), np.concatenate([full, few])


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def string_parts(column: pa.Array) -> list[str]:
    """Python strings of a column; null becomes empty."""
    return [x or "" for x in column.to_pylist()]


# ------------------------------------------------------------------ fixed-size membership filter


def bit_filter(df: DataFrame, column: str, expected: int, most: int = 1 << 27) -> tuple[bytes, int]:
    """A one-hash membership filter of a bigint column, at most `most` bits whatever the input.

    It may answer yes for others, never no for a member. Returned with its log2 size.
    """
    size = max(16, min(most.bit_length() - 1, max(1, expected * 16).bit_length()))
    slot = F.shiftrightunsigned(F.xxhash64(column), 64 - size)
    words = df.select(slot.alias("slot")).groupBy(F.shiftright("slot", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, int(slot & 63L))")).alias("bits")).toArrow()
    out = np.zeros((1 << size) >> 6, np.uint64)
    if words.num_rows:
        out[words["word"].to_numpy()] = words["bits"].to_numpy().view(np.uint64)
    return out.tobytes(), size


def spark_xxhash64(x: np.ndarray) -> np.ndarray:
    """Spark's xxhash64 (seed 42) of bigint values, as unsigned numbers."""
    p1, p2, p3, p4, p5 = (np.uint64(v) for v in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))

    def rotated(v, n):
        return (v << np.uint64(n)) | (v >> np.uint64(64 - n))

    v = x.astype(np.int64).view(np.uint64)
    h = np.full(len(v), np.uint64(42) + p5 + np.uint64(8), np.uint64)
    h ^= rotated(v * p2, 31) * p1
    h = rotated(h, 27) * p1 + p4
    h = (h ^ (h >> np.uint64(33))) * p2
    h = (h ^ (h >> np.uint64(29))) * p3
    return h ^ (h >> np.uint64(32))


def in_filter(bits: np.ndarray, size: int, x: np.ndarray) -> np.ndarray:
    """Members of a filter made by bit_filter; bits: its bytes as unsigned 64-bit words."""
    slot = spark_xxhash64(x) >> np.uint64(64 - size)
    return (bits[(slot >> np.uint64(6)).astype(np.int64)] >> (slot & np.uint64(63))) & np.uint64(1) == 1


def _by_filters(filters: list[tuple[bytes, int]], last: np.ndarray | None, undecided: bool):
    """Rows that stay by their id in the last column, which is left out; or the undecided ones, which pass all filters, with it."""

    def run(batches):
        tables = [(np.frombuffer(bits, np.uint64), size) for bits, size in filters]
        for batch in batches:
            column = batch.column(batch.num_columns - 1)
            ids, unsure = column.fill_null(0).to_numpy(zero_copy_only=False), column.is_valid().to_numpy(zero_copy_only=False).copy()
            stays = ~unsure
            for i, (table, size) in enumerate(tables):
                passes = in_filter(table, size, ids)
                if i % 2 == 0:
                    stays |= unsure & ~passes
                unsure &= passes
            if undecided:
                yield batch.filter(pa.array(unsure))
                continue
            if last is not None:
                hit = last[np.minimum(np.searchsorted(last, ids), len(last) - 1)] == ids if len(last) else np.zeros(len(ids), bool)
                stays |= unsure & (hit == bool(len(tables) % 2))
            rows = batch.filter(pa.array(stays))
            yield pa.RecordBatch.from_arrays(rows.columns[:-1], rows.schema.names[:-1])

    return run


def without_ids(rows: DataFrame, id_col: str, gone: DataFrame, store: Scratch, most: int = 1 << 17, levels: int = 4) -> DataFrame:
    """The rows whose id is null or not in `gone`, a written table of different ids (`id` bigint); only ids are shuffled for it, not rows.

    A filter of the ids that go lets some pass that stay. Those have a filter of their own, which lets some pass that go, and so on, until at most
    `most` ids are left, which are compared one by one. If there are more after `levels` filters, the rows that pass all of them are joined.
    """
    ids = rows.select(F.col(id_col).cast("bigint").alias("id")).filter("id is not null")
    before, rest, filters = None, gone, []
    while (n := rest.count()) > most and len(filters) < levels:
        filters.append(bit_filter(rest, "id", n))
        passed = (ids if before is None else before).mapInArrow(tidy(rows_in(*filters[-1], True)), "id bigint")
        passed = passed.join(gone, "id", "left_anti").distinct() if before is None else passed
        before, rest = rest, store.keep(passed, f"passed-{len(filters)}")
    last = np.sort(rest.toArrow()["id"].to_numpy()) if n <= most else None
    told = rows.withColumn("_told_by", F.col(id_col).cast("bigint"))
    stay = told.mapInArrow(tidy(_by_filters(filters, last, False)), rows.schema)
    if last is not None:
        return stay
    unsure = told.mapInArrow(tidy(_by_filters(filters, None, True)), told.schema)
    return stay.unionByName(unsure.join(gone.withColumnRenamed("id", "_told_by"), "_told_by", "left_anti").drop("_told_by"))


def quiet_environment() -> None:
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
