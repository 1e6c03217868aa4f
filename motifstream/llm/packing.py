"""Best-fit packing of token sequences by linear grouping.

Token counts are small numbers, so everything that decides is a table with one row for each length. Lengths of
at least `large` tokens are cut into groups of equal cardinality and rounded up to the group's largest. Configurations
of the rounded sizes are optimised by column generation (a linear programme whose pricing is a knapsack).
The configurations' places are then filled with the groups' actual lengths, longest first, and what is left,
small lengths and single large ones, goes by decreasing length to the fullest sequence that still has room. The plan
is a list of runs: so many sequences with this length at this offset. Documents take their places by their rank
within their length; ranks are counted in salted parts, so that no length is one task's.

Null text: no tokens but the end id. Documents longer than `capacity` are cut, the others never.
Repeated rows are packed one by one. An empty table gives no rows.
"""

from __future__ import annotations

import bisect
import json
import zlib
from collections import defaultdict
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import SPACES, Scratch, byte_chunks, lower_ascii, parallelism, quiet_environment, read_table, tidy, word_hashes, word_spans

END_ID = 1
#: Bytes of text encoded at a time.
_CHUNK = 1 << 20

# ------------------------------------------------------------------ tokens


#: ASCII letters, other ASCII characters that stand in words, and those of them after which a letter begins a token anew.
_LETTER, _OTHER = np.zeros(256, bool), np.zeros(256, bool)
_LETTER[65:91] = _LETTER[97:123] = True
_OTHER[:128] = ~_LETTER[:128]
_OTHER[list(SPACES)] = False
_LOOSE = _OTHER.copy()
_LOOSE[ord("'")] = False
#: A split whose tokens never go on from a letter to another ASCII character, or from one but the apostrophe to a letter.
_BY_KIND = "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"


def _parts_of(config: dict) -> tuple[bool, bool]:
    """Whether a tokenizer's words may be cut where ASCII letters meet other ASCII characters, and whether it lower-cases."""
    normal, split = config["normalizer"] or {}, config["pre_tokenizer"] or {}
    split = (split.get("pretokenizers") or [split])[0]
    kinds = [x["type"] for x in normal.get("normalizers", [normal] if normal else [])]
    cut = split.get("type") == "Split" and split.get("pattern") == {"Regex": _BY_KIND} and split.get("behavior") == "Removed" and bool(split.get("invert"))
    cut = cut and all(x["type"] in ("NFC", "Lowercase") or x["type"] == "Replace" and x["pattern"] == {"Regex": r"\s+"} for x in normal.get("normalizers", []))
    return cut and set(kinds) <= {"NFC", "Lowercase", "Replace"}, cut and "Lowercase" in kinds


def _cut_words(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Words in parts, cut where ASCII letters and other ASCII characters meet: starts, ends and row numbers."""
    letter, at = _LETTER[data], np.zeros(len(data) + 1, bool)
    at[1:-1] = letter[:-1] & _OTHER[data[1:]] | _LOOSE[data[:-1]] & letter[1:]
    first, last = at.copy(), at
    first[starts], last[ends] = True, True
    starts = np.flatnonzero(first)
    return starts, np.flatnonzero(last), np.searchsorted(offsets, starts, "right") - 1


def _grown(x: np.ndarray, n: int) -> np.ndarray:
    """The array, or one at least twice as long with the same beginning, that has n places."""
    if n <= len(x):
        return x
    out = np.zeros(max(n, 2 * len(x)), x.dtype)
    out[: len(x)] = x
    return out


class WordEncoder:
    """Ids of texts by a bounded table of words; for tokenizers that drop white space and never join words.

    Ids of a text are then those of its words in turn. A word is looked up by its 64-bit hash, first in a slot of its
    own leading bits, which costs no sort, then among all; only new words go through the tokenizer, many at a time
    with a special token between them.
    """

    def __init__(self, path: str, most: int = 1 << 20, slot_bits: int = 20):
        from tokenizers import Tokenizer

        quiet_environment()
        self.tokenizer, self.most, self.shift = Tokenizer.from_file(path), most, np.uint64(64 - slot_bits)
        special = self.tokenizer.get_added_tokens_decoder()
        self.special = [t.content for t in special.values()]
        self.mark = next(iter(special), None)
        self.cut, self.lower = _parts_of(json.loads(self.tokenizer.to_str()))
        self.clear()

    def clear(self) -> None:
        self.names, self.entries = np.zeros(0, np.uint64), np.zeros(0, np.int32)  # all words, sorted, and their places below
        self.words, self.filled = 0, 0
        self.keys, self.starts, self.lengths = np.zeros(1 << 10, np.uint64), np.zeros(1 << 10, np.int32), np.zeros(1 << 10, np.int32)
        self.pool = np.zeros(1 << 12, "<u4")
        self.slots = np.zeros(1 << (64 - int(self.shift)), np.int32)

    def _ids(self, text: str) -> np.ndarray:
        return np.array(self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, "<u4")

    def _tokenized(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words, one after the other, and how many each has."""
        if self.special:
            text = self.special[0].join(words)
            ids = self._ids(text)
            cuts = ids == self.mark
            if sum(text.count(s) for s in self.special) == len(words) - 1 == np.count_nonzero(cuts):  # no word holds one
                return ids[~cuts], np.diff(np.concatenate([[-1], np.flatnonzero(cuts), [len(ids)]])) - 1
        parts = [self._ids(w) for w in words]
        return np.concatenate(parts), np.array([len(x) for x in parts])

    def _learn(self, names: np.ndarray, words: list[str]) -> None:
        """Adds words with sorted names."""
        total = self.words + len(words)
        self.keys, self.starts, self.lengths = (_grown(x, total) for x in (self.keys, self.starts, self.lengths))
        for i in range(0, len(words), 2048):
            ids, counts = self._tokenized(words[i : i + 2048])
            here = slice(self.words + i, self.words + i + len(counts))
            self.starts[here], self.lengths[here] = self.filled + np.cumsum(counts) - counts, counts
            self.pool = _grown(self.pool, self.filled + len(ids))
            self.pool[self.filled : self.filled + len(ids)] = ids
            self.filled += len(ids)
        self.keys[self.words : total] = names
        at = np.searchsorted(self.names, names)
        self.names, self.entries = np.insert(self.names, at, names), np.insert(self.entries, at, np.arange(self.words, total, dtype=np.int32))
        self.words = total

    def _found(self, names: np.ndarray, slot: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Entries of the words whose slot has them, and which words these are."""
        entry = self.slots[slot]
        return entry, (self.keys[entry] == names) & (entry < self.words)

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows, one after the other, and how many each row has."""
        starts, ends, rows = word_spans(data, offsets)
        if not len(starts):
            return np.zeros(0, "<u4"), np.zeros(len(offsets) - 1, np.int64)
        if self.cut:
            low = lower_ascii(data) if self.lower else data
            raw = low.tobytes()
            if not any(s.lower().encode() in raw if self.lower else s.encode() in raw for s in self.special):  # else whole words, as they are
                data = low
                starts, ends, rows = _cut_words(data, starts, ends, offsets)
        names = word_hashes(data, starts, ends)
        slot = (names >> self.shift).astype(np.int64)
        entry, known = self._found(names, slot)
        for _ in range(2):
            asked = np.flatnonzero(~known)
            if not len(asked):
                break
            some, first, inverse = np.unique(names[asked], return_index=True, return_inverse=True)
            at = np.searchsorted(self.names, some)
            new = self.names[np.minimum(at, len(self.names) - 1)] != some if len(self.names) else np.ones(len(some), bool)
            if self.words and self.words + np.count_nonzero(new) > self.most:  # begins anew, with all words of these rows
                self.clear()
                known[:] = False
                continue
            if new.any():
                raw, place = data.tobytes(), asked[first[new]]
                self._learn(some[new], [raw[a:b].decode() for a, b in zip(starts[place].tolist(), ends[place].tolist(), strict=True)])
            entry[asked] = self.entries[np.searchsorted(self.names, some)][inverse]
            self.slots[slot[asked]] = entry[asked]
            break
        lengths = self.lengths[entry]
        total = np.concatenate([[0], np.cumsum(lengths)])
        source = np.repeat(self.starts[entry] - total[:-1], lengths) + np.arange(total[-1])
        counts = np.bincount(rows, minlength=len(offsets) - 1)
        last = np.cumsum(counts)
        return self.pool[source], total[last] - total[last - counts]


@lru_cache(maxsize=1)
def _encoder(path: str) -> WordEncoder:
    """One for a Python worker; its table of words is bounded."""
    return WordEncoder(path)


def _pieces(path: str, capacity: int):
    def run(batches):
        coder = _encoder(path)
        end = np.array([END_ID], "<u4").tobytes()
        for batch in batches:
            for i, j, data, offsets in byte_chunks(batch.column(1), _CHUNK):
                ids, counts = coder.encode(data, offsets)
                raw, at = ids.tobytes(), 0
                owner, place, sizes, sums = [], [], [], []
                for row, n in enumerate(counts.tolist()):
                    tokens, at = raw[4 * at : 4 * (at + n)] + end, at + n
                    for k, lo in enumerate(range(0, n + 1, capacity)):
                        owner.append(i + row)
                        place.append(k)
                        sizes.append(min(capacity, n + 1 - lo))
                        sums.append(zlib.crc32(tokens[4 * lo : 4 * (lo + capacity)]))
                place = np.array(place, np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(owner, pa.int64())), pa.array(place), pa.array(place.astype(np.int64) * capacity), pa.array(sizes, pa.int64()), pa.array(sums, pa.int64())], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return run


# ------------------------------------------------------------------ plan


def _knapsack(values: np.ndarray, sizes: np.ndarray, capacity: int) -> tuple[float, np.ndarray]:
    """Most valuable multiset of sizes that fits."""
    best, choice = np.zeros(capacity + 1), np.full(capacity + 1, -1)
    for k in np.flatnonzero(values > 1e-12):
        s, v = int(sizes[k]), values[k]
        for lo in range(s, capacity + 1, s):  # blocks of s places depend on the block before only
            hi = min(lo + s, capacity + 1)
            better = best[lo - s : hi - s] + v
            gain = better > best[lo:hi] + 1e-12
            best[lo:hi][gain], choice[lo:hi][gain] = better[gain], k
    at = int(np.argmax(best))
    counts, value = np.zeros(len(sizes), np.int64), best[at]
    while at > 0:
        if choice[at] < 0:
            at -= 1
            continue
        counts[choice[at]] += 1
        at -= int(sizes[choice[at]])
    return float(value), counts


def configurations(sizes: np.ndarray, demand: np.ndarray, capacity: int, rounds: int = 400) -> list[tuple[np.ndarray, int]]:
    """(how often each size, number of sequences) that serve at most the demand, near the least number of sequences."""
    n = len(sizes)
    if not n:
        return []
    basis = np.diag((capacity // sizes).astype(float))
    for _ in range(rounds):
        duals = np.linalg.solve(basis.T, np.ones(n))
        value, column = _knapsack(duals, sizes, capacity)
        if value <= 1 + 1e-7:
            break
        amounts, entering = np.linalg.solve(basis, demand.astype(float)), np.linalg.solve(basis, column.astype(float))
        ratios = np.where(entering > 1e-9, amounts / np.where(entering > 1e-9, entering, 1), np.inf)
        leaving = int(np.argmin(ratios))
        if not np.isfinite(ratios[leaving]):
            break
        basis[:, leaving] = column
    amounts = np.maximum(0, np.floor(np.linalg.solve(basis, demand.astype(float)) + 1e-6)).astype(np.int64)
    out, left = [], demand.astype(np.int64).copy()
    for k in np.argsort(-amounts, kind="stable"):
        column = np.round(basis[:, k]).astype(np.int64)
        used = column > 0
        times = int(min(amounts[k], (left[used] // column[used]).min())) if used.any() else 0
        if times > 0:
            out.append((column, times))
            left -= column * times
    return out


def plan(histogram: dict[int, int], capacity: int, large: int, groups: int) -> np.ndarray:
    """Rows (length, first rank, count, first sequence, offset) that place every item of the histogram once."""
    rows: list[tuple[int, int, int, int, int]] = []
    taken: dict[int, int] = defaultdict(int)
    sequences = 0
    open_runs: dict[int, list[tuple[int, int]]] = defaultdict(list)  # room -> (first sequence, count)

    def place(length: int, count: int, sequence: int, offset: int) -> None:
        rows.append((length, taken[length], count, sequence, offset))
        taken[length] += count

    def close(sequence: int, count: int, room: int) -> None:
        if room > 0:
            open_runs[room].append((sequence, count))

    # Whole sequences first, then groups of equal cardinality among the large lengths.
    lengths = sorted((s for s, n in histogram.items() if n > 0), reverse=True)
    if lengths and lengths[0] == capacity:
        place(capacity, histogram[capacity], 0, 0)
        sequences = histogram[capacity]
    big = [s for s in lengths if large <= s < capacity]
    total = sum(histogram[s] for s in big)
    stock: list[list[list[int]]] = []  # for each group its [length, count], longest first
    if total:
        share, fill = max(1, -(-total // groups)), 0
        for s in big:
            n = histogram[s]
            while n:
                if not stock or fill == share:
                    stock.append([])
                    fill = 0
                take = min(n, share - fill)
                stock[-1].append([s, take])
                fill, n = fill + take, n - take
    sizes = np.array([g[0][0] for g in stock], np.int64)
    demand = np.array([sum(n for _, n in g) for g in stock], np.int64)
    merged: dict[int, list[int]] = defaultdict(list)
    for k, s in enumerate(sizes):
        merged[int(s)].append(k)
    names = np.array(list(merged), np.int64)
    wanted = np.array([sum(int(demand[k]) for k in merged[int(s)]) for s in names], np.int64)
    shelves = [[run for k in merged[int(s)] for run in stock[k]] for s in names]
    for column, times in configurations(names, wanted, capacity):
        slots = [k for k in range(len(names)) for _ in range(int(column[k]))]
        while times:
            # The next items of each slot's shelf; a run lasts until a shelf's length changes.
            need: dict[int, int] = defaultdict(int)
            for k in slots:
                need[k] += 1
            step = min(times, *(max(1, shelves[k][0][1] // m) for k, m in need.items()))
            offset = 0
            for k in slots:
                left = step
                if shelves[k][0][1] >= left:
                    place(shelves[k][0][0], left, sequences, offset)
                    offset += shelves[k][0][0]
                    shelves[k][0][1] -= left
                if not shelves[k][0][1]:
                    shelves[k].pop(0)
            close(sequences, step, capacity - offset)
            sequences += step
            times -= step
    # The rest by best fit, longest first.
    rest: dict[int, int] = defaultdict(int)
    for shelf in shelves:
        for s, n in shelf:
            rest[s] += n
    for s in lengths:
        if s < large:
            rest[s] += histogram[s]
    rooms = sorted(open_runs)
    for s in sorted((s for s, n in rest.items() if n), reverse=True):
        n = rest[s]
        while n:
            i = bisect.bisect_left(rooms, s)
            if i == len(rooms):
                per = capacity // s
                room, first, many = capacity, sequences, -(-n // per)
                sequences += many
            else:
                room = rooms[i]
                first, many = open_runs[room].pop()
                if not open_runs[room]:
                    del open_runs[room]
                    rooms.pop(i)
            full = min(many, n // (room // s)) if n >= room // s else 0
            if full:
                layers, used = room // s, full
            else:
                layers, used = min(n, room // s), 1
            for layer in range(layers):
                place(s, used, first, capacity - room + layer * s)
            n -= used * layers
            for f, c, r in ((first, used, room - layers * s), (first + used, many - used, room)):
                if c and r:
                    if r not in open_runs or not open_runs[r]:
                        bisect.insort(rooms, r)
                    open_runs[r].append((f, c))
    return np.array(rows, np.int64).reshape(-1, 5)


# ------------------------------------------------------------------ rows


def _placed(table: np.ndarray):
    """Sequence and offset of each row by its length and rank."""
    table = table[np.lexsort((table[:, 1], table[:, 0]))]

    def run(batches):
        lengths, firsts = table[:, 0], table[:, 1]
        key = (lengths.astype(np.uint64) << np.uint64(44)) | firsts.astype(np.uint64)
        for batch in batches:
            length, rank = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("length", "rank"))
            at = np.searchsorted(key, (length.astype(np.uint64) << np.uint64(44)) | rank.astype(np.uint64), "right") - 1
            columns = [batch.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(table[at, 3] + rank - table[at, 1]), pa.array(table[at, 4])], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return run


def pack(docs: DataFrame, tokenizer_path: str, *, id_col: str = "doc_id", text_col: str = "text", capacity: int = 4096, large: int = 256, groups: int = 120, part: int = 20_000, store: Scratch | None = None) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    spark = docs.sparkSession
    store = store or Scratch(spark, "packing")
    kind = dict(docs.dtypes)[id_col]
    schema = f"doc_id {kind}, piece int, start bigint, length bigint, ids_crc32 bigint"
    texts = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    pieces = store.keep(texts.mapInArrow(tidy(_pieces(tokenizer_path, capacity)), schema), "pieces")
    histogram = {int(r["length"]): int(r["count"]) for r in pieces.groupBy("length").count().collect()}  # at most `capacity` rows
    table = plan(histogram, capacity, large, groups)
    # Ranks within a length: counts of salted parts, then numbers within a part. A part has about as many rows as a task's share.
    part = max(1_000, min(part, sum(histogram.values()) // (4 * parallelism(spark)) + 1))
    parts = F.broadcast(spark.createDataFrame([(s, -(-n // part)) for s, n in histogram.items()], "length bigint, parts bigint"))
    salted = pieces.join(parts, "length").withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), "parts")).drop("parts")
    before = salted.groupBy("length", "salt").count().withColumn("before", F.sum("count").over(Window.partitionBy("length").orderBy("salt")) - F.col("count")).select("length", "salt", "before")
    before = store.keep(before, "before")
    numbered = salted.withColumn("n", F.row_number().over(Window.partitionBy("length", "salt").orderBy("doc_id", "piece", "ids_crc32")) - 1)
    ranked = numbered.join(before, ["length", "salt"]).withColumn("rank", F.col("before") + F.col("n"))
    return ranked.select("doc_id", "piece", "start", "length", "ids_crc32", "rank").mapInArrow(tidy(_placed(table)), f"{schema}, sequence_id bigint, offset bigint")


def default_tokenizer() -> str:
    from motifstream import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(read_table(spark, sf_dir, "documents"), default_tokenizer())
