"""Language identification with bit-sliced Bloom filters of character n-grams.

Training counts the character n-grams of a bounded, hash-chosen sample of labelled texts. A language contains
an n-gram if its share there is at least `least_share`, and at least `least_ratio` of the n-gram's largest share in
any language. All languages' Bloom filters lie slot by slot in one table: a slot's mask has one bit for each
language, so that the masks of an n-gram's slots, and-ed, give all languages that contain it.
For a text, each language's bits are counted, what its filter's false positives are expected to
add is taken off, and the largest count decides.

Null text, or text without a letter: `und`, score 0. Ties: the language that sorts first. No hits at
all: the language with most training texts, score 0. Without any labelled text everything is `und`. An empty table gives no rows.
Repeated rows and long texts need nothing special; language, source and id are not used for a prediction.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_bucket, mixed, read_table, signed, tidy

SIZES = (3, 4)
_MULTIPLY = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)
_PROBES = (0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53, 0x94D049BB133111EB)


@lru_cache(maxsize=1)
def _letter_table() -> np.ndarray:
    """For each code point its lower-case letter, or a blank."""
    out = np.full(0x110000, 32, np.uint32)
    for c in range(0x110000):
        if (s := chr(c)).isalpha():
            low = s.lower()
            out[c] = ord(low) if len(low) == 1 else c
    return out


def _letters(texts: list[str], table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all texts, each followed by a blank; where each text starts."""
    lengths = np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts))
    points = table[np.frombuffer(("\n".join(texts) + "\n").encode("utf-32-le"), np.uint32)]
    return points, np.cumsum(lengths) - lengths


def _grams(points: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of the n points from each place, and whether all but the first and the last are letters."""
    m = len(points) - n + 1
    if m <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, bool)
    total = np.full(m, n, np.uint64)
    wide = points.astype(np.uint64)
    for j in range(n):
        total += wide[j : j + m] * np.uint64(_MULTIPLY[j])
    inner = np.ones(m, bool)
    for j in range(1, n - 1):
        inner &= points[j : j + m] != 32
    return mixed(total), inner


def _batches_of(texts: list[str], limit: int = 1 << 18):
    i = 0
    while i < len(texts):
        j, size = i, 0
        while j < len(texts) and (j == i or size + len(texts[j]) <= limit):
            size += len(texts[j])
            j += 1
        yield i, texts[i:j]
        i = j


def _counted():
    def run(batches):
        table = _letter_table()
        sums: dict[str, list] = {}
        for batch in batches:
            langs = batch.column(1).to_pylist()
            for i, texts in _batches_of([x or "" for x in batch.column(0).to_pylist()]):
                for lang in set(langs[i : i + len(texts)]):
                    points, _ = _letters([t for t, x in zip(texts, langs[i:], strict=False) if x == lang], table)
                    for n in SIZES:
                        grams, inner = _grams(points, n)
                        values, counts = np.unique(grams[inner], return_counts=True)
                        sums.setdefault(lang, []).append((np.full(len(values), n), values, counts))
        for lang, parts in sums.items():
            sizes, values, counts = (np.concatenate(x) for x in zip(*parts, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(values), pa.string()), pa.array(sizes), pa.array(signed(values)), pa.array(counts)], ["lang", "size", "gram", "n"])

    return run


@dataclass
class Model:
    languages: list[str]
    fallback: str
    #: One table of slot masks for each 63 languages.
    masks: list[np.ndarray]
    false_positive: np.ndarray
    log_slots: int


def _slots(grams: np.ndarray, log_slots: int):
    for p in _PROBES:
        yield ((grams * np.uint64(p)) >> np.uint64(64 - log_slots)).astype(np.int64)


def train(labelled: DataFrame, *, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id", sample: int = 20_000, least_share: float = 2e-5, least_ratio: float = 0.1) -> Model:
    """Filters from at most about `sample` labelled texts, chosen by the hash of their id.

    An n-gram needs `least_share` of its language's n-grams of the size, so that no more than
    1/least_share of them come to the driver for a language and size.
    """
    rows = labelled.select(F.col(text_col).alias("text"), F.col(lang_col).alias("lang"), F.col(id_col).alias("id")).filter("text is not null and lang is not null")
    per_lang = {r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}
    languages = sorted(per_lang)
    if not languages:
        return Model([], "und", [], np.zeros(0), 1)
    rate = min(1.0, sample / sum(per_lang.values()))
    chosen = rows.filter((F.xxhash64(F.lit("train"), "id").bitwiseAND(F.lit((1 << 30) - 1))) < int(rate * (1 << 30)) + 1)
    grams = chosen.select("text", "lang").mapInArrow(tidy(_counted()), "lang string, size bigint, gram bigint, n bigint").groupBy("lang", "size", "gram").agg(F.sum("n").alias("n"))
    totals = grams.groupBy("lang", "size").agg(F.sum("n").alias("total"))
    shares = grams.join(F.broadcast(totals), ["lang", "size"]).select("lang", "gram", (F.col("n") / F.col("total")).alias("share")).filter(F.col("share") >= least_share).toArrow().to_pandas()
    top = shares.groupby("gram")["share"].transform("max")
    shares = shares[shares["share"] >= least_ratio * top]
    log_slots = max(12, int(np.ceil(np.log2(max(1, shares["gram"].nunique()) * 16))))
    masks, fill = [], []
    for at in range(0, len(languages), 63):
        some = languages[at : at + 63]
        plane = np.zeros(1 << log_slots, np.uint64)
        for bit, lang in enumerate(some):
            values = shares.loc[shares["lang"] == lang, "gram"].to_numpy().view(np.uint64)
            for slot in _slots(values, log_slots):
                plane[slot] |= np.uint64(1 << bit)
        fill += [np.count_nonzero(plane >> np.uint64(bit) & np.uint64(1)) / len(plane) for bit in range(len(some))]
        masks.append(plane.astype(np.uint8) if len(some) <= 8 else plane)
    return Model(languages, max(languages, key=lambda x: per_lang[x]), masks, np.array(fill) ** len(_PROBES), log_slots)


PREDICTED = ("lang_pred", "score", "known_share")


def _predicted(model: Model, text_at: int):
    """The prediction for every row, whose text is a field of the column `row`."""

    def run(batches):
        table = _letter_table()
        for batch in batches:
            for i, texts in _batches_of([x or "" for x in batch.column(0).field(text_at).cast(pa.string()).to_pylist()]):
                points, starts = _letters(texts, table)
                hits = np.zeros((len(model.languages), len(texts)))
                seen = np.zeros(len(texts))
                for n in SIZES:
                    grams, inner = _grams(points, n)
                    known = np.zeros(len(points), np.uint8)
                    known[: len(inner)] = inner
                    total = np.add.reduceat(known, starts, dtype=np.int64)
                    seen += total
                    for plane, masks in enumerate(model.masks):
                        kind = masks.dtype.type
                        found = np.where(inner, kind(~kind(0)), kind(0))
                        for slot in _slots(grams, model.log_slots):
                            found &= masks[slot]
                        mask = np.zeros(len(points), kind)
                        mask[: len(found)] = found
                        for bit in range(min(63, len(model.languages) - 63 * plane)):
                            x = 63 * plane + bit
                            got = np.add.reduceat((mask >> kind(bit)) & kind(1), starts, dtype=np.int64)
                            hits[x] += np.maximum(0, (got - total * model.false_positive[x]) / (1 - model.false_positive[x]))
                letters = np.add.reduceat(points != 32, starts, dtype=np.int64) > 0
                if len(model.languages):
                    best = np.argmax(hits, axis=0)
                    ordered = np.sort(hits, axis=0)
                    first, second = ordered[-1], ordered[-2] if len(ordered) > 1 else np.zeros(len(texts))
                    names = [model.languages[b] if f > 0 else model.fallback for b, f in zip(best, first, strict=True)]
                    names = [x if ok else "und" for x, ok in zip(names, letters, strict=True)]
                    score = np.where(letters & (first > 0), first / np.maximum(first + second, 1e-9), 0.0)
                    share = np.where(letters, np.minimum(1.0, first / np.maximum(seen, 1)), 0.0)
                else:
                    names, score, share = ["und"] * len(texts), np.zeros(len(texts)), np.zeros(len(texts))
                part = batch.slice(i, len(texts))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(names, pa.string()), pa.array(score), pa.array(share)], ["row", *PREDICTED])

    return run


def predicted_rows(docs: DataFrame, model: Model, *, text_col: str = "text") -> DataFrame:
    """row (all columns of docs), lang_pred, score (the winner's part of the two largest counts) and known_share (n-grams that the winner contains)."""
    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"))
    schema = rows.select("row", F.lit("").alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(0.0).alias("known_share")).schema
    return rows.mapInArrow(tidy(_predicted(model, docs.columns.index(text_col))), schema)


def predict(docs: DataFrame, model: Model, *, text_col: str = "text") -> DataFrame:
    """docs with lang_pred, score and known_share; a column of docs with one of these names comes back as <name>_given."""
    out = predicted_rows(docs, model, text_col=text_col)
    return out.select(*(F.col(f"row.`{c}`").alias(f"{c}_given" if c in PREDICTED else c) for c in docs.columns), *PREDICTED)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    model = train(docs.filter(crc_bucket("doc_id", 4) != 2))
    return predict(docs.select("doc_id", "text"), model).select("doc_id", (crc_bucket("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score", "known_share")
