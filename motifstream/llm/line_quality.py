"""Line-first cleaning: lines are judged one by one, then documents by what is left; DataFrame functions only.

A line fails as navigation (mostly separators between short items), as boilerplate (a phrase of
page furniture), or for its punctuation (too many symbols, or only a few words with no end of sentence).
Failing lines are removed. A document is rejected if it lost more than `most_lost` of its word characters, or by
the base rules: fewer than `least_words` words, or more than `most_repeated` of them in repeated five-word windows.

Null or empty text: no words, rejected. Repeated rows are judged one by one. Long texts are processed whole.
All is computed inside the row, so that no key can become hot.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read_table

#: Phrases of page furniture; fixed values.
FURNITURE = (
    "accept all cookies", "all rights reserved", "back to top", "click here", "cookie policy", "enable javascript", "forgot your password",
    "lorem ipsum", "powered by", "privacy policy", "read more", "share on facebook", "sign up for our newsletter", "skip to content", "terms of use",
)
_SPACE = "[\\x20\\x09-\\x0D]"
_SYMBOLS = "#*$%&|<>"


def _let(value: Column, body) -> Column:
    """body(value), with the value computed once."""
    return F.transform(F.array(value), body)[0]


def _without(text: Column, symbols: str) -> Column:
    for s in symbols:
        text = F.replace(text, F.lit(s), F.lit(""))
    return text


def words_of(text: Column) -> Column:
    trimmed = F.regexp_replace(text, f"^{_SPACE}+|{_SPACE}+$", "")
    return _let(trimmed, lambda t: F.when(t == "", F.array().cast("array<string>")).otherwise(F.split(t, f"{_SPACE}+")))


def repeated_words(words: Column, k: int = 5) -> Column:
    """Words covered by k-word windows that stand twice or more, the first included."""

    def covered(hashes: Column) -> Column:
        def from_sorted(s: Column) -> Column:
            twice = F.filter(s, lambda x, j: (x["h"] == F.get(s, j - 1)["h"]) | F.coalesce(x["h"] == F.get(s, j + 1)["h"], F.lit(False)))
            places = F.sort_array(F.transform(twice, lambda x: x["i"]))
            start = F.struct(F.lit(0).alias("end"), F.lit(0).alias("n"))
            return F.aggregate(places, start, lambda a, i: F.struct((i + k).alias("end"), (a["n"] + i + k - F.greatest(i, a["end"])).alias("n")), lambda a: a["n"])

        return _let(F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i")))), from_sorted)

    def from_words(w: Column) -> Column:
        hashes = F.transform(F.sequence(F.lit(0), F.size(w) - k), lambda i: F.xxhash64(*[F.get(w, i + j) for j in range(k)]))
        return F.when(F.size(w) < k, 0).otherwise(_let(hashes, lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), 0).otherwise(covered(h))))

    return _let(words, from_words)


def line_passes(line: Column) -> Column:
    """Whether a line with a word stays."""
    items = F.size(F.split(line, f"{_SPACE}+"))
    marks = F.length(line) - F.length(_without(line, _SYMBOLS + "»•·"))
    bars = F.length(line) - F.length(_without(line, "|»•·>"))
    navigation = (bars >= 3) & (bars * 4 >= items)
    boilerplate = F.lower(line).rlike("|".join(FURNITURE))
    symbols = marks * 5 > F.length(line)
    fragment = (items < 3) & ~line.rlike("[.!?:;…。！？\"'”’)]\\s*$")
    return ~(navigation | boilerplate | symbols | fragment)


def clean_lines(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", least_words: int = 10, most_repeated: float = 0.2, most_lost: float = 0.5) -> DataFrame:
    """doc_id, the base counts, base_failed, kept, lost (share of word characters) and cleaned (text of the lines that stay)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    base = docs.select(F.col(id_col).alias("doc_id"), text.alias("_text"))
    counts = _let(words_of(F.col("_text")), lambda w: F.struct(F.size(w).alias("n_words"), F.length(F.array_join(w, "")).alias("word_chars"), repeated_words(w).alias("n_repeat_words")))

    def of_lines(lines: Column) -> Column:
        return F.struct((F.size(lines) - F.size(F.array_distinct(lines))).alias("n_dup_lines"), F.filter(lines, line_passes).alias("stay"))

    lines = _let(F.filter(F.split("_text", "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]")), of_lines)
    marks = F.length("_text") - F.length(_without(F.col("_text"), _SYMBOLS))
    out = base.select("doc_id", counts.alias("_c"), lines.alias("_l"), marks.alias("_marks"))
    out = out.select("doc_id", *(F.col(f"_c.{c}").cast("bigint").alias(c) for c in ("n_words", "word_chars")), F.col("_marks").cast("bigint").alias("n_symbols"), F.col("_l.n_dup_lines").cast("bigint").alias("n_dup_lines"), F.col("_c.n_repeat_words").cast("bigint").alias("n_repeat_words"), F.array_join("_l.stay", "\n").alias("cleaned"))
    failed = (F.col("n_words") < least_words) | (F.col("n_repeat_words") * 100 > F.col("n_words") * int(most_repeated * 100))
    lost = 1 - F.length(F.regexp_replace("cleaned", f"{_SPACE}+", "")) / F.greatest("word_chars", F.lit(1))
    out = out.withColumn("base_failed", failed).withColumn("lost", lost)
    return out.withColumn("kept", ~F.col("base_failed") & (F.col("lost") <= most_lost)).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "lost", "cleaned")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return clean_lines(read_table(spark, sf_dir, "documents")).drop("cleaned")
