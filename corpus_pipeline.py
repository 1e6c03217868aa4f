"""A training corpus from `documents`: language, near duplicates, benchmark leaks, personal data, packing.

Each stage reads what the stage before it has written. All but the last return the columns of `documents`.
"""

from __future__ import annotations

from functools import wraps

from pyspark.sql import DataFrame, SparkSession

from motifstream.llm import decontaminate, language_id, ngram_join, packing, pii
from motifstream.llm.common import Scratch, crc_bucket, read_table, shrink_executors

#: A text stays if this part of its n-grams belongs to the language found.
LEAST_KNOWN = 0.2


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts of a learned language; without labels to learn from, all texts with a letter go on as they are."""
    model = language_id.train(docs.filter(crc_bucket("doc_id", 4) != 2))
    if not model.languages:
        return docs
    named = language_id.predicted_rows(docs, model)
    return named.filter(f"lang_pred <> 'und' and known_share >= {LEAST_KNOWN}").select("row.*")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return ngram_join.one_per_class(docs)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.drop_leaking(docs, read_table(spark, sf_dir, "benchmark"))


def mask_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pii.sanitise(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, packing.default_tokenizer())


def rested(stage):
    """A stage that begins with the executors' heaps given back."""

    @wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        shrink_executors(spark)
        return stage(spark, docs, sf_dir)

    return run


STAGES = [
    ("language id", rested(keep_known_languages)),
    ("n-gram jaccard join", rested(drop_near_duplicates)),
    ("benchmark decontamination", rested(drop_benchmark_leaks)),
    ("pii", rested(mask_personal_data)),
    ("best-fit packing", rested(pack_sequences)),
]

#: Edit distances, Bloom filters and packing are beyond SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, store = read_table(spark, sf_dir, "documents"), Scratch(spark, "pipeline")
    for i, (_, stage) in enumerate(STAGES):
        docs = store.keep(stage(spark, docs, sf_dir), f"stage-{i}")
    return docs
