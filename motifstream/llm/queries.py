"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, html_extract, language_id, license_scan, line_quality, ngram_join, packing, pii, substring_dedup, url_rules


def _pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {
    "op1_language_id": language_id.query,
    "op2_html_extraction": html_extract.query,
    "op3_pii_sanitisation": pii.query,
    "op4_decontamination": decontaminate.query,
    "op5_best_fit_packing": packing.query,
    "op6_url_rules": url_rules.query,
    "op7_license_scan": license_scan.query,
    "op8_ngram_jaccard_join": ngram_join.query,
    "op9_line_quality": line_quality.query,
    "op10_substring_dedup": substring_dedup.query,
    "pipeline": _pipeline,
}

#: Where SQL can express the whole result; the others are tested against brute force.
ORACLE_SQL: dict[str, str] = {"op6_url_rules": url_rules.ORACLE}
