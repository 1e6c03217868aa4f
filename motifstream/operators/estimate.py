"""The record that every estimator returns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def estimate_row(parts: list[DataFrame], value: Column, method: str, passes: int) -> DataFrame:
    """One row: method, estimate, parts, passes; `parts` are one-row tables whose columns `value` may use."""
    row = parts[0]
    for p in parts[1:]:
        row = row.crossJoin(p)
    names = row.columns
    pairs = [x for c in names for x in (F.lit(c), F.coalesce(F.col(c).cast("double"), F.lit(0.0)))]
    return row.select(F.lit(method).alias("method"), value.cast("double").alias("estimate"), F.create_map(*pairs).alias("parts"), F.lit(passes).alias("passes"))
