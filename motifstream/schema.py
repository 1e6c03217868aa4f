"""Declared shapes of the tables that methods exchange."""

from __future__ import annotations

from pyspark.sql import DataFrame

EDGES = ("u bigint", "v bigint")
ESTIMATE = "method string, estimate double, parts map<string,double>, passes int"


def require(df: DataFrame, *columns: str) -> DataFrame:
    """df, if it has exactly these columns and types in some order."""
    want, got = {tuple(c.split()) for c in columns}, set(df.dtypes)
    if want != got:
        raise ValueError(f"expected {sorted(want)}, got {sorted(got)}")
    return df
