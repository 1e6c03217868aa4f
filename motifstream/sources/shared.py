"""Tables in the folder that all executors share: they cut lineage and survive lost executors."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession, tag: str) -> str:
    """A new place below spark.checkpoint.dir; only local runs without that setting use a temporary folder."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="motifstream-")
    return f"{base}/motifstream/{tag}-{uuid.uuid4().hex}"


def settled(df: DataFrame, tag: str = "table") -> DataFrame:
    """The table written once, for plans that read it in several branches; a table that is settled already stays as it is."""
    if getattr(df, "_settled", False):
        return df
    path = shared_folder(df.sparkSession, tag)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._settled = True
    return out
