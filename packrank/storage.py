"""Durable intermediate tables of driver loops."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; where that is unset (tests), a folder of our own."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    own = getattr(spark, "_packrank_loops", None)
    if own is None:
        own = spark._packrank_loops = tempfile.mkdtemp(prefix="packrank-loop-")
    return own


def durable(df: DataFrame) -> DataFrame:
    """Written as Parquet to the shared folder and read back: lineage ends and a lost executor loses nothing."""
    path = f"{shared_dir(df.sparkSession)}/t-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
