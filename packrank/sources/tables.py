"""Readers and writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_foreign(spark: SparkSession, path: str, kind: str, schema: str, **options) -> DataFrame:
    """csv, json, orc, parquet or text; the schema is given, never guessed."""
    if kind not in ("csv", "json", "orc", "parquet", "text"):
        raise ValueError(f"unknown kind {kind}")
    return spark.read.schema(schema).options(**options).format(kind).load(path)


def load_jdbc(spark: SparkSession, url: str, relation: str, column: str, low: int, high: int, parts: int = 32) -> DataFrame:
    """A relation of a database, read in ranges of a number column."""
    return spark.read.format("jdbc").options(url=url, dbtable=relation, partitionColumn=column, lowerBound=low, upperBound=high, numPartitions=parts).load()


def write_answers(df: DataFrame, path: str, kind: str = "parquet") -> None:
    df.write.mode("overwrite").format(kind).save(path)
