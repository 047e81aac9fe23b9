"""The given tables as DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables; Spark's own reader, so any store it knows will do."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
