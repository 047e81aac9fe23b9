"""Lists and results to and from other file formats, with explicit schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rankprobe.schemas import checked, struct


def write_as(df: DataFrame, path: str, kind: str = "parquet") -> None:
    """Parquet, ORC, CSV (with a header) or JSON lines."""
    writer = df.write.mode("overwrite")
    (writer.option("header", True) if kind == "csv" else writer).format(kind).save(path)


def read_as(spark: SparkSession, path: str, schema: str, kind: str = "parquet") -> DataFrame:
    """Nothing is inferred: the schema is given and checked."""
    reader = spark.read.schema(struct(schema)).format(kind)
    return checked((reader.option("header", True) if kind == "csv" else reader).load(path), schema)


def write_bucketed(lists: DataFrame, table: str, buckets: int = 16) -> None:
    """A table bucketed and sorted by list, so joins on list_id need no shuffle of it."""
    lists.write.mode("overwrite").bucketBy(buckets, "list_id").sortBy("list_id", "pos").format("parquet").saveAsTable(table)
