"""Queries as rows, and their binding to lists.

A query is ``query_id, ordinal, list_id, weight``, one row for each condition; a dimension that a
query does not care about has no row. Ordinals count from 0.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Rows of a query table that may be broadcast; a larger one is joined by a shuffle.
BROADCAST_QUERIES = 1_000_000
MOST_DIMENSIONS = 62


def numbered(pairs: DataFrame) -> DataFrame:
    """Distinct ``query_id, list_id`` with ordinals in order of list_id and weight 1."""
    order = Window.partitionBy("query_id").orderBy("list_id")
    return pairs.select("query_id", "list_id").distinct().select("query_id", (F.row_number().over(order) - 1).cast("int").alias("ordinal"), "list_id", F.lit(1.0).alias("weight"))


def bind(lists: DataFrame, queries: DataFrame) -> DataFrame:
    """The entries that each query reads: ``query_id, ordinal, item_id, score_u, pos``.

    Weights other than 1 scale the scores; negative ones are refused, as bounds would not hold.
    """
    size, bad = queries.agg(F.count("*"), F.count(F.when((F.col("weight") < 0) | (F.col("ordinal") >= MOST_DIMENSIONS), 1))).first()
    if bad:
        raise ValueError("a weight is negative or a query has too many dimensions")
    asked = F.broadcast(queries) if size <= BROADCAST_QUERIES else queries
    scaled = F.when(F.col("weight") == 1, F.col("score_u")).otherwise(F.round(F.col("score_u") * F.col("weight")).cast("long"))
    return lists.join(asked, "list_id").select("query_id", "ordinal", "item_id", scaled.alias("score_u"), "pos")
