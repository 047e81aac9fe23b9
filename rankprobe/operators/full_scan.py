"""Ground truth: score everything, rank, keep k."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def totals(feed: DataFrame, aggregate: str = "sum") -> DataFrame:
    """``query_id, item_id, true_u``; aggregate is sum (weights and products are folded into scores) or max."""
    return feed.groupBy("query_id", "item_id").agg({"sum": F.sum, "max": F.max}[aggregate]("score_u").alias("true_u"))


def rank_all(feed: DataFrame, k: int | None = None, aggregate: str = "sum") -> DataFrame:
    """``query_id, rank, item_id, true_u``, ties to the smaller item.

    With k the rank filter is planned as a group limit, so each task sends k rows of a query on.
    """
    order = Window.partitionBy("query_id").orderBy(F.desc("true_u"), "item_id")
    ranked = totals(feed, aggregate).withColumn("rank", F.row_number().over(order))
    return (ranked if k is None else ranked.where(F.col("rank") <= k)).select("query_id", "rank", "item_id", "true_u")
