"""Index lists: local scores of items for one elementary condition, in descending order.

Every list table has ``list_id string, item_id long, score_u long, pos long``. Scores are kept in
whole millionths, so sums do not depend on the order of addition; ``pos`` counts from 1.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rankprobe.session import materialise, small

UNIT = 1_000_000


def micro(score: Column) -> Column:
    """A score in [0, 1] (or a sum of such) as whole millionths."""
    return F.round(score * UNIT).cast("long")


def ranked(rows: DataFrame, group: str, order: list, name: str) -> DataFrame:
    """Adds ``name``: a row's place, from 1, among the rows of its group in the given order (a total one).

    No task holds a whole group: rows are range-partitioned by group and order, sorted and written
    with a running number, and the number that a group has in each partition (a row for each group
    and partition) tells where its rows there begin. A group with a null key is one group.
    """
    dealt = rows.repartitionByRange(group, *order).sortWithinPartitions(group, *order)
    held = materialise(dealt.withColumn("_at", F.monotonically_increasing_id()), "ranked").withColumn("_part", F.shiftright("_at", 33))
    parts = held.groupBy(F.col(group).alias("_group"), "_part").agg(F.count("*").alias("_n"), F.min("_at").alias("_first"))
    before = Window.partitionBy("_group").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    begins = parts.select("_group", F.col("_part").alias("_own"), (F.coalesce(F.sum("_n").over(before), F.lit(0)) - F.col("_first") + 1).alias("_shift"))
    placed = held.join(small(begins), F.col(group).eqNullSafe(F.col("_group")) & (F.col("_part") == F.col("_own")))
    return placed.select(*rows.columns, (F.col("_at") + F.col("_shift")).cast("long").alias(name))


def positioned(scores: DataFrame) -> DataFrame:
    """Adds ``pos`` to ``list_id, item_id, score_u``; ties go to the smaller item. Lists may have any length."""
    return ranked(scores.select("list_id", "item_id", "score_u"), "list_id", [F.desc("score_u"), F.col("item_id")], "pos")
