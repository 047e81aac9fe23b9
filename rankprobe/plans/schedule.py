"""Orders in which a query's lists are read: a cursor over several lists as a ``step`` column."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankprobe.lists import ranked
from rankprobe.session import small


def lengths_of(rows: DataFrame) -> DataFrame:
    """``query_id, lengths``: entries of each list of a query by ordinal, from ``query_id, ordinal, n``."""
    own = rows.groupBy("query_id").agg(F.map_from_entries(F.collect_list(F.struct("ordinal", F.col("n").cast("long")))).alias("n"), F.max("ordinal").alias("last"))  # a query's lists
    return own.select("query_id", F.transform(F.sequence(F.lit(0), "last"), lambda i: F.coalesce(F.element_at("n", i), F.lit(0).cast("long"))).alias("lengths"))


def turn_step(pos: Column, ordinal: Column, lengths: Column) -> Column:
    """Step of an entry where lists take turns and exhausted ones are left out: no order over entries is needed.

    Before it come all entries of earlier turns, and those of its own turn from lists before its own.
    """
    earlier = F.aggregate(lengths, F.lit(0).cast("long"), lambda a, n: a + F.least(n, pos - 1))
    same = F.aggregate(F.slice(lengths, F.lit(1), ordinal + 1), F.lit(0).cast("long"), lambda a, n: a + F.when(n >= pos, 1).otherwise(0))
    return (earlier + same).cast("long")


def schedule(feed: DataFrame, kind: str = "round_robin", lengths: DataFrame | None = None) -> DataFrame:
    """Adds ``step``, from 1 in each query.

    round_robin: one entry of each list in turn, exhausted lists left out; computed from an entry's
    position and the lists' lengths, so a feed of the lists' heads gets the steps of the whole one
    if their ``lengths`` are given. merged: in descending score over all lists of a query.
    """
    if kind == "merged":
        return ranked(feed, "query_id", [F.desc("score_u"), F.col("ordinal"), F.col("pos")], "step")
    if kind != "round_robin":
        raise ValueError(f"unknown order {kind}")
    if lengths is None:
        lengths = lengths_of(feed.groupBy("query_id", "ordinal").agg(F.count("*").alias("n")))
    step = turn_step(F.col("pos"), F.col("ordinal"), F.col("lengths"))
    return feed.join(small(lengths), "query_id").withColumn("step", step).drop("lengths")


def checkpoints(feed: DataFrame, period: int) -> DataFrame:
    """``query_id, t``: every period-th step of a query, and its last step."""
    last = feed.groupBy("query_id").agg(F.max("step").alias("last"))
    every = last.select("query_id", "last", F.explode(F.sequence(F.lit(1).cast("long"), F.ceil(F.col("last") / period))).alias("i"))
    return every.select("query_id", F.least(F.col("i") * period, F.col("last")).alias("t"))
