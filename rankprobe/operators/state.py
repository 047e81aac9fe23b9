"""The state of scans at given steps, as relations.

``upto`` has ``query_id, t``: the steps at which a query is looked at. Everything here is a join
of the feed with those steps and aggregates over it, so it needs no order of execution; it is
meant for reports, for strategies without memory, and for checking the other engines.
"""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankprobe.session import ship_code


def seen_until(feed: DataFrame, upto: DataFrame) -> DataFrame:
    return feed.join(upto, "query_id").where("step <= t")


def worst_scores(feed: DataFrame, upto: DataFrame) -> DataFrame:
    """``query_id, t, item_id, worst_u, seen``: sum of the scores met, and which lists they came from."""
    return seen_until(feed, upto).groupBy("query_id", "t", "item_id").agg(F.sum("score_u").alias("worst_u"), F.bit_or(F.expr("shiftleft(1L, ordinal)")).alias("seen"))


def high_bounds(feed: DataFrame, upto: DataFrame) -> DataFrame:
    """``query_id, t, ordinal, high_u``: the most that an unread entry of each list can score.

    The last score read; the first score where nothing is read; 0 once the list is exhausted.
    """
    read = F.col("step") <= F.col("t")
    rows = feed.join(upto, "query_id").groupBy("query_id", "t", "ordinal").agg(F.count("*").alias("n"), F.count(F.when(read, 1)).alias("done"), F.min(F.when(read, F.col("score_u"))).alias("last"), F.max("score_u").alias("first"))
    return rows.select("query_id", "t", "ordinal", F.when(F.col("done") == F.col("n"), 0).otherwise(F.coalesce("last", "first")).alias("high_u"))


def virtual_bound(highs: DataFrame) -> DataFrame:
    """``query_id, t, virtual_u``: the most that an item not met at all can reach."""
    return highs.groupBy("query_id", "t").agg(F.sum("high_u").alias("virtual_u"))


def remainders(masks: DataFrame, highs: DataFrame) -> DataFrame:
    """``query_id, t, seen, remainder_u``: what items of a mask can still gain; one row for each mask in use."""
    rows = masks.select("query_id", "t", "seen").distinct().join(highs, ["query_id", "t"])
    unseen = F.expr("shiftrightunsigned(seen, ordinal) & 1L = 0")
    return rows.groupBy("query_id", "t", "seen").agg(F.sum(F.when(unseen, F.col("high_u")).otherwise(0)).alias("remainder_u"))


def best_scores(worst: DataFrame, highs: DataFrame) -> DataFrame:
    """Adds ``best_u``; worst_u <= true score <= best_u holds at every step."""
    return worst.join(remainders(worst, highs), ["query_id", "t", "seen"]).withColumn("best_u", F.col("worst_u") + F.col("remainder_u")).drop("remainder_u")


def top_k(worst: DataFrame, k: int) -> DataFrame:
    """The k best items at each step with ``rank``; ties go to the smaller item."""
    order = Window.partitionBy("query_id", "t").orderBy(F.desc("worst_u"), "item_id")
    return worst.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def min_k(worst: DataFrame, k: int) -> DataFrame:
    """``query_id, t, min_k_u``: the k-th best worst score, 0 until k items are met."""
    return top_k(worst, k).groupBy("query_id", "t").agg(F.when(F.count("*") == k, F.min("worst_u")).otherwise(0).alias("min_k_u"))


def groups(worst: DataFrame, highs: DataFrame, k: int) -> DataFrame:
    """Candidates outside the top k by the lists they were met in: size and best bound of each group."""
    order = Window.partitionBy("query_id", "t").orderBy(F.desc("worst_u"), "item_id")
    rest = best_scores(worst, highs).withColumn("rank", F.row_number().over(order)).where(F.col("rank") > k)
    return rest.groupBy("query_id", "t", "seen").agg(F.count("*").alias("size"), F.max("best_u").alias("top_best_u"))


def thresholds(worst: DataFrame, highs: DataFrame, k: int) -> DataFrame:
    """``query_id, t, min_k_u, virtual_u, threshold_u, stops``: the exact test of each step.

    The threshold is the greatest bound among items outside the top k and items not met; a scan may
    stop where it does not exceed min-k, and k items are there or all lists are read.
    """
    order = Window.partitionBy("query_id", "t").orderBy(F.desc("worst_u"), "item_id")
    ranked = best_scores(worst, highs).withColumn("rank", F.row_number().over(order))
    per = ranked.groupBy("query_id", "t").agg(F.max(F.when(F.col("rank") > k, F.col("best_u"))).alias("outside_u"), F.max(F.when(F.col("rank") == k, F.col("worst_u"))).alias("kth"))
    joined = virtual_bound(highs).join(per, ["query_id", "t"])
    threshold = F.greatest("virtual_u", F.coalesce("outside_u", F.lit(0)))
    enough = F.col("kth").isNotNull() | (F.col("virtual_u") == 0)
    return joined.select("query_id", "t", F.coalesce("kth", F.lit(0)).alias("min_k_u"), "virtual_u", threshold.alias("threshold_u"), ((threshold <= F.coalesce("kth", F.lit(0))) & enough).alias("stops"))


def stop_steps(tests: DataFrame, feed: DataFrame, condition=None) -> DataFrame:
    """``query_id, accesses``: the first tested step that stops the scan, or the last step."""
    first = tests.where("stops" if condition is None else condition).groupBy("query_id").agg(F.min("t").alias("first"))
    last = feed.groupBy("query_id").agg(F.max("step").alias("last"))
    return last.join(first, "query_id", "left").select("query_id", F.coalesce("first", "last").alias("accesses"))


# --- all checkpoints of a scan at once: an entry is met at one checkpoint, so nothing is repeated for later ones ---


def at_checkpoint(feed: DataFrame, period: int) -> DataFrame:
    """Adds ``t``: the first checkpoint (see `plans.schedule.checkpoints`) that has read the entry."""
    last = feed.groupBy("query_id").agg(F.max("step").alias("last"))
    return feed.join(last, "query_id").withColumn("t", F.least(F.ceil(F.col("step") / period) * period, "last")).drop("last")


def high_bounds_along(met: DataFrame) -> DataFrame:
    """`high_bounds` at all checkpoints of the entries of `at_checkpoint`: the lowest score so far of each list.

    Windows run over the checkpoints of a query's list, not over its entries.
    """
    own = met.groupBy("query_id", "ordinal", "t").agg(F.count("*").alias("n"), F.min("score_u").alias("low"))
    whole = met.groupBy("query_id", "ordinal").agg(F.count("*").alias("length"), F.max("score_u").alias("first"))
    grid = met.select("query_id", "t").distinct().join(whole, "query_id").join(own, ["query_id", "ordinal", "t"], "left")
    upto = Window.partitionBy("query_id", "ordinal").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    done = F.coalesce(F.sum("n").over(upto), F.lit(0))
    return grid.select("query_id", "t", "ordinal", F.when(done == F.col("length"), 0).otherwise(F.coalesce(F.min("low").over(upto), "first")).alias("high_u"))


def running_worst(met: DataFrame) -> DataFrame:
    """``query_id, t, item_id, worst_u``: an item's worst score at each checkpoint that met it; an item's entries only."""
    gains = met.groupBy("query_id", "item_id", "t").agg(F.sum("score_u").alias("gain"))
    upto = Window.partitionBy("query_id", "item_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    return gains.select("query_id", "t", "item_id", F.sum("gain").over(upto).alias("worst_u"))


def min_k_along(met: DataFrame, worst: DataFrame, k: int) -> DataFrame:
    """``query_id, t, min_k_u`` from the first checkpoint with k items on, where ``worst`` has a row whenever an item's score rose.

    Scores only rise, so an item outside the best k returns by a row of its own: the best k so far and
    those of a checkpoint give the next best k. A task holds the k best rows of each checkpoint of a query.
    """
    ship_code(worst.sparkSession)
    order = Window.partitionBy("query_id", "t").orderBy(F.desc("worst_u"), "item_id")
    heads = worst.withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= k).drop("_r")
    risen = heads.groupBy("query_id").applyInPandas(lambda rows: _running_min_k(rows, k), "query_id int, t long, min_k_u long")
    upto = Window.partitionBy("query_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    every = met.select("query_id", "t").distinct().join(risen, ["query_id", "t"], "left")  # min-k stays where no score rose
    return every.select("query_id", "t", F.max("min_k_u").over(upto).alias("min_k_u")).where("min_k_u is not null")


def _running_min_k(rows: pd.DataFrame, k: int) -> pd.DataFrame:
    rows = rows.sort_values("t")
    best, out = {}, []
    items, scores, steps = rows.item_id.tolist(), rows.worst_u.tolist(), rows.t.tolist()
    least = None  # the k-th best score, once there are k
    for n, (item, score, t) in enumerate(zip(items, scores, steps, strict=True)):
        if least is None or score > least:
            best[item] = score
            if len(best) > k:
                best = dict(heapq.nlargest(k, best.items(), key=lambda x: x[1]))
            least = min(best.values()) if len(best) == k else None
        if least is not None and (n + 1 == len(steps) or steps[n + 1] != t):
            out.append((t, least))
    return pd.DataFrame({"query_id": rows.query_id.iloc[0], "t": [t for t, _ in out], "min_k_u": [m for _, m in out]})
