"""How good are results, and what did they cost?

``results`` are those of `run_topk`; ``ranking`` is the full exact one (`rank_all` without k), as the
true rank of a wrongly returned item may lie far behind k.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankprobe.session import small


def quality_of_runs(results: DataFrame, ranking: DataFrame, runs: DataFrame) -> DataFrame:
    """One row for each run (``run, k``) and query of the ranking; ``results`` have ``run`` too.

    precision = recall = share of the true top k that is returned (k, or all matches if fewer).
    tie_precision counts a returned item whose true score reaches the k-th. rank_distance: mean
    distance between returned and true rank. score_error: mean distance between the i-th returned
    and the i-th true score, in millionths, by true and by reported scores. short: fewer than k.
    """
    runs = small(runs)
    wanted = ranking.join(runs, F.col("rank") <= F.col("k")).select("run", "query_id", "rank", "true_u")
    truth = wanted.groupBy("run", "query_id").agg(F.count("*").alias("wanted"), F.min("true_u").alias("kth_u"))
    place = ranking.select("query_id", "item_id", F.col("rank").alias("true_rank"), "true_u")
    at_rank = wanted.withColumnRenamed("true_u", "exact_u")
    rows = results.select("run", "query_id", "rank", "item_id", "worst_u").join(place, ["query_id", "item_id"], "left").join(at_rank, ["run", "query_id", "rank"], "left").join(truth, ["run", "query_id"]).join(runs, "run")
    mine = rows.groupBy("run", "query_id").agg(
        F.count("*").alias("returned"),
        F.sum(F.when(F.col("true_rank") <= F.col("k"), 1).otherwise(0)).alias("hits"),
        F.sum(F.when(F.col("true_u") >= F.col("kth_u"), 1).otherwise(0)).alias("tie_hits"),
        F.avg(F.abs(F.col("rank") - F.col("true_rank"))).alias("rank_distance"),
        F.avg(F.abs(F.col("true_u") - F.col("exact_u"))).alias("score_error"),
        F.avg(F.abs(F.col("worst_u") - F.col("exact_u"))).alias("reported_error"),
    )
    share = lambda c: F.round(F.coalesce(F.col(c), F.lit(0)) / F.col("wanted"), 6)
    return truth.join(mine, ["run", "query_id"], "left").select("run", "query_id", share("hits").alias("precision"), share("hits").alias("recall"), share("tie_hits").alias("tie_precision"), F.round("rank_distance", 6).alias("rank_distance"), F.round("score_error", 6).alias("score_error"), F.round("reported_error", 6).alias("reported_error"), (F.coalesce("returned", F.lit(0)) < F.col("wanted")).alias("short"))


def quality(results: DataFrame, ranking: DataFrame, k: int) -> DataFrame:
    """`quality_of_runs` for a single run: one row for each query of the ranking."""
    runs = results.sparkSession.createDataFrame([("one", k)], "run string, k int")
    return quality_of_runs(results.withColumn("run", F.lit("one")), ranking, runs).drop("run")


def totals(stats: DataFrame, *by: str) -> DataFrame:
    """Costs over all queries: accesses, lookups, time, the greatest queue."""
    return stats.groupBy(*by, "strategy", "predictor").agg(F.count("*").alias("queries"), F.sum("accesses").alias("accesses"), F.sum("lookups").alias("lookups"), F.sum("elapsed_ms").alias("elapsed_ms"), F.max("peak_queue").alias("peak_queue"), F.sum("predictor_calls").alias("predictor_calls"))


def macro(measures: DataFrame, *by: str) -> DataFrame:
    """Averages over queries, each counting once."""
    return measures.groupBy(*by).agg(*(F.round(F.avg(c), 6).alias(c) for c in ("precision", "tie_precision", "rank_distance", "score_error")))


def micro_precision(results: DataFrame, ranking: DataFrame, k: int) -> DataFrame:
    """Hits over all wanted results, so queries count by their results."""
    wanted = ranking.where(F.col("rank") <= k)
    hits = results.join(wanted.select("query_id", "item_id"), ["query_id", "item_id"], "left_semi").agg(F.count("*").alias("hits"))
    return wanted.agg(F.count("*").alias("wanted")).crossJoin(hits).select(F.round(F.col("hits") / F.col("wanted"), 6).alias("precision"))


def savings(summary: DataFrame, base: str = "exact_sorted") -> DataFrame:
    """Factors of the baseline's accesses and time over each strategy's."""
    b = F.broadcast(summary.where(F.col("strategy") == base).select(F.col("accesses").alias("a0"), F.col("elapsed_ms").alias("t0")))  # one row
    return summary.crossJoin(b).select("strategy", "predictor", "accesses", (F.col("a0") / F.col("accesses")).alias("access_factor"), (F.col("t0") / F.greatest("elapsed_ms", F.lit(1e-3))).alias("time_factor"))


def overheads(trace: DataFrame) -> DataFrame:
    """What each query's scan spent on predictions and queues."""
    return trace.groupBy("query_id").agg(F.max("predictor_calls").alias("predictor_calls"), F.max("groups_alive").alias("groups"), F.sum("dropped").alias("dropped"), F.max("queue_size").alias("queue"))
