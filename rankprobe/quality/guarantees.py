"""What a bound on each candidate's miss says of a whole result."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def precision_pmf(spark: SparkSession, k: int, miss: float) -> DataFrame:
    """``r, p``: probability that r of k results are right, if each is missed with probability ``miss``."""
    logs = [math.lgamma(k + 1) - math.lgamma(r + 1) - math.lgamma(k - r + 1) for r in range(k + 1)]
    rows = spark.createDataFrame([(r, c) for r, c in enumerate(logs)], "r int, choose double")
    return rows.select("r", F.round(F.exp(F.col("choose") + F.col("r") * math.log1p(-miss) + (k - F.col("r")) * math.log(miss)), 9).alias("p"))


def expected_precision(miss: float) -> float:
    return 1 - miss


def precision_tail(spark: SparkSession, k: int, miss: float) -> DataFrame:
    """``share, hoeffding, relative_entropy``: bounds on the probability of a precision of at most ``share``.

    Defined below the mean, 1 - miss; both exceed the exact tail.
    """
    share, mean = F.col("r") / k, 1 - miss
    below = spark.range(k).select(F.col("id").cast("int").alias("r")).where(F.col("r") < k * mean)
    entropy = F.when(F.col("r") == 0, F.lit(-math.log(miss))).otherwise(share * F.log(share / mean) + (1 - share) * F.log((1 - share) / miss))
    return below.select("r", F.round(F.exp(-2 * k * (mean - share) * (mean - share)), 9).alias("hoeffding"), F.round(F.exp(-k * entropy), 9).alias("relative_entropy"))


def wanted_results(members: DataFrame, k: int) -> DataFrame:
    """``query_id, k``: results that each query can have, k or all its items if fewer; of ``query_id, item_id``."""
    return members.groupBy("query_id").agg(F.least(F.lit(k).cast("long"), F.count_distinct("item_id")).cast("int").alias("k"))


def precision_pmf_of(wanted: DataFrame, miss: float) -> DataFrame:
    """``query_id, k, r, p``: `precision_pmf` for each query's own number of results, at most 20 (20! is the last exact long)."""
    rows = wanted.select("query_id", "k", F.explode(F.sequence(F.lit(0), F.col("k"))).alias("r"))
    choose = F.factorial("k") / (F.factorial("r") * F.factorial(F.col("k") - F.col("r")))
    return rows.select("query_id", "k", "r", F.round(choose * F.pow(F.lit(1 - miss), F.col("r")) * F.pow(F.lit(miss), F.col("k") - F.col("r")), 9).alias("p"))


def precision_tail_of(wanted: DataFrame, miss: float) -> DataFrame:
    """``query_id, k, r, hoeffding, relative_entropy``: `precision_tail` for each query's own number of results."""
    mean = 1 - miss
    below = wanted.select("query_id", "k", F.explode(F.sequence(F.lit(0), F.col("k"))).alias("r")).where(F.col("r") < F.col("k") * mean)
    share = F.col("r") / F.col("k")
    entropy = F.when(F.col("r") == 0, F.lit(-math.log(miss))).otherwise(share * F.log(share / mean) + (1 - share) * F.log((1 - share) / miss))
    return below.select("query_id", "k", "r", F.round(F.exp(-2 * F.col("k") * (mean - share) * (mean - share)), 9).alias("hoeffding"), F.round(F.exp(-F.col("k") * entropy), 9).alias("relative_entropy"))


def calibration(dropped: DataFrame, ranking: DataFrame, k: int, eps: float) -> DataFrame:
    """``run, dropped, missed, missed_share, eps``: of the items that predictions dropped (``run, query_id,
    item_id``, each counted once for a query), how many do belong to the true top k."""
    top = ranking.where(F.col("rank") <= k).select("query_id", "item_id", F.lit(1).alias("hit"))
    once = dropped.select("run", "query_id", "item_id").distinct().join(top, ["query_id", "item_id"], "left")
    return once.groupBy("run").agg(F.count("*").alias("dropped"), F.count("hit").alias("missed"), F.round(F.count("hit") / F.count("*"), 6).alias("missed_share"), F.lit(eps).alias("eps"))
