"""Strategies without memory as relations: their stop depends on the state at a step alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankprobe.operators import state
from rankprobe.plans.schedule import checkpoints


def exact_sorted(feed: DataFrame, k: int, period: int) -> tuple[DataFrame, DataFrame]:
    """(results, accesses) of the exact scan, looked at every ``period`` accesses."""
    upto = checkpoints(feed, period)
    tests = state.thresholds(state.worst_scores(feed, upto), state.high_bounds(feed, upto), k)
    stops = state.stop_steps(tests, feed)
    return results_at(feed, stops, k), stops


def results_at(feed: DataFrame, stops: DataFrame, k: int) -> DataFrame:
    """The top k of each query at the step where it stops."""
    worst = state.worst_scores(feed, stops.select("query_id", F.col("accesses").alias("t")))
    return state.top_k(worst, k).select("query_id", "rank", "item_id", "worst_u")


def exact_random_accesses(feed: DataFrame, k: int, period: int) -> DataFrame:
    """``query_id, accesses, lookups``: totals are known at an item's first sight; stop at sum of highs <= min-k."""
    met = state.at_checkpoint(feed, period)
    total = met.groupBy("query_id", "item_id").agg(F.sum("score_u").alias("total_u"), F.min("step").alias("first"), F.min("t").alias("t"))
    worst = total.select("query_id", "t", "item_id", F.col("total_u").alias("worst_u"))
    tests = state.virtual_bound(state.high_bounds_along(met)).join(state.min_k_along(met, worst, k), ["query_id", "t"])
    stops = state.stop_steps(tests, feed, F.expr("virtual_u <= min_k_u"))
    lists = feed.groupBy("query_id").agg(F.countDistinct("ordinal").alias("m"))
    seen = stops.join(total, "query_id").where("first <= accesses").groupBy("query_id", "accesses").agg(F.count("*").alias("met"))
    return seen.join(lists, "query_id").select("query_id", "accesses", (F.col("met") * (F.col("m") - 1)).alias("lookups"))


def uniform_tail_2(delta_u, a_u, b_u):
    """Tail of the sum of two scores spread over [0, a] and [0, b], as a column; arguments in millionths."""
    d, a, b = delta_u / 1e6, F.least(a_u, b_u) / 1e6, F.greatest(a_u, b_u) / 1e6
    below = F.when(d <= a, d * d / 2 / (a * b)).when(d <= b, (d - a / 2) / b).otherwise(1 - F.pow(a + b - d, F.lit(2.0)) / 2 / (a * b))
    single = F.when(d >= b, 0.0).otherwise((b - d) / b)
    return F.when(d <= 0, 1.0).when(d >= a + b, 0.0).when(a == 0, single).otherwise(1 - below)


def uniform_tail(delta_u, highs_u):
    """Tail of the sum of scores spread over [0, high] for each high of an array, by inclusion and exclusion; 2^t terms."""
    d = delta_u / 1e6
    highs = F.transform(F.filter(highs_u, lambda h: h > 0), lambda h: h / 1e6)
    t = F.size(highs)
    none = F.array(F.struct(F.lit(0.0).alias("s"), F.lit(1.0).alias("sign")))
    subsets = F.aggregate(highs, none, lambda found, h: F.concat(found, F.transform(found, lambda x: F.struct((x["s"] + h).alias("s"), (-x["sign"]).alias("sign")))))
    below = F.aggregate(subsets, F.lit(0.0), lambda a, x: a + x["sign"] * F.pow(F.greatest(F.lit(0.0), d - x["s"]), t))
    size = F.aggregate(highs, F.lit(1.0), lambda a, h: a * h) * F.factorial(t)
    total = F.aggregate(highs, F.lit(0.0), lambda a, h: a + h)
    return F.when(d <= 0, 1.0).when(d >= total, 0.0).otherwise(F.least(F.lit(1.0), F.greatest(F.lit(0.0), 1 - below / size)))


def unseen_only_uniform(feed: DataFrame, k: int, period: int, eps: float) -> tuple[DataFrame, DataFrame]:
    """(results, accesses) of queries that stop once an item not met is unlikely to qualify; any number of lists."""
    met = state.at_checkpoint(feed, period)
    highs = state.high_bounds_along(met).groupBy("query_id", "t").agg(F.array_sort(F.collect_list("high_u")).alias("highs_u"))  # a query's lists
    two = uniform_tail_2(F.col("min_k_u"), F.get("highs_u", F.lit(0)), F.get("highs_u", F.lit(1)))
    p = F.when(F.size("highs_u") == 2, two).otherwise(uniform_tail(F.col("min_k_u"), F.col("highs_u")))
    tests = highs.join(state.min_k_along(met, state.running_worst(met), k), ["query_id", "t"]).withColumn("p", p)
    stops = state.stop_steps(tests, feed, F.expr(f"p < {eps}"))
    return results_at(feed, stops, k), stops
