"""Operators around the ranking: joins, sets, windows, cubes, strings, dates, arrays, JSON.

Each is a thin, tested use of the engine on the given tables, written so that filters and columns
reach the scans and no step gathers a group whose size the data decide.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankprobe.sources.tables import table


def as_of(left: DataFrame, right: DataFrame, key: str, time: str, value: str) -> DataFrame:
    """Each left row with the latest right ``value`` at or before its time, by one shuffle of both.

    Both sides are laid together in order and the last value seen is carried on; rows of one key go
    to one task, as an ordered lookup needs, but are streamed there.
    """
    a = left.select(key, time, F.lit(1).alias("side"), F.lit(None).cast(right.schema[value].dataType).alias("v"), F.struct(*left.columns).alias("row"))
    b = right.select(key, time, F.lit(0).alias("side"), F.col(value).alias("v"), F.lit(None).cast(a.schema["row"].dataType).alias("row"))
    order = Window.partitionBy(key).orderBy(time, "side").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionAll(b).withColumn("found", F.last("v", ignorenulls=True).over(order)).where("side = 1").select("row.*", F.col("found").alias(value))


def range_join(points: DataFrame, spans: DataFrame, at: str, low: str, high: str, width: float) -> DataFrame:
    """Points with the spans that hold them: spans are cut along a grid, so it is an equi-join on the cell."""
    cell = lambda c: F.floor(F.col(c) / width)
    cut = spans.withColumn("_cell", F.explode(F.sequence(cell(low), cell(high))))
    return points.withColumn("_cell", cell(at)).join(cut, "_cell").where((F.col(at) >= F.col(low)) & (F.col(at) <= F.col(high))).drop("_cell")


def semi_anti(spark: SparkSession, d: str) -> DataFrame:
    """Customers with and without an order above 300,000, by segment."""
    orders = table(spark, d, "orders").where("o_totalprice > 300000").select(F.col("o_custkey").alias("c_custkey"))
    customers = table(spark, d, "customer")
    count = lambda how, name: customers.join(orders, "c_custkey", how).groupBy("c_mktsegment").agg(F.count("*").alias(name))
    return count("left_semi", "with_order").join(count("left_anti", "without_order"), "c_mktsegment", "full")


def range_join_query(spark: SparkSession, d: str) -> DataFrame:
    """Parts by price bands that overlap."""
    bands = spark.range(20).select(F.col("id").alias("band"), (895 + 5 * F.col("id")).cast("double").alias("lo"), (905 + 5 * F.col("id")).cast("double").alias("hi"))
    return range_join(table(spark, d, "part").select("p_partkey", "p_retailprice"), bands, "p_retailprice", "lo", "hi", 5.0).groupBy("band").agg(F.count("*").alias("parts"))


def as_of_query(spark: SparkSession, d: str) -> DataFrame:
    """Each purchase with the value of the user's latest click before it."""
    events = table(spark, d, "events")
    kinds = [r[0] for r in events.select("event_type").distinct().orderBy("event_type").limit(2).collect()]
    a, b = (events.where(F.col("event_type") == k) for k in kinds)
    first = b.groupBy("user_id", "ts").agg(F.max("value").alias("before"))
    return as_of(a.select("event_id", "user_id", "ts"), first, "user_id", "ts", "before").select("event_id", F.round("before", 6).alias("before"))


def rollup(spark: SparkSession, d: str) -> DataFrame:
    lines = table(spark, d, "lineitem")
    return lines.rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(F.round("l_quantity").cast("long")).alias("quantity"))


def grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    table(spark, d, "orders").createOrReplaceTempView("rankprobe_orders")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, CAST(grouping(o_orderstatus) AS INT) AS all_status, count(*) AS n FROM rankprobe_orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")


def pivot(spark: SparkSession, d: str) -> DataFrame:
    lines = table(spark, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1)))
    return lines.select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


def unpivot(spark: SparkSession, d: str) -> DataFrame:
    return pivot(spark, d).unpivot("l_returnflag", ["f", "o"], "status", "n")


def window_frames(spark: SparkSession, d: str) -> DataFrame:
    orders = table(spark, d, "orders").select("o_custkey", "o_orderkey", F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))
    order = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return orders.select("o_orderkey", F.lag("cents").over(order).alias("before"), F.sum("cents").over(order.rowsBetween(-2, 0)).alias("last_three"), F.dense_rank().over(Window.partitionBy("o_custkey").orderBy(F.desc("cents"))).alias("rank"), F.ntile(3).over(order).alias("third"))


def set_ops(spark: SparkSession, d: str) -> DataFrame:
    customers, suppliers = table(spark, d, "customer").select(F.col("c_nationkey").alias("n")), table(spark, d, "supplier").select(F.col("s_nationkey").alias("n"))
    tag = lambda rows, name: rows.select(F.lit(name).alias("what"), F.col("n").cast("int").alias("n"))
    return tag(customers.intersect(suppliers), "both").unionAll(tag(customers.distinct().exceptAll(suppliers.distinct()), "customers"))


def strings(spark: SparkSession, d: str) -> DataFrame:
    parts = table(spark, d, "part")
    return parts.select("p_partkey", F.upper(F.substring("p_name", 1, 5)).alias("head"), F.levenshtein("p_name", "p_type").alias("distance"), F.md5("p_brand").alias("digest"), F.regexp_replace("p_name", "[aeiou]", "").alias("bare"))


def dates(spark: SparkSession, d: str) -> DataFrame:
    orders = table(spark, d, "orders")
    return orders.groupBy(F.year("o_orderdate").alias("year"), F.quarter("o_orderdate").alias("quarter")).agg(F.count("*").alias("n"), F.max(F.date_diff(F.lit("2000-01-01").cast("date"), F.col("o_orderdate").cast("date"))).alias("age"))


def recency(at: Column, now: Column, tau_days: float) -> Column:
    """1 now, falling by e in each tau."""
    return F.exp(-(F.unix_micros(now) - F.unix_micros(at)) / 86_400e6 / tau_days)


def recency_list(spark: SparkSession, d: str) -> DataFrame:
    """Users by how lately they were seen, as a list of scores."""
    events = table(spark, d, "events")
    seen = events.groupBy("user_id").agg(F.max("ts").alias("seen"))
    return seen.select(F.lit("recent").alias("list_id"), F.col("user_id").alias("item_id"), F.round(recency(F.col("seen").cast("timestamp_ltz"), F.lit("2024-02-01 00:00:00").cast("timestamp_ltz"), 30.0) * 1_000_000).cast("long").alias("score_u"))


def arrays(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.round(x.cast("double") * 1000).cast("long")).alias("v"))
    return rows.select("vec_id", F.aggregate("v", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.array_max("v").alias("top"), F.size(F.filter("v", lambda x: x > 0)).alias("positive"), F.element_at("v", -1).alias("last"))


def json(spark: SparkSession, d: str) -> DataFrame:
    events = table(spark, d, "events").select("event_type", F.from_json("props", "k bigint").alias("p"))
    return events.groupBy("event_type").agg(F.sum("p.k").alias("k"), F.count("p.k").alias("n"))


def approx_distinct(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.percentile_approx("l_quantity", 0.5).alias("median"))


def lateral_top(spark: SparkSession, d: str) -> DataFrame:
    """The two dearest orders of each customer, by a window that is planned as a group limit."""
    orders = table(spark, d, "orders").select("o_custkey", "o_orderkey", "o_totalprice")
    some = table(spark, d, "customer").select(F.col("c_custkey").alias("o_custkey"))
    order = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return orders.join(some, "o_custkey", "left_semi").withColumn("r", F.row_number().over(order)).where("r <= 2").select("o_custkey", "r", "o_orderkey")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"op_semi_anti": semi_anti, "op_range_join": range_join_query, "op_asof": as_of_query, "op_rollup": rollup, "op_grouping_sets": grouping_sets, "op_pivot": pivot, "op_unpivot": unpivot, "op_window_frames": window_frames, "op_set_ops": set_ops, "op_string": strings, "op_date": dates, "op_recency": recency_list, "op_array": arrays, "op_json": json, "op_approx_distinct": approx_distinct, "op_group_limit": partial(lateral_top)}
