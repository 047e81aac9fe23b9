"""What is kept beside the lists: length, extremes, histogram, and a Poisson rate."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankprobe.lists import UNIT
from rankprobe.session import small


def cell_of(score_u: Column, n_cells: int) -> Column:
    """Cell i covers (i / n, (i + 1) / n]; whole numbers only, so edges are exact."""
    return F.greatest(F.lit(0), F.floor((score_u * n_cells + (UNIT - 1)) / UNIT).cast("long") - 1)


def list_stats(lists: DataFrame) -> DataFrame:
    """``list_id, n, max_u, min_u``."""
    return lists.groupBy("list_id").agg(F.count("*").alias("n"), F.max("score_u").alias("max_u"), F.min("score_u").alias("min_u"))


def cell_counts(lists: DataFrame, n_cells: int) -> DataFrame:
    return lists.groupBy("list_id", cell_of(F.col("score_u"), n_cells).alias("cell")).agg(F.count("*").alias("freq"))


def list_histograms(lists: DataFrame, n_cells: int = 100, n_items: int | None = None) -> DataFrame:
    """``list_id, n, max_u, min_u, hist array<long>, alpha``, one row for each list.

    With ``n_items`` the items that a list does not hold count as scores in the lowest cell. alpha is
    the mean cell counted from the highest, the best-fitting rate of a Poisson law of that index.
    """
    counts = cell_counts(lists, n_cells)
    cells = counts.groupBy("list_id").agg(F.map_from_entries(F.collect_list(F.struct("cell", "freq"))).alias("m"))  # n_cells at most
    dense = F.transform(F.sequence(F.lit(0), F.lit(n_cells - 1)), lambda i: F.coalesce(F.element_at("m", i.cast("long")), F.lit(0).cast("long")))
    rows = list_stats(lists).join(cells, "list_id").withColumn("hist", dense).drop("m")
    if n_items is not None:
        rows = rows.withColumn("hist", F.concat(F.array(F.get("hist", F.lit(0)) + F.lit(n_items) - F.col("n")), F.slice("hist", 2, n_cells)))
    total = F.aggregate("hist", F.lit(0).cast("long"), lambda a, x: a + x)
    index = F.aggregate(F.transform("hist", lambda x, i: x * (n_cells - 1 - i)), F.lit(0).cast("long"), lambda a, x: a + x)
    return rows.withColumn("alpha", index / total)


def equi_depth(lists: DataFrame, n_cells: int) -> DataFrame:
    """``list_id, edges``: upper edges of cells that hold about equally many entries.

    Cell i of n ends at the entry that is ceil(i * length / n)-th from the end of its list, found by position.
    """
    cells = F.explode(F.sequence(F.lit(1), F.lit(n_cells))).alias("i")
    ends = lists.groupBy("list_id").agg(F.count("*").alias("n")).select("list_id", "n", cells)
    ends = ends.select("list_id", "i", F.expr(f"n - (i * n + {n_cells - 1}) div {n_cells} + 1").alias("pos"))
    met = lists.join(small(ends), ["list_id", "pos"])
    return met.groupBy("list_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "score_u"))), lambda x: x["score_u"]).alias("edges"))  # n_cells


def joint_histogram(lists: DataFrame, one: str, other: str, n_cells: int) -> DataFrame:
    """Entries of two lists by both cells (0 where one lacks the item): the two-dimensional case."""
    cell = cell_of(F.col("score_u"), n_cells)
    a = lists.where(F.col("list_id") == one).select("item_id", cell.alias("a"))
    b = lists.where(F.col("list_id") == other).select("item_id", cell.alias("b"))
    return a.join(b, "item_id", "full").groupBy(F.coalesce("a", F.lit(0)).alias("a"), F.coalesce("b", F.lit(0)).alias("b")).agg(F.count("*").alias("n"))


def joint_histograms(lists: DataFrame, queries: DataFrame, n_cells: int) -> DataFrame:
    """``query_id, a, b, n``: the joint histogram of the first two lists of each query."""
    cell = cell_of(F.col("score_u"), n_cells)
    side = lambda ordinal, name: queries.where(F.col("ordinal") == ordinal).select("query_id", "list_id").join(lists, "list_id").select("query_id", "item_id", cell.alias(name))
    both = side(0, "a").join(side(1, "b"), ["query_id", "item_id"], "full")
    return both.groupBy("query_id", F.coalesce("a", F.lit(0)).alias("a"), F.coalesce("b", F.lit(0)).alias("b")).agg(F.count("*").alias("n"))


def correlations(feed: DataFrame, n_items: int | None = None) -> DataFrame:
    """``query_id, ordinal, rho``: correlation of each list's scores with those of the query's lists, by ordinal.

    Scores are taken over ``n_items`` items, or over those that any of the query's lists holds; an item
    that a list lacks scores 0 there. An item meets itself in a query's lists only, m * m rows at most.
    """
    x = feed.select("query_id", "item_id", F.col("ordinal").alias("a"), (F.col("score_u") / 1e6).alias("x"))
    y = feed.select("query_id", "item_id", F.col("ordinal").alias("b"), (F.col("score_u") / 1e6).alias("y"))
    products = x.join(y, ["query_id", "item_id"]).groupBy("query_id", "a", "b").agg(F.sum(F.col("x") * F.col("y")).alias("xy"))
    sums = feed.groupBy("query_id", "ordinal").agg(F.sum(F.col("score_u") / 1e6).alias("total"), F.sum((F.col("score_u") / 1e6) ** 2).alias("squares"))
    size = F.lit(n_items).alias("size") if n_items else F.count_distinct("item_id").alias("size")
    sums = sums.join(feed.groupBy("query_id").agg(size), "query_id")
    moments = lambda name, p: sums.select("query_id", F.col("ordinal").alias(name), F.col("total").alias(f"{p}t"), F.col("squares").alias(f"{p}s"), *([F.col("size")] if p == "a" else []))
    both = moments("a", "a").join(moments("b", "b"), "query_id").join(products, ["query_id", "a", "b"], "left")
    n = F.col("size")
    covariance = F.coalesce("xy", F.lit(0.0)) / n - F.col("at") * F.col("bt") / n / n
    spread = F.sqrt((F.col("as") / n - (F.col("at") / n) ** 2) * (F.col("bs") / n - (F.col("bt") / n) ** 2))
    rho = F.when(spread > 0, covariance / spread).otherwise(0.0)
    own = both.select("query_id", F.col("a").alias("ordinal"), "b", rho.alias("r")).groupBy("query_id", "ordinal").agg(F.map_from_entries(F.collect_list(F.struct("b", "r"))).alias("m"), F.max("b").alias("last"))  # a query's lists
    return own.select("query_id", "ordinal", F.transform(F.sequence(F.lit(0), "last"), lambda i: F.coalesce(F.element_at("m", i), F.lit(0.0))).alias("rho"))
