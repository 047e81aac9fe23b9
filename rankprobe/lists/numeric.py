"""Lists for numbers and vectors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rankprobe.lists import micro
from rankprobe.session import small


def closeness(value: Column, asked: Column, span: Column) -> Column:
    """1 for the asked value, falling evenly to 0 at a distance of ``span``."""
    return micro(F.greatest(F.lit(0.0), 1 - F.abs(value - asked) / span))


def numeric_list(rows: DataFrame, asked: DataFrame, span: float) -> DataFrame:
    """Rows ``item_id, value``; asked ``list_id, asked`` (a query's values): entries with a score above 0."""
    near = rows.join(small(asked), F.abs(F.col("value") - F.col("asked")) < span)
    return near.select("list_id", "item_id", closeness(F.col("value"), F.col("asked"), F.lit(float(span))).alias("score_u"))


def neighbour_merge(rows: DataFrame, asked: float, limit: int) -> DataFrame:
    """The ``limit`` rows nearest to a value as two sorted scans, one up and one down, merged by distance."""
    up = rows.where(F.col("value") >= asked).orderBy("value", "item_id").limit(limit)
    down = rows.where(F.col("value") < asked).orderBy(F.desc("value"), "item_id").limit(limit)
    return up.unionAll(down).withColumn("distance", F.abs(F.col("value") - F.lit(asked))).orderBy("distance", "item_id").limit(limit)


def components(vectors: DataFrame) -> DataFrame:
    """``item_id, dim, x`` of rows ``item_id, v``."""
    return vectors.select("item_id", F.posexplode(F.col("v").cast("array<double>")).alias("dim", "x"))


def energetic_dims(vectors: DataFrame, n: int) -> DataFrame:
    """The n dimensions of greatest summed squares (in whole millionths), ties to the smaller one."""
    sums = components(vectors).groupBy("dim").agg(F.sum(F.round(F.col("x") * F.col("x") * 1_000_000).cast("long")).alias("energy"))
    return sums.orderBy(F.desc("energy"), "dim").limit(n)


def vector_lists(vectors: DataFrame, queries: DataFrame, n_dims: int = 8) -> DataFrame:
    """A list for each query vector and energetic dimension: closeness in that component over its range."""
    dims = F.broadcast(energetic_dims(vectors, n_dims).select("dim"))
    parts = components(vectors).join(dims, "dim")
    ranges = F.broadcast(parts.groupBy("dim").agg((F.max("x") - F.min("x")).alias("span")))  # n_dims rows
    asked = small(components(queries).select(F.col("item_id").alias("query"), "dim", F.col("x").alias("asked")))
    met = parts.join(ranges, "dim").join(asked, "dim")
    named = F.concat(F.lit("v"), F.col("query").cast("string"), F.lit("d"), F.col("dim").cast("string"))
    return met.select(named.alias("list_id"), "item_id", closeness(F.col("x"), F.col("asked"), F.col("span")).alias("score_u")).where("score_u > 0")


def cosine_lists(vectors: DataFrame, queries: DataFrame, n_dims: int = 8) -> DataFrame:
    """Lists whose sum is the cosine over the energetic dimensions, as far as its terms are positive."""
    dims = F.broadcast(energetic_dims(vectors, n_dims).select("dim"))
    norm = lambda t: F.sqrt(F.aggregate(F.col("v").cast("array<double>"), F.lit(0.0), lambda a, x: a + x * x))
    unit = lambda t: t.select("item_id", F.transform(F.col("v").cast("array<double>"), lambda x: x / norm(t)).alias("v"))
    parts = components(unit(vectors.withColumn("n", F.lit(1)))).join(dims, "dim")
    asked = small(components(unit(queries)).select(F.col("item_id").alias("query"), "dim", F.col("x").alias("asked")))
    named = F.concat(F.lit("c"), F.col("query").cast("string"), F.lit("d"), F.col("dim").cast("string"))
    return parts.join(asked, "dim").select(named.alias("list_id"), "item_id", micro(F.col("x") * F.col("asked")).alias("score_u")).where("score_u > 0")


def ranked_by(rows: DataFrame, value: str, list_id: str) -> DataFrame:
    """A query-independent list: each item's value over the greatest one."""
    most = rows.agg(F.max(value).alias("most"))
    return rows.crossJoin(F.broadcast(most)).select(F.lit(list_id).alias("list_id"), "item_id", micro(F.col(value) / F.col("most")).alias("score_u"))


def fold_weights(lists: DataFrame, weights: DataFrame) -> DataFrame:
    """Weights ``list_id, weight`` multiplied into the scores; negative weights are refused."""
    if weights.where("weight < 0").limit(1).count():
        raise ValueError("weights must not be negative")
    return lists.join(small(weights), "list_id").select("list_id", "item_id", F.round(F.col("score_u") * F.col("weight")).cast("long").alias("score_u"))


def product_lists(lists: DataFrame, floor: float = 1e-3) -> DataFrame:
    """Scores whose sum orders as the product does: log(max(s, floor) / floor), which is 0 for an absent item."""
    return lists.select("list_id", "item_id", micro(F.log(F.greatest(F.col("score_u") / 1e6, F.lit(floor)) / floor)).alias("score_u"))


def score_gaps(lists: DataFrame) -> DataFrame:
    """Each entry with the drop to the one behind it."""
    order = Window.partitionBy("list_id").orderBy("pos")
    return lists.withColumn("gap_u", F.col("score_u") - F.coalesce(F.lead("score_u").over(order), F.lit(0)))
