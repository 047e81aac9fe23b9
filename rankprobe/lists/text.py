"""Keyword lists: term frequency times inverse document frequency, both in [0, 1]."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankprobe.lists import UNIT, micro


def term_counts(docs: DataFrame, id_column: str = "doc_id", language: str | None = "en", pattern: str = "[a-z]+") -> DataFrame:
    """``list_id`` (the term), ``item_id``, ``tf``; terms of more than two letters.

    A null text has no terms. ``language=None`` takes all rows; pass a Unicode pattern with it.
    """
    rows = docs if language is None else docs.where(F.col("lang") == language)
    words = rows.select(F.col(id_column).alias("item_id"), F.explode(F.regexp_extract_all(F.lower("text"), F.lit(pattern), F.lit(0))).alias("list_id"))
    return words.where(F.length("list_id") > 2).groupBy("list_id", "item_id").agg(F.count("*").alias("tf"))


def document_frequencies(counts: DataFrame) -> DataFrame:
    return counts.groupBy("list_id").agg(F.count("*").alias("df"))


def tfidf_scores(counts: DataFrame, n_docs: int, frequencies: DataFrame | None = None) -> DataFrame:
    """``list_id, item_id, score_u``.

    tf is divided by the document's greatest tf, log idf by that of the rarest term. The greatest
    tf is an aggregate over the whole document, so pass the counts of all terms; to score a few
    lists only, filter the result by list_id: the filter reaches the join's inputs.
    """
    frequencies = document_frequencies(counts) if frequencies is None else frequencies
    most = counts.groupBy("item_id").agg(F.max("tf").alias("most"))
    least_df = frequencies.agg(F.min("df").alias("least"))  # one row
    idf = frequencies.crossJoin(F.broadcast(least_df)).select("list_id", (F.log(n_docs / F.col("df")) / F.log(n_docs / F.col("least"))).alias("idf"))
    return counts.join(most, "item_id").join(idf, "list_id").select("list_id", "item_id", micro(F.col("tf") / F.col("most") * F.col("idf")).alias("score_u"))


def hash_fraction(*parts: F.Column) -> F.Column:
    """A number in (0, 1] drawn from the parts: the first eight hexadecimal digits of their md5."""
    return (F.conv(F.substring(F.md5(F.concat_ws(":", *parts)), 1, 8), 16, 10).cast("long") + 1) / F.lit(float(1 << 32))


def uniform_scores(lists: DataFrame) -> DataFrame:
    """The same entries with scores spread evenly over (0, 1]."""
    return lists.select("list_id", "item_id", micro(hash_fraction(F.col("item_id").cast("string"), F.col("list_id"))).alias("score_u"))


def zipf_levels(spark, levels: int) -> DataFrame:
    """``level, low, high``: the part of (0, 1] that falls to each level, in proportion to 1 / level."""
    total, sums = 0.0, [0.0]
    for level in range(1, levels + 1):
        total += 1.0 / level
        sums.append(total)
    rows = [(level, sums[level - 1] / total, sums[level] / total if level < levels else 1.0) for level in range(1, levels + 1)]
    return spark.createDataFrame(rows, "level int, low double, high double")


def zipf_scores(lists: DataFrame, levels: int = 1000, cells: int = 4096) -> DataFrame:
    """The same entries with scores level / levels, low levels frequent.

    The level is found by a range join: level intervals are cut along a grid of cells, so the join
    is an equi-join on the cell with few rows on either side of each match.
    """
    grid = zipf_levels(lists.sparkSession, levels)
    cut = grid.select("level", "low", "high", F.explode(F.sequence(F.floor(F.col("low") * cells), F.floor(F.col("high") * cells))).alias("cell"))
    drawn = lists.select("list_id", "item_id", hash_fraction(F.col("item_id").cast("string"), F.col("list_id")).alias("u"))
    drawn = drawn.withColumn("cell", F.floor(F.col("u") * cells))
    met = drawn.join(F.broadcast(cut), "cell").where("u > low and u <= high")  # levels + cells rows at most
    return met.select("list_id", "item_id", (F.col("level") * (UNIT // levels)).cast("long").alias("score_u"))
