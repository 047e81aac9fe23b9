"""The ranking from SQL: a table function for scans, scalar functions for predictors, a list source.

``register(spark)`` adds ``topk_scan`` (a table function over an ordered feed), ``hist_tail`` and
``uniform_tail`` (scalar), and the data source ``score_lists``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition, LessThan
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult, PartitioningColumn, OrderingColumn

from rankprobe.functions.predictors import ListModel, convolved, histogram_tail, truncated, uniform_tail_exact
from rankprobe.operators.kernel import Scan, Strategy
from rankprobe.session import ship_code


class TopkScan:
    """``topk_scan(TABLE(feed), k, strategy, eps)``: the feed is partitioned by query and read by step.

    The feed holds query_id, ordinal, item_id, score_u, step, and list_length, list_max_u of the
    entry's list. Histograms are those of the feed itself.
    """

    CELLS = 100

    @staticmethod
    def analyze(feed: AnalyzeArgument, k: AnalyzeArgument, strategy: AnalyzeArgument, eps: AnalyzeArgument) -> AnalyzeResult:
        schema = T.StructType([T.StructField("query_id", T.IntegerType()), T.StructField("rank", T.IntegerType()), T.StructField("item_id", T.LongType()), T.StructField("worst_u", T.LongType()), T.StructField("accesses", T.LongType())])
        return AnalyzeResult(schema, partitionBy=[PartitioningColumn("query_id")], orderBy=[OrderingColumn("step")])

    def __init__(self):
        self.rows: list[tuple] = []

    def eval(self, row, k, strategy, eps):
        self.options = k, strategy, eps
        self.rows.append((row["query_id"], row["ordinal"], row["item_id"], row["score_u"], row["list_length"], row["list_max_u"]))

    def terminate(self):
        if not self.rows:
            return
        k, strategy, eps = self.options
        query, ordinal, item, score, length, top = (np.array(c, np.int64) for c in zip(*self.rows))
        m = int(ordinal.max()) + 1
        lengths, firsts, models = np.zeros(m, np.int64), np.zeros(m, np.int64), []
        for o in range(m):
            own = ordinal == o
            lengths[o], firsts[o] = (length[own][0], top[own][0]) if own.any() else (0, 0)
            cells = np.clip(-(-score[own] * self.CELLS // 1_000_000) - 1, 0, self.CELLS - 1)
            models.append(ListModel(np.bincount(cells, minlength=self.CELLS)))
        out = Scan(ordinal, item, score, models, lengths, firsts, Strategy(strategy, k=k, eps=float(eps), period=20, bound=200)).run()
        for rank, (i, w) in enumerate(zip(out.items.tolist(), out.worst.tolist(), strict=True), 1):
            yield int(query[0]), rank, i, w, out.accesses


@F.pandas_udf(T.DoubleType())
def hist_tail(hists: pd.Series, highs: pd.Series, delta: pd.Series) -> pd.Series:
    """Tail beyond delta of the sum of scores with these histograms, read down to these highs."""
    def one(h, x, d):
        return histogram_tail(d, convolved([truncated(np.asarray(a, float), y) for a, y in zip(h, x, strict=True)]), len(h), len(h[0]))

    return pd.Series([one(h, x, d) for h, x, d in zip(hists, highs, delta, strict=True)])


@F.pandas_udf(T.DoubleType())
def uniform_tail(highs: pd.Series, delta: pd.Series) -> pd.Series:
    return pd.Series([uniform_tail_exact(d, list(h)) for h, d in zip(highs, delta, strict=True)])


class ScoreLists(DataSource):
    """Lists drawn by a rule, for tests and demonstrations of pushed filters.

    Options: lists, entries. List k holds items 1 to entries; scores fall evenly from 1.
    """

    @classmethod
    def name(cls) -> str:
        return "score_lists"

    def schema(self) -> str:
        return "list_id string, item_id long, score_u long, pos long"

    def reader(self, schema) -> ScoreListReader:
        return ScoreListReader(int(self.options.get("lists", 4)), int(self.options.get("entries", 100)))


class ListPart(InputPartition):
    def __init__(self, number: int, upto: int):
        self.number, self.upto = number, upto


class ScoreListReader(DataSourceReader):
    def __init__(self, lists: int, entries: int):
        self.lists, self.entries, self.only = lists, entries, None
        self.upto = entries

    def pushFilters(self, filters) -> Iterator:
        """A wanted list and a prefix are read as such; other filters are left to Spark."""
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("list_id",):
                self.only = f.value
            elif isinstance(f, LessThan) and f.attribute == ("pos",):
                self.upto = min(self.upto, max(0, f.value - 1))
            else:
                yield f

    def partitions(self) -> list[ListPart]:
        return [ListPart(n, self.upto) for n in range(self.lists) if self.only in (None, f"list{n}")] or [ListPart(0, 0)]

    def read(self, partition: ListPart) -> Iterator[tuple]:
        for pos in range(1, partition.upto + 1):
            item = (pos * (2 * partition.number + 1)) % self.entries + 1
            yield f"list{partition.number}", item, 1_000_000 * (self.entries - pos + 1) // self.entries, pos


def register(spark: SparkSession) -> None:
    ship_code(spark)
    spark.udtf.register("topk_scan", F.udtf(TopkScan))
    spark.udf.register("hist_tail", hist_tail)
    spark.udf.register("uniform_tail", uniform_tail)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(ScoreLists)


#: A convolution of histograms as a recursive query: one level for each list of a view
#: ``shares(level, cell, p)``, levels from 1.
CONVOLUTION_SQL = """
WITH RECURSIVE sums(level, cell, p) AS (
  SELECT 0, 0, 1.0D
  UNION ALL
  SELECT s.level + 1, s.cell + h.cell, s.p * h.p FROM sums s JOIN shares h ON h.level = s.level + 1
) SELECT cell, sum(p) AS p FROM sums WHERE level = (SELECT max(level) FROM shares) GROUP BY cell
"""
