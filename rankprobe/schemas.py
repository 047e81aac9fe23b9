"""The tables that pass between parts, and a check of them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

LISTS = "list_id string, item_id long, score_u long, pos long"
LIST_STATS = "list_id string, n long, max_u long, min_u long, hist array<long>, alpha double"
LIST_BLOCKS = "bucket int, list_id string, block_no long, first_pos long, hi_u long, lo_u long, items array<struct<item_id:long,score_u:long>>"
QUERIES = "query_id int, ordinal int, list_id string, weight double"
FEED = "query_id int, ordinal int, item_id long, score_u long, pos long, step long"
RESULTS = "query_id int, rank int, item_id long, worst_u long, best_u long"
TRACE = "query_id int, checkpoint long, step long, min_k_u long, threshold_u long, queue_size long, dropped long, groups_alive long, predictor_calls long"
STATS = "query_id int, strategy string, predictor string, accesses long, lookups long, elapsed_ms double, peak_queue long, predictor_calls long, stop_reason string, guarantee boolean, finished boolean"


def struct(schema: str) -> T.StructType:
    return T.StructType.fromDDL(schema)


def checked(df: DataFrame, schema: str) -> DataFrame:
    """``df``, if it has the columns of ``schema`` with their types (in any order, nulls aside)."""
    have = {f.name: f.dataType.simpleString() for f in df.schema}
    want = {f.name: f.dataType.simpleString() for f in struct(schema)}
    wrong = {n: (have.get(n), t) for n, t in want.items() if have.get(n) != t}
    if wrong:
        raise TypeError(f"columns differ from the schema (found, wanted): {wrong}")
    return df


def no_negative_scores(lists: DataFrame) -> DataFrame:
    """``lists``, if no score is negative: the bounds rest on that."""
    if not lists.where("score_u < 0").limit(1).isEmpty():
        raise ValueError("scores must not be negative")
    return lists
