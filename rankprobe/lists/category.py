"""Lists for set-valued categories: members are similar as far as they share items (Dice)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from rankprobe.lists import micro, ranked
from rankprobe.session import materialise, ship_code, small

#: Pairs of similar members that a broadcast may hold (8 bytes each), and rows that a task then aggregates.
BROADCAST_PAIRS, TASK_ROWS = 8_000_000, 2_000_000
#: Rows that a task gives on at once.
BATCH_ROWS = 100_000


def frequent_members(memberships: DataFrame, least: int = 5) -> DataFrame:
    """``member, n`` of the members that at least so many items have; input is distinct ``item_id, member``."""
    return memberships.groupBy("member").agg(F.count("*").alias("n")).where(F.col("n") >= least)


def dice_pairs(memberships: DataFrame, least: int = 5, wanted: DataFrame | None = None) -> DataFrame:
    """``member, other, dice_u``: similarity of members that share an item, itself included (1).

    ``wanted`` (a column ``member``) limits the left side to a query's values, which keeps the self-join linear
    in their items.
    """
    often = frequent_members(memberships, least)
    kept = memberships.join(often, "member", "left_semi")
    left = kept if wanted is None else kept.join(small(wanted), "member", "left_semi")
    both = left.join(kept.withColumnRenamed("member", "other"), "item_id").groupBy("member", "other").agg(F.count("*").alias("both"))
    counted = both.join(often, "member").join(often.select(F.col("member").alias("other"), F.col("n").alias("m")), "other")
    return counted.select("member", "other", micro(2 * F.col("both") / (F.col("n") + F.col("m"))).alias("dice_u"))


class Similar:
    """Numbered members' similar ones, in one array by the member they are similar to, with the lists' names."""

    def __init__(self, names: pa.Array, member: np.ndarray, other: np.ndarray, dice_u: np.ndarray):
        order = np.argsort(other, kind="stable")
        self.names, self.member, self.dice_u = names, member[order].astype(np.int32), dice_u[order].astype(np.int32)
        self.begins = np.searchsorted(other[order], np.arange(len(names) + 1))

    def lists_of(self, batches, item_type: pa.DataType):
        """``item_id, own`` (an item's members) to the lists' rows, in batches of BATCH_ROWS or a little more."""
        best = np.full(len(self.names), -1, np.int32)
        held, n = [], 0
        for batch in batches:
            own = batch.column(1)
            ends, numbers = own.offsets.to_numpy(), own.values.to_numpy()
            for at in range(len(batch)):
                for x in numbers[ends[at] : ends[at + 1]]:
                    a, b = self.begins[x], self.begins[x + 1]
                    near = self.member[a:b]  # each once
                    best[near] = np.maximum(best[near], self.dice_u[a:b])
                met = np.flatnonzero(best >= 0)
                if not len(met):
                    continue
                held.append((batch.column(0)[at], met, best[met]))
                best[met] = -1
                n += len(met)
                if n >= BATCH_ROWS:
                    yield self._rows(held, item_type)
                    held, n = [], 0
        if held:
            yield self._rows(held, item_type)

    def _rows(self, held: list[tuple], item_type: pa.DataType) -> pa.RecordBatch:
        which = np.repeat(np.arange(len(held)), [len(met) for _, met, _ in held])
        items = pa.array([x.as_py() for x, _, _ in held], item_type).take(pa.array(which))
        names = self.names.take(pa.array(np.concatenate([met for _, met, _ in held])))
        return pa.RecordBatch.from_arrays([names, items, pa.array(np.concatenate([x for _, _, x in held]).astype(np.int64))], ["list_id", "item_id", "score_u"])


def dice_lists(memberships: DataFrame, least: int = 5, wanted: DataFrame | None = None, prefix: str = "") -> DataFrame:
    """``list_id, item_id, score_u``: for each value, items by their most similar member.

    Every task takes whole items and meets each member's similar ones as an array, so the best of an item and a value
    is found where it arises; only where there are more than BROADCAST_PAIRS pairs are rows shuffled for that.
    """
    spark, memberships = memberships.sparkSession, materialise(memberships, "memberships")
    pairs = materialise(dice_pairs(memberships, least, wanted), "pairs")
    often = memberships.groupBy(F.col("member").alias("other")).agg(F.count("*").alias("m"))
    size, rows = pairs.groupBy("other").agg(F.count("*").alias("n")).join(often, "other").agg(F.sum("n"), F.sum(F.col("n") * F.col("m"))).first()
    named = F.concat(F.lit(prefix), F.col("member").cast("string")).alias("list_id")
    items = memberships.withColumnRenamed("member", "other")
    if not 0 < (size or 0) <= BROADCAST_PAIRS:
        best = items.join(pairs, "other").groupBy("member", "item_id").agg(F.max("dice_u").alias("score_u"))
        return best.select(named, "item_id", "score_u")
    ship_code(spark)
    members = pairs.select("member").union(pairs.select("other")).distinct().select(F.lit(0).alias("all"), "member")
    members = materialise(ranked(members, "all", [F.col("member")], "i").select("member", (F.col("i") - 1).cast("int").alias("i")), "members")
    number = lambda column, name: small(members.select(F.col("member").alias(column), F.col("i").alias(name)))
    coded = pairs.join(number("member", "a"), "member").join(number("other", "b"), "other").select("a", "b", F.col("dice_u").cast("int").alias("dice_u")).toArrow()  # BROADCAST_PAIRS rows at most, of 12 bytes
    names = members.select("i", named).toArrow().sort_by("i").column("list_id").combine_chunks()
    similar = spark.sparkContext.broadcast(Similar(names, *(coded.column(c).to_numpy() for c in ("a", "b", "dice_u"))))
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), (rows or 0) // TASK_ROWS + 1)
    own = items.join(number("other", "i"), "other").repartition(tasks, "item_id").groupBy("item_id").agg(F.collect_list("i").alias("own"))  # one item's members
    kind = own.schema["item_id"].dataType
    item_type = to_arrow_type(kind)
    return own.mapInArrow(lambda batches: similar.value.lists_of(batches, item_type), f"list_id string, item_id {kind.simpleString()}, score_u long")


def categorical_list(rows: DataFrame, similarity: DataFrame) -> DataFrame:
    """Lists from a user's similarity table: rows ``item_id, value``, similarity ``list_id, value, score_u``."""
    return rows.join(similarity, "value").select("list_id", "item_id", "score_u")
