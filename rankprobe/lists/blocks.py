"""Lists on disk: sorted, cut into blocks, pruned by bucket and block number."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankprobe.session import fresh_path, small


def bucket_of(list_id, buckets: int):
    return F.pmod(F.xxhash64(list_id), F.lit(buckets)).cast("int")


def block_table(lists: DataFrame, block_rows: int = 65_536, buckets: int = 64) -> DataFrame:
    """``bucket, list_id, block_no, first_pos, hi_u, lo_u, items``: one row for each block of a list."""
    rows = lists.withColumn("block_no", F.floor((F.col("pos") - 1) / block_rows).cast("long"))
    entry = F.struct("pos", "item_id", "score_u")
    blocks = rows.groupBy("list_id", "block_no").agg(F.min("pos").alias("first_pos"), F.max("score_u").alias("hi_u"), F.min("score_u").alias("lo_u"), F.array_sort(F.collect_list(entry)).alias("entries"))  # block_rows at most
    items = F.transform("entries", lambda e: F.struct(e["item_id"].alias("item_id"), e["score_u"].alias("score_u")))
    return blocks.select(bucket_of(F.col("list_id"), buckets).alias("bucket"), "list_id", "block_no", "first_pos", "hi_u", "lo_u", items.alias("items"))


def write_blocks(lists: DataFrame, path: str, block_rows: int = 65_536, buckets: int = 64) -> None:
    """Blocks partitioned by bucket and sorted, so a read of a few lists' heads touches little."""
    block_table(lists, block_rows, buckets).repartition("bucket").sortWithinPartitions("list_id", "block_no").write.mode("overwrite").partitionBy("bucket").parquet(path)


#: List ids that are put into a scan's filter; more are joined.
FILTER_IDS = 1_000


@dataclass(frozen=True)
class StoredLists:
    """Lists on disk, read by the block: ``head`` fetches no block behind the asked depth."""

    path: str
    block_rows: int = 65_536
    buckets: int = 64

    def head(self, asked: DataFrame, depth: int | None) -> DataFrame:
        """``list_id, item_id, score_u, pos`` of the first ``depth`` entries (None: all) of the lists in ``asked.list_id``."""
        spark, wanted = asked.sparkSession, asked.select("list_id").distinct()
        rows = spark.read.parquet(self.path)
        few = [r[0] for r in wanted.limit(FILTER_IDS + 1).collect()]
        if len(few) <= FILTER_IDS:
            numbers = [r[0] for r in spark.createDataFrame([(x,) for x in few], "list_id string").select(bucket_of(F.col("list_id"), self.buckets)).distinct().collect()]
            rows = rows.where(F.col("bucket").isin(numbers) & F.col("list_id").isin(few))
        else:
            rows = rows.join(small(wanted), "list_id", "left_semi")
        if depth is not None:
            rows = rows.where(F.col("block_no") < -(-depth // self.block_rows))
        at = rows.select("list_id", "first_pos", F.posexplode("items").alias("i", "e"))
        entries = at.select("list_id", F.col("e.item_id").alias("item_id"), F.col("e.score_u").alias("score_u"), (F.col("first_pos") + F.col("i")).alias("pos"))
        return entries if depth is None else entries.where(F.col("pos") <= depth)


def store(lists: DataFrame, block_rows: int = 65_536, buckets: int = 64, path: str | None = None) -> StoredLists:
    """Write positioned lists as blocks, into the shared folder if no path is given."""
    path = path or fresh_path(lists.sparkSession, "blocks")
    write_blocks(lists, path, block_rows, buckets)
    return StoredLists(path, block_rows, buckets)


def read_prefix(spark: SparkSession, path: str, list_ids: list[str], blocks: int, buckets: int = 64) -> DataFrame:
    """Entries of the first ``blocks`` blocks of some lists: bucket and block filters reach the scan."""
    wanted = spark.createDataFrame([(x,) for x in list_ids], "list_id string")
    numbers = [r[0] for r in wanted.select(bucket_of(F.col("list_id"), buckets)).distinct().collect()]
    rows = spark.read.parquet(path).where(F.col("bucket").isin(numbers) & (F.col("block_no") < blocks) & F.col("list_id").isin(list_ids))
    at = rows.select("list_id", "first_pos", F.posexplode("items").alias("i", "e"))
    return at.select("list_id", F.col("e.item_id").alias("item_id"), F.col("e.score_u").alias("score_u"), (F.col("first_pos") + F.col("i")).alias("pos"))
