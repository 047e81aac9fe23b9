"""Lists kept up to date from a stream of events: windows, statistics, and a stateful top k.

Streams read a folder of Parquet files and end when all of them are read (``availableNow``), with
state and results below the shared folder.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from rankprobe.session import fresh_path, ship_code
from rankprobe.sources.tables import table

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def stream(spark: SparkSession, sf_dir: str, watermark: str = "40 days") -> DataFrame:
    """The events as a stream; ``watermark`` is how late a row may be."""
    schema = table(spark, sf_dir, "events").schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{sf_dir}/events.parquet*")
    return rows.withColumn("ts", F.col("ts").cast("timestamp_ltz")).withWatermark("ts", watermark)


def finished(stream_: DataFrame, mode: str) -> DataFrame:
    """Run a stream over all there is, and return what it wrote.

    In complete mode the last batch is the result, in append mode all batches are. Batches are
    written under their number, so a batch that is repeated after a failure replaces itself.
    """
    spark, out = stream_.sparkSession, fresh_path(stream_.sparkSession, "stream")
    numbers: list[int] = []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")
        numbers.append(number)

    query = stream_.writeStream.outputMode(mode).option("checkpointLocation", f"{out}-state").trigger(availableNow=True).foreachBatch(keep).start()
    query.awaitTermination()
    if not numbers:
        return spark.createDataFrame([], stream_.schema)
    wanted = sorted(set(numbers))[-1:] if mode == "complete" else sorted(set(numbers))
    return spark.read.schema(stream_.schema).parquet(*[f"{out}/batch={n}" for n in wanted])


def _cents() -> F.Column:
    return F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents")


def tumbling(spark: SparkSession, d: str) -> DataFrame:
    rows = stream(spark, d).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"), _cents())
    return finished(rows, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("day"), "event_type", "n", "cents")


def sliding(spark: SparkSession, d: str) -> DataFrame:
    rows = stream(spark, d).groupBy(F.window("ts", "1 day", "6 hours"), "event_type").agg(F.count("*").alias("n"))
    return finished(rows, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def sessions(spark: SparkSession, d: str) -> DataFrame:
    """Visits of a user: events at most 12 hours apart."""
    rows = stream(spark, d).groupBy(F.session_window("ts", "12 hours"), "user_id").agg(F.count("*").alias("n"), _cents())
    return finished(rows, "complete").select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n", "cents")


def list_cells(spark: SparkSession, d: str, n_cells: int = 10) -> DataFrame:
    """Histograms of each event type's list of values, kept by adding up cell counts."""
    cell = F.least(F.lit(n_cells - 1), F.floor(F.col("value") / (500 / n_cells))).cast("int")
    return finished(stream(spark, d).groupBy("event_type", cell.alias("cell")).agg(F.count("*").alias("n")), "complete")


def distinct_events(spark: SparkSession, d: str) -> DataFrame:
    """Each event once, though the stream may repeat it within the watermark."""
    twice = stream(spark, d)
    once = twice.unionAll(stream(spark, d)).dropDuplicatesWithinWatermark(["event_id"])
    return finished(once.select("event_id", "event_type"), "append").groupBy("event_type").agg(F.count("*").alias("n"))


def static_join(spark: SparkSession, d: str) -> DataFrame:
    """Events that make up more than a twentieth of their user's total, by type: a stream joined with a table."""
    sums = table(spark, d, "events").groupBy("user_id").agg(F.sum(F.round(F.col("value") * 100).cast("long")).alias("total"))
    rows = stream(spark, d).join(sums, "user_id").where(F.col("value") * 100 * 20 > F.col("total"))
    return finished(rows.groupBy("event_type").agg(F.count("*").alias("n")), "complete")


class TopUsers(StatefulProcessor):
    """For one event type: each user's summed value, and the k best users whenever rows arrive.

    Contributions are kept by user, so a user who falls back is ranked again from their own sum.
    """

    def __init__(self, k: int):
        self.k = k

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.sums = handle.getMapState("sums", "user_id long", "cents long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        for part in rows:
            for user, cents in part.groupby("user_id")["cents"].sum().items():
                before = self.sums.getValue((int(user),))[0] if self.sums.containsKey((int(user),)) else 0
                self.sums.updateValue((int(user),), (before + int(cents),))
        best: list[tuple[int, int]] = []
        for (user,), (cents,) in self.sums.iterator():
            best.append((-cents, user))
            if len(best) > 4 * self.k:
                best = sorted(best)[: self.k]
        best = sorted(best)[: self.k]
        yield pd.DataFrame({"event_type": [key[0]] * len(best), "rank": range(1, len(best) + 1), "user_id": [u for _, u in best], "cents": [-c for c, _ in best]})

    def close(self) -> None:
        pass


def stateful_topk(spark: SparkSession, d: str, k: int = 5) -> DataFrame:
    """The k users of greatest summed value for each event type, from state kept by user."""
    ship_code(spark)
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        rows = stream(spark, d).select("event_type", "user_id", F.round(F.col("value") * 100).cast("long").alias("cents"))
        out = rows.groupBy("event_type").transformWithStateInPandas(TopUsers(k), "event_type string, rank int, user_id long, cents long", "Update", "None")
        return finished(out, "update")
    finally:
        spark.conf.set(provider, before)


def batch_topk(spark: SparkSession, d: str, k: int = 5) -> DataFrame:
    """The same users by a batch query."""
    from pyspark.sql import Window

    sums = table(spark, d, "events").groupBy("event_type", "user_id").agg(_cents())
    order = Window.partitionBy("event_type").orderBy(F.desc("cents"), "user_id")
    return sums.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("event_type", "rank", "user_id", "cents")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"stream_tumbling": tumbling, "stream_sliding": sliding, "stream_session": sessions, "stream_list_stats": list_cells, "stream_dedup": distinct_events, "stream_static_join": static_join, "stream_stateful_topk": stateful_topk, "events_topk": batch_topk}
