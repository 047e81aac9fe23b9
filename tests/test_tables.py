"""Schemas, file formats, late rows."""

import datetime as dt
import time

import pytest
from pyspark.sql import functions as F

from rankprobe import schemas
from rankprobe.lists import positioned
from rankprobe.session import fresh_path, materialise, shared_dir, small
from rankprobe.sources import files
from rankprobe.streaming import events


@pytest.fixture(scope="module")
def lists(spark):
    made = positioned(spark.createDataFrame([("a", i, 1000 - i) for i in range(20)] + [("b", 2**62, 5)], "list_id string, item_id long, score_u long"))
    return materialise(made, "lists")


@pytest.mark.parametrize("kind", ["parquet", "orc", "csv", "json"])
def test_formats(spark, lists, kind):
    path = fresh_path(spark, kind)
    files.write_as(lists, path, kind)
    back = files.read_as(spark, path, schemas.LISTS, kind)
    assert sorted(map(tuple, back.select("list_id", "item_id", "score_u", "pos").collect())) == sorted(map(tuple, lists.collect()))


def test_schema_checks(lists):
    assert schemas.checked(lists, schemas.LISTS) is lists and schemas.no_negative_scores(lists) is lists
    with pytest.raises(TypeError):
        schemas.checked(lists.withColumn("pos", F.col("pos").cast("int")), schemas.LISTS)
    with pytest.raises(ValueError):
        schemas.no_negative_scores(lists.withColumn("score_u", F.lit(-1)))


def test_broadcast_only_what_is_small(spark, lists):
    joined = lambda n: lists.join(small(lists.select("list_id").distinct(), n), "list_id")._jdf.queryExecution().logical().toString()
    assert "broadcast" in joined(5) and "broadcast" not in joined(1)


def test_shared_folder_is_the_cluster_s(spark):
    assert shared_dir(spark) == shared_dir(spark)
    named = spark.conf.get("spark.checkpoint.dir", None)
    assert named is None or shared_dir(spark) == named.rstrip("/")


def test_late_rows_are_dropped(spark):
    """A row older than the watermark two batches back does not reach a closed window."""
    path = fresh_path(spark, "late")
    base = dt.datetime(2024, 1, 1)
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    batches = [[(0, 0), (1, 5)], [(2, 120)], [(3, 121)], [(4, 3), (5, 122)], [(6, 300)]]
    for rows in batches:  # one file a batch, in order of time
        time.sleep(1.1)
        spark.createDataFrame([(i, base + dt.timedelta(minutes=m), 1, "click", 1.0, "{}") for i, m in rows], schema).coalesce(1).write.mode("append").parquet(f"{path}/events.parquet")
    found = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/events.parquet").withWatermark("ts", "10 minutes").groupBy(F.window("ts", "10 minutes")).agg(F.count("*").alias("n"))
    got = {r.window.start.minute + 60 * r.window.start.hour: r.n for r in events.finished(found, "append").collect()}
    assert got[0] == 2 and 3 not in got
