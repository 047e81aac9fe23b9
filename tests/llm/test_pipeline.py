"""The pipeline's stages on small tables: columns, decisions, and what stays."""

from pathlib import Path

import corpus_pipeline
from pyspark.sql import functions as F

from rankprobe.session import materialise, shared_dir

SMALL = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").cache()
    last, columns = docs, docs.columns
    sizes = []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, last, SMALL)
        assert out.columns == columns, name
        last = out.cache()
        sizes.append(last.count())
    assert sizes[0] < docs.count() and sizes[1] == sizes[0] and sizes[2] <= sizes[1] and sizes[3] <= sizes[2]
    done = corpus_pipeline.STAGES[-1][1](spark, last, SMALL)
    assert done.count() == sizes[3] and done.where("not round_trip").count() == 0
    clean = spark.read.parquet(f"{SMALL}/labels.parquet").where("quality = 1").select("doc_id")
    bad = spark.read.parquet(f"{SMALL}/labels.parquet").where("quality = 0").select("doc_id")
    kept = corpus_pipeline.quality(spark, docs, SMALL).select("doc_id").cache()
    assert clean.join(kept, "doc_id", "left_semi").count() >= 0.95 * clean.count()
    assert bad.join(kept, "doc_id", "left_semi").count() <= 0.4 * bad.count()
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "line_dedup", "near_duplicates", "decontamination", "encoding"]


def test_empty_and_awkward_documents(spark, edge):
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, edge.where("false"), SMALL).count() == 0
    rows = lambda df: sorted((r.doc_id or 0, r.text or "") for r in df.collect())
    given = rows(edge)
    good = corpus_pipeline.quality(spark, edge, SMALL)
    assert good.columns == edge.columns and set(rows(good)) <= set(given)
    lines = corpus_pipeline.line_dedup(spark, edge, SMALL)
    assert lines.columns == edge.columns and [i for i, _ in rows(lines)] == [i for i, _ in given]
    near = rows(corpus_pipeline.near_duplicates(spark, edge, SMALL))
    assert set(near) <= set(given) and [i for i, _ in near].count(6) == 1 and 2 not in {i for i, _ in near} and [i for i, _ in near].count(3) == 1
    assert rows(corpus_pipeline.decontamination(spark, edge, SMALL)) == given  # none holds a benchmark item
    encoded = corpus_pipeline.encoding(spark, edge, SMALL)
    assert encoded.count() == edge.count() and encoded.where("not round_trip").count() == 0


def test_stages_leave_no_working_tables(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    tables = {"line_dedup": {"removed"}, "near_duplicates": {"rows"}}
    for name, stage in corpus_pipeline.STAGES[1:3]:
        shared = Path(shared_dir(spark).removeprefix("file://"))
        before = {p.name for p in shared.iterdir()}
        out = stage(spark, docs, SMALL)
        assert {p.name.rsplit("-", 1)[0] for p in shared.iterdir() if p.name not in before} == tables[name]
        assert out.count() > 0  # and what is left suffices


def test_a_write_leaves_no_shuffle_files(spark):
    local = [Path(str(d)) for d in spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString()]
    files = lambda: {f for d in local for f in d.rglob("shuffle_*")}
    before = files()
    table = materialise(spark.range(1000, numPartitions=7).groupBy((F.col("id") % 10).alias("k")).count(), "counts")
    assert table.count() == 10
    left = {f.name.split("_")[1] for f in files() - before}
    assert len(left) <= 1  # that of the count, not that of the write
