"""The round engine against the kernel, and the ranking from SQL."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankprobe import sql_surface
from rankprobe import workloads as W
from rankprobe.functions.predictors import convolved
from rankprobe.operators.kernel import Strategy
from rankprobe.lists import blocks
from rankprobe.operators import rounds, topk
from rankprobe.operators.rounds import run_rounds
from rankprobe.operators.topk import run_topk, run_topk_many
from rankprobe.plans.query import bind
from rankprobe.plans.schedule import schedule
from rankprobe.session import materialise

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def few(spark):
    w = W.keyword(spark, SMALL, "zipf")
    return W.Workload(w.lists, w.queries.where("query_id in (3, 7, 8, 11)"), w.n_items)


def rows(df, *columns):
    return sorted(tuple(r[c] for c in columns) for r in df.collect())


def same_runs(a, b):
    assert rows(a.stats, "query_id", "accesses", "lookups", "peak_queue", "stop_reason") == rows(b.stats, "query_id", "accesses", "lookups", "peak_queue", "stop_reason")
    assert rows(a.results, "query_id", "rank", "item_id", "worst_u", "best_u") == rows(b.results, "query_id", "rank", "item_id", "worst_u", "best_u")


@pytest.mark.parametrize("name", ["exact_sorted", "exact_random", "grouped", "unseen_only", "single_queue", "bounded"])
def test_rounds_equal_the_kernel(few, name):
    """The round engine on stored blocks, the kernel on prefixes of them, and the kernel on whole lists."""
    s = Strategy(name, "none" if name.startswith("exact") else "hist", k=5, eps=0.1, period=25, bound=8)
    stored = blocks.store(few.lists, block_rows=16, buckets=4)
    a, b = run_rounds(stored, few.queries, s), run_topk(few.lists, few.queries, s, prefix=None)
    same_runs(a, b)
    assert rows(a.trace, "query_id", "step", "min_k_u", "threshold_u") == rows(b.trace, "query_id", "step", "min_k_u", "threshold_u")
    if name != "exact_random":
        same_runs(run_topk(stored, few.queries, s, prefix=13, growth=2), b)


def test_queries_that_outgrow_a_task_go_on_in_rounds(few, monkeypatch):
    s = Strategy("grouped", k=5, period=25)
    whole = run_topk(few.lists, few.queries, s, prefix=None)
    monkeypatch.setattr(topk, "KERNEL_ENTRIES", 60)
    same_runs(run_topk(few.lists, few.queries, s, prefix=10), whole)
    with pytest.raises(ValueError):
        run_rounds(few.lists, few.queries, Strategy("grouped", on_reencounter="forget"))


@pytest.mark.parametrize("entries", [0, 120])
@pytest.mark.parametrize("name", ["grouped", "single_queue", "bounded"])
def test_rounds_of_one_period_after_stints(few, monkeypatch, name, entries):
    """Without stints, and where a query outgrows a stint midway, answers and checkpoints stay those of the kernel."""
    monkeypatch.setattr(rounds, "STINT_ENTRIES", entries)
    s = Strategy(name, "hist", k=5, eps=0.1, period=25, bound=8)
    two = few.queries.where("query_id in (3, 7)")
    a, b = run_rounds(blocks.store(few.lists, block_rows=16, buckets=4), two, s), run_topk(few.lists, two, s, prefix=None)
    same_runs(a, b)
    assert rows(a.trace, "query_id", "step", "min_k_u", "threshold_u") == rows(b.trace, "query_id", "step", "min_k_u", "threshold_u")


@pytest.mark.parametrize("name", ["single_queue", "bounded"])
def test_few_rounds_serve_many_periods(few, monkeypatch, name):
    written = []
    monkeypatch.setattr(rounds, "materialise", lambda df, kind: written.append(kind) or materialise(df, kind))
    run = run_rounds(blocks.store(few.lists, block_rows=16, buckets=4), few.queries, Strategy(name, "none", k=5, period=5, bound=8))
    looks = run.trace.agg(F.max("checkpoint")).first()[0]
    assert looks > 20 and written.count("candidates") <= 5 and not {"fresh", "top"} & set(written)


def test_early_stopping_saves_reads(spark, few):
    """Fetched entries follow the depth a strategy needs, and the scan prunes buckets and blocks."""
    stored = blocks.store(few.lists, block_rows=8, buckets=4)
    runs = {n: Strategy(n, "none" if n == "exact_sorted" else "hist", k=5, period=10, bound=10) for n in ("exact_sorted", "unseen_only")}
    run = run_topk_many(stored, few.queries, runs, prefix=8, growth=2)
    got = {r.run: (r.fetched, r.entries) for r in run.reads.groupBy("run").agg(F.max("fetched").alias("fetched"), F.max("entries").alias("entries")).collect()}
    assert got["unseen_only"][0] <= got["exact_sorted"][0] and got["unseen_only"][0] < got["unseen_only"][1]
    plan = stored.head(few.queries, 8)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "bucket" in plan.split("PartitionFilters: [")[1].split("]")[0]
    assert "block_no" in plan.split("PushedFilters: [")[1].split("]")[0]


def test_many_runs_equal_single_ones(few):
    runs = {"a": Strategy("grouped", k=5, period=10), "b": Strategy("bounded", k=3, period=20, bound=10), "c": Strategy("every_step", k=4)}
    many = run_topk_many(few.lists, few.queries, runs, prefix=8)
    for name, s in runs.items():
        one = run_topk(few.lists, few.queries, s, prefix=None)
        got = many.results.where(F.col("run") == name), many.stats.where(F.col("run") == name)
        assert rows(got[0], "query_id", "rank", "item_id", "worst_u") == rows(one.results, "query_id", "rank", "item_id", "worst_u")
        assert rows(got[1], "query_id", "accesses", "stop_reason") == rows(one.stats, "query_id", "accesses", "stop_reason")


def test_table_function(spark, few):
    sql_surface.register(spark)
    feed = schedule(bind(few.lists, few.queries))
    own = feed.groupBy("query_id", "ordinal").agg(F.count("*").alias("list_length"), F.max("score_u").alias("list_max_u"))
    feed.join(own, ["query_id", "ordinal"]).createOrReplaceTempView("feed")
    got = spark.sql("SELECT * FROM topk_scan(TABLE(feed), 5, 'exact_sorted', 0.1)")
    want = run_topk(few.lists, few.queries, "exact_sorted", predictor="none", k=5, period=20)
    assert rows(got, "query_id", "rank", "item_id", "worst_u") == rows(want.results, "query_id", "rank", "item_id", "worst_u")


def test_scalar_functions_and_recursion(spark):
    sql_surface.register(spark)
    row = spark.sql("SELECT hist_tail(array(array(4D,3D,2D,1D), array(5D,3D,1D,1D)), array(0.5D, 0.75D), 0.75D) AS h, uniform_tail(array(0.4D, 0.7D), 0.9D) AS u").first()
    assert row.h == pytest.approx(0.253968, abs=1e-6) and row.u == pytest.approx(0.071429, abs=1e-6)
    hists = [np.array([4, 3, 2, 1.0]), np.array([5, 3, 1, 1.0]), np.array([1, 1.0])]
    spark.createDataFrame([(n, c, float(p / h.sum())) for n, h in enumerate(hists, 1) for c, p in enumerate(h)], "level int, cell int, p double").createOrReplaceTempView("shares")
    got = {r.cell: r.p for r in spark.sql(sql_surface.CONVOLUTION_SQL).collect()}
    assert [got[c] for c in range(len(got))] == pytest.approx(convolved(hists).tolist())


def test_list_source_pushes_filters(spark):
    sql_surface.register(spark)
    lists = spark.read.format("score_lists").option("lists", 3).option("entries", 50).load()
    assert lists.count() == 150
    head = lists.where("list_id = 'list1' and pos < 6 and score_u > 0")
    assert rows(head, "list_id", "pos") == [("list1", p) for p in range(1, 6)]


@pytest.mark.parametrize("entries", [0, 70])
def test_all_figures_are_the_same_whichever_engine_takes_a_query(few, monkeypatch, entries):
    """Traces, drops and predictions, of weighted lists as well, where queries are handed to the round engine by their size."""
    runs = {f"{n} {p}": Strategy(n, p, k=5, eps=0.3, period=50, bound=8) for n, p in (("grouped", "hist"), ("single_queue", "normal"), ("bounded", "hist"), ("unseen_only", "chernoff"), ("exact_sorted", "none"))}
    queries = few.queries.where("query_id in (3, 7)").withColumn("weight", F.when(F.col("ordinal") == 1, 0.5).otherwise(1.0))
    whole = run_topk_many(few.lists, queries, runs, prefix=None, n_items=few.n_items, use_list_min=True)
    monkeypatch.setattr(topk, "KERNEL_ENTRIES", 60)
    monkeypatch.setattr(rounds, "STINT_ENTRIES", entries)
    handed = run_topk_many(few.lists, queries, runs, prefix=10, n_items=few.n_items, use_list_min=True)
    for part in ("trace", "results", "stats"):
        columns = [c for c in getattr(whole, part).columns if c != "elapsed_ms"]
        assert rows(getattr(handed, part), *columns) == rows(getattr(whole, part), *columns)
    assert handed.stats.where("elapsed_ms <= 0").isEmpty()
    read = handed.reads.groupBy("run", "query_id").agg(F.max("fetched").alias("fetched"))
    assert read.join(handed.stats, ["run", "query_id"]).where("fetched < accesses").isEmpty()


def test_masses_share_a_read(few, monkeypatch):
    """Histograms over lists and over the corpus give what each gives alone, from one read of the lists."""
    from rankprobe import catalog

    runs = {p: Strategy("grouped", p, k=5, eps=0.3, period=10) for p in ("hist", "poisson")} | {"exact": Strategy("exact_sorted", "none", k=5, period=10)}
    reads = []
    monkeypatch.setattr(catalog, "run_topk_many", lambda *a, f=run_topk_many, **b: reads.append(f(*a, **b)) or reads[-1])
    found = catalog.by_mass(few, runs)
    assert len(reads) == 1 and found.count() == 6
    for mass, n in (("list", None), ("corpus", few.n_items)):
        one = run_topk_many(few.lists, few.queries, runs, n_items=n)
        for part, columns in (("results", ("query_id", "rank", "item_id", "worst_u")), ("stats", ("query_id", "strategy", "accesses", "predictor_calls", "stop_reason"))):
            own = getattr(reads[0], part).where(F.col("run").startswith(mass)).withColumn("run", F.substring_index("run", " ", -1))
            assert rows(own, "run", *columns) == rows(getattr(one, part), "run", *columns)
