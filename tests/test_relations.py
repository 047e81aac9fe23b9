"""Lists, states, engines, measures and guarantees on Spark, with hand cases and one another."""

import math

import pytest
from pyspark.sql import functions as F

from rankprobe import workloads as W
from rankprobe.lists import blocks, category, numeric, positioned, stats
from rankprobe.operators import relational, state
from rankprobe.operators.full_scan import rank_all
from rankprobe.operators.topk import run_topk
from rankprobe.plans.query import bind, numbered
from rankprobe.plans.schedule import checkpoints, schedule
from rankprobe.quality import guarantees, measures
from rankprobe.session import fresh_path

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def zipf(spark):
    return W.keyword(spark, SMALL, "zipf")


def rows(df, *columns):
    return sorted(tuple(r[c] for c in columns) for r in df.collect())


def lists_of(spark, entries):
    return positioned(spark.createDataFrame([(k, i, s) for k, x in entries.items() for i, s in x], "list_id string, item_id long, score_u long"))


def test_tiny_scan_as_relations(spark):
    from test_scan import TINY

    lists = lists_of(spark, TINY)
    queries = numbered(spark.createDataFrame([(0, k) for k in TINY], "query_id int, list_id string"))
    feed = schedule(bind(lists, queries)).cache()
    results, stops = relational.exact_sorted(feed, 2, 1)
    assert rows(stops, "accesses") == [(12,)] and rows(results, "rank", "item_id") == [(1, 1), (2, 2)]
    upto = checkpoints(feed, 1)
    tests = state.thresholds(state.worst_scores(feed, upto), state.high_bounds(feed, upto), 2)
    got = rows(tests.where("t <= 12"), "t", "min_k_u", "virtual_u", "threshold_u")
    assert [g[1:] for g in got] == list(zip([0, 70, 85, 90, 90, 135, 135, 150, 150, 150, 150, 175], [245, 245, 245, 235, 225, 185, 155, 150, 140, 120, 105, 95], [245, 245, 245, 235, 225, 225, 195, 190, 190, 190, 175, 175], strict=True))


def test_engines_agree(zipf):
    feed = schedule(bind(zipf.lists, zipf.queries)).cache()
    by_relation = relational.exact_sorted(feed, 5, 10)
    for prefix in (None, 8):
        run = run_topk(zipf.lists, zipf.queries, "exact_sorted", predictor="none", k=5, period=10, prefix=prefix)
        assert rows(run.stats, "query_id", "accesses") == rows(by_relation[1], "query_id", "accesses")
        assert rows(run.results, "query_id", "rank", "item_id", "worst_u") == rows(by_relation[0], "query_id", "rank", "item_id", "worst_u")
    looked_up = run_topk(zipf.lists, zipf.queries, "exact_random", predictor="none", k=5, period=10)
    assert rows(looked_up.stats, "query_id", "accesses", "lookups") == rows(relational.exact_random_accesses(feed, 5, 10), "query_id", "accesses", "lookups")
    merged = run_topk(zipf.lists, zipf.queries, "exact_sorted", predictor="none", k=5, period=10, order="merged")
    true = {(r.query_id, r.item_id): r.true_u for r in rank_all(feed).collect()}
    best = sorted((r.query_id, r.true_u) for r in rank_all(feed, 5).collect())
    assert sorted((r.query_id, true[r.query_id, r.item_id]) for r in merged.results.collect()) == best
    with pytest.raises(ValueError):
        run_topk(zipf.lists, zipf.queries, "exact_sorted", order="merged", prefix=4)


def test_runs_do_not_depend_on_partitioning(spark, zipf):
    want = None
    for parts in (1, 4, 13):
        run = run_topk(zipf.lists.repartition(parts), zipf.queries.repartition(2), "grouped", k=5, period=10)
        got = rows(run.results, "query_id", "rank", "item_id"), rows(run.stats, "query_id", "accesses", "peak_queue")
        assert want in (None, got)
        want = got


def test_quality_of_strategies(zipf):
    ranking = rank_all(bind(zipf.lists, zipf.queries)).cache()
    exact = run_topk(zipf.lists, zipf.queries, "exact_sorted", predictor="none", k=5, period=10)
    assert rows(measures.quality(exact.results, ranking, 5), "precision") == [(1.0,)] * 50
    some = run_topk(zipf.lists, zipf.queries, "unseen_only", k=5, period=10, n_items=zipf.n_items)
    summary = measures.totals(exact.stats).unionAll(measures.totals(some.stats))
    factor = measures.savings(summary).where("strategy = 'unseen_only'").first().access_factor
    assert factor > 1 and measures.macro(measures.quality(some.results, ranking, 5)).first().precision <= 1
    assert rows(some.stats.select("guarantee").distinct(), "guarantee") == [(False,)] and measures.overheads(some.trace).count() == 50


def test_measures_by_hand(spark):
    ranking = spark.createDataFrame([(0, r, i, 11 - i) for r, i in enumerate(range(1, 6), 1)], "query_id int, rank int, item_id long, true_u long")

    def of(items):
        return measures.quality(spark.createDataFrame([(0, r, i, 11 - i, 0) for r, i in enumerate(items, 1)], "query_id int, rank int, item_id long, worst_u long, best_u long"), ranking, 3).first()

    for items, precision, distance, error, short in (((1, 2, 3), 1, 0, 0, False), ((3, 2, 1), 1, 4 / 3, 4 / 3, False), ((1, 3, 5), 2 / 3, 1, 1, False), ((4, 5), 0, 3, 3, True)):
        m = of(items)
        assert (m.precision, m.rank_distance, m.score_error, m.short) == (pytest.approx(precision, abs=1e-6), pytest.approx(distance, abs=1e-6), pytest.approx(error, abs=1e-6), short)


def test_guarantees(spark):
    pmf = {r.r: r.p for r in guarantees.precision_pmf(spark, 20, 0.1).collect()}
    assert pmf[18] == pytest.approx(0.285180, abs=1e-6) and sum(pmf.values()) == pytest.approx(1)
    assert sum(p for r, p in pmf.items() if r <= 14) == pytest.approx(0.011253, abs=1e-6)
    tail = {r.r: (r.hoeffding, r.relative_entropy) for r in guarantees.precision_tail(spark, 20, 0.1).collect()}
    assert tail[14] == (pytest.approx(0.201897, abs=1e-6), pytest.approx(0.046270, abs=1e-6))
    for r, (a, b) in tail.items():
        exact = sum(p for x, p in pmf.items() if x <= r)
        assert a >= exact - 1e-9 and b >= exact - 1e-9
    assert guarantees.expected_precision(0.1) == pytest.approx(sum(r * p for r, p in pmf.items()) / 20)


def test_blocks(spark, zipf):
    one = positioned(zipf.lists)
    assert rows(one, "list_id", "item_id", "pos") == rows(zipf.lists, "list_id", "item_id", "pos")
    path = fresh_path(spark, "blocks")
    blocks.write_blocks(zipf.lists, path, block_rows=4, buckets=8)
    some = [r[0] for r in zipf.queries.select("list_id").distinct().limit(3).collect()]
    read = blocks.read_prefix(spark, path, some, blocks=2, buckets=8)
    assert rows(read, "list_id", "pos", "item_id", "score_u") == rows(zipf.lists.where(F.col("list_id").isin(some) & (F.col("pos") <= 8)), "list_id", "pos", "item_id", "score_u")
    plan = read._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "block_no" in plan.split("PushedFilters")[1][:300]


def test_lists(spark):
    members = spark.createDataFrame([(i, m) for i in range(10) for m in ("a", "b") if m == "a" or i < 5] + [(1, "rare")], "item_id long, member string")
    pairs = {(r.member, r.other): r.dice_u for r in category.dice_pairs(members).collect()}
    assert pairs == {("a", "a"): 1_000_000, ("b", "b"): 1_000_000, ("a", "b"): 666_667, ("b", "a"): 666_667}
    values = spark.createDataFrame([(i, float(v)) for i, v in enumerate((1, 5, 7, 7, 20))], "item_id long, value double")
    near = numeric.neighbour_merge(values, 6.0, 3).collect()
    assert [r.item_id for r in near] == [1, 2, 3] and [r.distance for r in near] == [1, 1, 1]
    edge = lists_of(spark, {"x": [(1, 10_000), (2, 10_001), (3, 1_000_000), (4, 1)]})
    assert rows(edge.select("item_id", stats.cell_of(F.col("score_u"), 100).alias("c")), "item_id", "c") == [(1, 0), (2, 1), (3, 99), (4, 0)]
    h = stats.list_histograms(edge, 100, n_items=10).first()
    assert sum(h.hist) == 10 and h.hist[0] == 8 and stats.equi_depth(edge, 2).count() == 1
    assert stats.joint_histogram(lists_of(spark, {"x": [(1, 500_000)], "y": [(1, 250_000), (2, 1)]}), "x", "y", 4).count() == 2
    weights = spark.createDataFrame([("x", 0.5)], "list_id string, weight double")
    assert rows(numeric.fold_weights(edge, weights), "score_u")[-1] == (500_000,)
    with pytest.raises(ValueError):
        numeric.fold_weights(edge, weights.withColumn("weight", -F.col("weight")))
    with pytest.raises(ValueError):
        bind(edge, spark.createDataFrame([(0, 0, "x", -1.0)], "query_id int, ordinal int, list_id string, weight double"))
    product = {r.item_id: r.score_u for r in numeric.product_lists(edge).collect()}
    assert product[3] == round(math.log(1000) * 1e6) and product[4] == 0
    assert numeric.score_gaps(edge).where("gap_u < 0").count() == 0


def test_dice_lists_are_aggregated_where_they_arise(spark, monkeypatch):
    rows = [(i, m) for i in range(40) for m in {i % 3, 3 + i % 2, 5}] + [(90, None), (91, 77)]
    members = spark.createDataFrame(rows, "item_id long, member long")
    made = category.dice_lists(members, least=5, prefix="s:")
    plan = made._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning(member" not in plan and "hashpartitioning(list_id" not in plan and "hashpartitioning(_groupingexpression" not in plan
    found = sorted(map(tuple, made.collect()))
    assert len(found) == len({x[:2] for x in found}) == 6 * 40
    monkeypatch.setattr(category, "BROADCAST_PAIRS", 0)
    assert sorted(map(tuple, category.dice_lists(members, least=5, prefix="s:").collect())) == found


def test_awkward_tables(spark):
    docs = spark.createDataFrame([(1, None, "en"), (2, "", "en"), (3, "123 !! ab", "en"), (4, "word word other", "en"), (5, "mot", "fr")], "doc_id long, text string, lang string")
    from rankprobe.lists import text

    counts = text.term_counts(docs)
    assert rows(counts, "list_id", "item_id", "tf") == [("other", 4, 1), ("word", 4, 2)]
    assert rows(text.term_counts(docs, language=None, pattern="\\p{L}+"), "list_id") == [("mot",), ("other",), ("word",)]
    lists = lists_of(spark, {"x": [(1, 5), (2, 4)]})
    queries = spark.createDataFrame([(0, 0, "x", 1.0), (0, 1, "missing", 1.0), (1, 0, "missing", 1.0), (2, 0, "x", 0.0)], "query_id int, ordinal int, list_id string, weight double")
    run = run_topk(lists, queries, "grouped", k=3, period=1)
    assert rows(run.results, "query_id", "rank", "item_id") == [(0, 1, 1), (0, 2, 2), (2, 1, 1), (2, 2, 2)]
    assert rows(run.stats, "query_id", "accesses") == [(0, 2), (1, 0), (2, 2)]
    assert run_topk(lists.where("false"), queries, "bounded", k=3).results.count() == 0
    assert run_topk(lists, queries.where("false"), "bounded", k=3).results.count() == 0


def test_equi_depth_of_a_long_list_is_exact(spark):
    n = 30_011
    scores = [(i * i * 7919) % 999_983 + 1 for i in range(n)]
    edges = stats.equi_depth(lists_of(spark, {"x": list(enumerate(scores)), "y": [(1, 5), (2, 9)]}), 4)
    ascending = sorted(scores)
    assert {r.list_id: r.edges for r in edges.collect()} == {"x": [ascending[-(-i * n // 4) - 1] for i in (1, 2, 3, 4)], "y": [5, 5, 9, 9]}


def test_states_along_a_scan_are_those_at_each_checkpoint(zipf):
    feed = schedule(bind(zipf.lists, zipf.queries)).where("query_id < 8").cache()
    upto, met = checkpoints(feed, 10), state.at_checkpoint(feed, 10)
    assert rows(state.high_bounds_along(met), "query_id", "t", "ordinal", "high_u") == rows(state.high_bounds(feed, upto), "query_id", "t", "ordinal", "high_u")
    worst = state.worst_scores(feed, upto)
    full = worst.groupBy("query_id", "t").count().where("count >= 5").select("query_id", "t")
    assert rows(state.min_k_along(met, state.running_worst(met), 5), "query_id", "t", "min_k_u") == rows(state.min_k(worst, 5).join(full, ["query_id", "t"]), "query_id", "t", "min_k_u")


def test_relations_of_a_long_scan_repeat_no_entry_for_later_checkpoints(spark):
    n = 60_000  # 60,000 checkpoints: entries beside every later one would be 3.6e9 rows
    lists = lists_of(spark, {"x": [(i, 1_000_000 - i) for i in range(n)], "y": [(n - 1 - i, 1_000_000 - i) for i in range(n)]})
    feed = schedule(bind(lists, numbered(spark.createDataFrame([(0, "x"), (0, "y")], "query_id int, list_id string")))).cache()
    assert state.high_bounds_along(state.at_checkpoint(feed, 2)).count() == 2 * n
    # every total is 1,940,001 and both heads fall together, to 970,000 each
    assert rows(relational.exact_random_accesses(feed, 5, 2), "accesses", "lookups") == [(60_002, n)]


def test_guarantees_follow_the_queries_of_the_table(spark):
    members = spark.createDataFrame([(0, i) for i in range(30)] + [(1, 7), (1, 7), (1, 8)], "query_id int, item_id long")
    wanted = guarantees.wanted_results(members, 20)
    assert rows(wanted, "query_id", "k") == [(0, 20), (1, 2)]
    pmf = {(r.query_id, r.r): r.p for r in guarantees.precision_pmf_of(wanted, 0.1).collect()}
    assert [pmf[0, r.r] for r in guarantees.precision_pmf(spark, 20, 0.1).orderBy("r").collect()] == pytest.approx([r.p for r in guarantees.precision_pmf(spark, 20, 0.1).orderBy("r").collect()])
    assert [pmf[1, r] for r in range(3)] == pytest.approx([0.01, 0.18, 0.81])
    assert rows(guarantees.precision_tail_of(wanted, 0.1).where("query_id = 0"), "r", "hoeffding", "relative_entropy") == rows(guarantees.precision_tail(spark, 20, 0.1), "r", "hoeffding", "relative_entropy")


def test_terms_that_share_items_are_counted_in_tasks(spark, monkeypatch):
    """In a matrix, and as rows where that would be too large; an item without an id shares nothing."""
    from rankprobe import workloads as W

    held = {1: [0, 1, 2, 5], 2: [1, 5], 3: [3, 4, 5], 4: [0, 2], None: [0, 1, 2]}
    terms = spark.createDataFrame([(x, i) for x, own in held.items() for i in own], "item_id long, i int")
    want = sorted((a, b, sum(a in own and b in own for x, own in held.items() if x)) for a in range(3) for b in range(6) if a != b)
    want = [x for x in want if x[2]]
    assert sorted(map(tuple, W.shared_items(terms, 6, 3).collect())) == want
    monkeypatch.setattr(W, "PAIR_CELLS", 0)
    assert sorted(map(tuple, W.shared_items(terms, 6, 3).collect())) == want


def test_expanded_queries_count_only_terms_that_may_be_among_the_best(spark, monkeypatch):
    """The best related terms of a table by brute force, where rare terms are left out by their df alone."""
    import numpy as np

    from rankprobe.lists import text

    r = np.random.default_rng(5)
    held = {d: {f"t{i}" for i in range(60) if r.random() < (0.5 if i < 20 else 0.04)} for d in range(400)}
    counts = spark.createDataFrame([(t, d, 1) for d, own in held.items() for t in own], "list_id string, item_id long, tf long")
    df = {t: sum(t in own for own in held.values()) for t in set().union(*held.values())}
    queries = numbered(spark.createDataFrame([(0, "t1"), (0, "t2"), (1, "t2"), (1, "t3"), (1, "t4"), (2, "t30")], "query_id int, list_id string"))
    own = {q: [x.list_id for x in queries.collect() if x.query_id == q] for q in range(3)}
    want = []
    for q, terms in own.items():
        dice = {b: max(round(2e6 * sum(a in x and b in x for x in held.values()) / (df[a] + df[b])) for a in terms) for b in df if b not in terms and df[b] >= 5}
        want += [(q, t) for t in terms + sorted((b for b in dice if dice[b]), key=lambda b: (-dice[b], b))[: min(len(terms), 4 - len(terms))]]
    met = []
    monkeypatch.setattr(W, "shared_items", lambda terms, n, asked, f=W.shared_items: met.append(n) or f(terms, n, asked))
    for first, n in ((2, 3), (16, 2)):
        monkeypatch.setattr(W, "FIRST_TERMS", first)
        met.clear()
        assert rows(W.expand(queries.where(F.col("query_id") < n), counts, text.document_frequencies(counts), most=4), "query_id", "list_id") == sorted(x for x in want if x[0] < n)
    assert met == [4 + 16]  # asked terms and the part that was enough, of 60


def test_dice_lists_give_a_row_for_each_item_and_value_only(spark, monkeypatch):
    """No row for each item, member and similar member, with ids of any kind, null ones, and batches that end within an item's task."""
    held = [(f"i{i}" if i % 7 else None, f"m{m}") for i in range(60) for m in {i % 5, 5 + i % 3, 8}] + [("i1", None), ("rare", "once")]
    members = spark.createDataFrame(held, "item_id string, member string").distinct()
    monkeypatch.setattr(category, "BATCH_ROWS", 20)
    made = category.dice_lists(members, least=5, prefix="s:")
    assert "Generate" not in made._jdf.queryExecution().executedPlan().toString()
    found = sorted(map(str, made.collect()))
    monkeypatch.setattr(category, "BROADCAST_PAIRS", 0)
    assert sorted(map(str, category.dice_lists(members, least=5, prefix="s:").collect())) == found and any("item_id=None" in x for x in found)
    assert category.dice_lists(members, least=1000).count() == 0
