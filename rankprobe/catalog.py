"""The queries of this library on the given tables, by name."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial, reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankprobe import workloads as W
from rankprobe.functions import convolve as C
from rankprobe.functions.predictors import HistogramUndo, ListModel, chernoff_tail, dependent_tail, poisson_tail, uniform_tail_exact
from rankprobe.lists import blocks, category, numeric, positioned, stats, text
from rankprobe.operators import relational, state
from rankprobe.operators.full_scan import rank_all, totals
from rankprobe.operators.kernel import Strategy
from rankprobe.operators.rounds import run_rounds
from rankprobe.operators.topk import TopkRun, run_topk, run_topk_many
from rankprobe.plans.query import bind
from rankprobe.plans.schedule import schedule
from rankprobe.quality import guarantees, measures
from rankprobe.session import materialise, ship_code, small
from rankprobe.sources.tables import table

K, PERIOD, BOUND, EPS, CELLS, STEP = 10, 20, 20, 0.1, 100, 60
Query = Callable[[SparkSession, str], DataFrame]

# --- lists ---------------------------------------------------------------------------------------


def lists_text(spark: SparkSession, sf_dir: str, scores: str) -> DataFrame:
    counts = W.keyword_counts(spark, sf_dir)
    return positioned(W.scored(counts, W.n_english(spark, sf_dir), text.document_frequencies(counts), scores))


def lists_dice(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    members = {"genre": W.order_types, "cast": W.order_suppliers}[kind](spark, sf_dir)
    return category.dice_lists(members)


def lists_of(spark: SparkSession, sf_dir: str, workload) -> DataFrame:
    return workload(spark, sf_dir).lists


def lists_product(spark: SparkSession, sf_dir: str) -> DataFrame:
    return numeric.product_lists(lists_text(spark, sf_dir, "uniform"))


def list_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stats.list_stats(lists_text(spark, sf_dir, "tfidf"))


def list_histograms(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = stats.list_histograms(W.keyword(spark, sf_dir).lists, 10)
    return rows.select("list_id", F.posexplode("hist").alias("cell", "freq")).select("list_id", F.col("cell").cast("long").alias("cell"), "freq")


def list_blocks_meta(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = blocks.block_table(W.keyword(spark, sf_dir).lists, 64)
    return rows.select("list_id", "block_no", "first_pos", "hi_u", "lo_u", F.size("items").cast("long").alias("n"))


# --- queries, schedules, states ------------------------------------------------------------------


def queries_of(spark: SparkSession, sf_dir: str, workload) -> DataFrame:
    return workload(spark, sf_dir).queries.select("query_id", "ordinal", "list_id")


def feed_of(w: W.Workload, kind: str = "round_robin") -> DataFrame:
    return materialise(schedule(bind(w.lists, w.queries), kind), "feed")


def schedule_of(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    return feed_of(W.keyword(spark, sf_dir), kind).select("query_id", "step", "ordinal", "item_id", "score_u")


def _at_step(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    feed = feed_of(W.keyword(spark, sf_dir))
    return feed, feed.select("query_id").distinct().withColumn("t", F.lit(STEP).cast("long"))


def state_of(spark: SparkSession, sf_dir: str, what: str) -> DataFrame:
    feed, upto = _at_step(spark, sf_dir)
    worst, highs = state.worst_scores(feed, upto), state.high_bounds(feed, upto)
    if what == "worst_seen":
        return worst
    if what == "highs":
        return highs
    if what == "best":
        return state.best_scores(worst, highs)
    return state.min_k(worst, K) if what == "min_k" else state.groups(worst, highs, K)


# --- truth ---------------------------------------------------------------------------------------


def truth_of(spark: SparkSession, sf_dir: str, workload, aggregate: str = "sum") -> DataFrame:
    w = workload(spark, sf_dir)
    return rank_all(bind(w.lists, w.queries), K, aggregate)


def truth_weighted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conditions weigh 1, 1/2, 1/3 and so on."""
    w = W.keyword(spark, sf_dir, "uniform")
    return rank_all(bind(w.lists, w.queries.withColumn("weight", 1 / (F.col("ordinal") + 1))), K)


def truth_product(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.keyword(spark, sf_dir, "uniform")
    return rank_all(bind(positioned(numeric.product_lists(w.lists)), w.queries), K)


# --- strategies ----------------------------------------------------------------------------------

PREDICTORS = ("hist", "poisson", "chernoff", "chernoff_dep")
BASE = {"k": K, "period": PERIOD, "bound": BOUND, "eps": EPS}


def plan(name: str, predictor: str, **options) -> Strategy:
    return Strategy(name, predictor, **(BASE | options))


def exact_sorted_of(spark: SparkSession, sf_dir: str, what: str) -> DataFrame:
    w = W.keyword(spark, sf_dir, "zipf")
    run = run_topk(w.lists, w.queries, plan("exact_sorted", "none"))
    return run.results.select("query_id", "rank", "item_id", "worst_u") if what == "topk" else run.stats.select("query_id", "accesses")


def exact_stored_accesses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same accesses from stored blocks, read as deep as each query needs."""
    w = W.keyword(spark, sf_dir, "zipf")
    return run_topk(w.stored(64, 8), w.queries, plan("exact_sorted", "none"), prefix=64).stats.select("query_id", "accesses")


def exact_random_accesses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.exact_random_accesses(feed_of(W.keyword(spark, sf_dir, "zipf")), K, PERIOD)


def exact_random_kernel(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.keyword(spark, sf_dir, "zipf")
    return run_topk(w.lists, w.queries, plan("exact_random", "none")).stats.select("query_id", "accesses", "lookups")


def unseen_only_of(spark: SparkSession, sf_dir: str, what: int) -> DataFrame:
    return relational.unseen_only_uniform(feed_of(W.keyword(spark, sf_dir, "uniform")), K, PERIOD, EPS)[what]


def _answers(run: TopkRun) -> DataFrame:
    return run.results.join(run.stats.select("query_id", "accesses", "stop_reason"), "query_id").select("query_id", "rank", "item_id", "worst_u", "accesses", "stop_reason")


def strategy_uniform(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Results, accesses and reason to stop under the law of uniform scores, on scores that follow it."""
    w = W.keyword(spark, sf_dir, "uniform")
    return _answers(run_topk(w.lists, w.queries, plan(name, "uniform")))


def rounds_uniform(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The same by the round engine from stored blocks, in rounds of 200 steps."""
    w = W.keyword(spark, sf_dir, "uniform")
    return _answers(run_rounds(w.stored(64, 8), w.queries, plan(name, "uniform", period=200)))


def strategy_run(spark: SparkSession, sf_dir: str, name: str, predictor: str, scores: str = "zipf", **options) -> tuple[TopkRun, W.Workload]:
    w = W.keyword(spark, sf_dir, scores)
    return run_topk(w.lists, w.queries, plan(name, predictor, **options)), w


def strategy_topk(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Results under each predictor."""
    w = W.keyword(spark, sf_dir, "zipf")
    return run_topk_many(w.lists, w.queries, {p: plan(name, p) for p in PREDICTORS}).results.withColumnRenamed("run", "predictor")


def traces(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every checkpoint of each strategy."""
    w = W.keyword(spark, sf_dir, "zipf")
    return run_topk_many(w.lists, w.queries, {s: plan(s, p) for s, p in FIVE}).trace.withColumnRenamed("run", "strategy")


def reads_of_strategies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entries and blocks that each strategy fetches from stored lists, beside those that it accesses and that there are."""
    w, rows = W.keyword(spark, sf_dir, "zipf"), 64
    run = run_topk_many(w.stored(rows, 8), w.queries, {s: plan(s, p) for s, p in FIVE}, prefix=rows)
    deepest = run.reads.groupBy("run", "query_id").agg(F.max("fetched").alias("fetched"), F.sum("fetched").alias("with_rereads"), F.max("entries").alias("entries"))
    both = deepest.join(run.stats.select("run", "query_id", "accesses"), ["run", "query_id"])
    return both.groupBy(F.col("run").alias("strategy")).agg(*(F.sum(c).alias(c) for c in ("accesses", "fetched", "with_rereads", "entries")))


def eps0_scores(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Without probabilistic tests the true scores of the results are those of the exact top k."""
    run, w = strategy_run(spark, sf_dir, name, "hist", eps=0.0)
    scored = run.results.select("query_id", "item_id").join(totals(bind(w.lists, w.queries)), ["query_id", "item_id"])
    order = Window.partitionBy("query_id").orderBy(F.desc("true_u"), "item_id")
    return scored.select("query_id", F.row_number().over(order).alias("rank"), "true_u")


# --- predictors ----------------------------------------------------------------------------------


def _states(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``query_id, min_k_u, highs_u``: what a predictor is asked, at step 60 of each query."""
    feed, upto = _at_step(spark, sf_dir)
    highs = state.high_bounds(feed, upto).groupBy("query_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("ordinal", "high_u"))), lambda x: x["high_u"].cast("long")).alias("highs_u"))  # a query's lists
    return state.min_k(state.worst_scores(feed, upto), K).select("query_id", "min_k_u").join(highs, "query_id")


def pred_uniform1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether the first list alone brings an item half the gap."""
    d, h = F.col("min_k_u") / 2e6, F.get("highs_u", F.lit(0)) / 1e6
    return _states(spark, sf_dir).select("query_id", F.round(F.when(d >= h, 0.0).otherwise((h - d) / h), 6).alias("p"))


def pred_uniform2(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = relational.uniform_tail_2(F.col("min_k_u"), F.get("highs_u", F.lit(0)), F.get("highs_u", F.lit(1)))
    return _states(spark, sf_dir).select("query_id", F.round(p, 6).alias("p"))


def pred_uniform_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _states(spark, sf_dir).select("query_id", F.round(relational.uniform_tail(F.col("min_k_u"), F.col("highs_u")), 6).alias("p"))


def _by_row(rows: DataFrame, function: Callable[..., list[tuple]], schema: str) -> DataFrame:
    """``function`` of each row's values gives rows of ``schema``; a predictor's closed form on a query's state."""
    ship_code(rows.sparkSession)

    def mapped(frames):
        for frame in frames:
            out = [x for row in frame.itertuples(index=False) for x in function(*row)]
            yield pd.DataFrame(out, columns=[c.split()[0] for c in schema.split(", ")])

    return rows.mapInPandas(mapped, schema)


def _highs(highs_u) -> list[float]:
    return [h / 1e6 for h in highs_u if h > 0]


def pred_chernoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bound, with the exact tail beside it."""

    def rows(q, d, highs):
        h = _highs(highs)
        p, exact = chernoff_tail(d / 1e6, [ListModel([1.0] * 4)] * len(h), h), uniform_tail_exact(d / 1e6, h)
        return [(q, round(p, 6), round(exact, 6), p >= exact - 1e-6)]

    return _by_row(_states(spark, sf_dir).select("query_id", "min_k_u", "highs_u"), rows, "query_id int, p double, exact double, holds boolean")


def pred_dependent(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bounds for lists that may depend on one another, in both forms."""
    bound = lambda d, h, how: round(dependent_tail(d / 1e6, [ListModel([1.0] * 4)] * len(h), h, how), 6)
    rows = lambda q, d, highs: [(q, bound(d, _highs(highs), "sum"), bound(d, _highs(highs), "max"))]
    return _by_row(_states(spark, sf_dir).select("query_id", "min_k_u", "highs_u"), rows, "query_id int, by_sum double, by_max double")


def pred_laws(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Chernoff bounds under several laws of the scores of the first two lists, and a mix of them."""
    laws = {"uniform": ("uniform", ()), "zipf": ("zipf", (1000,)), "hyperexp": ("hyperexp", ((0.7, 0.3), (20.0, 4.0))), "empirical": ("empirical", ())}

    def rows(q, h0, h1):
        hists = [np.asarray(h0, float), np.asarray(h1, float)]
        made = {name: [ListModel(h, law=law, law_args=args) for h in hists] for name, (law, args) in laws.items()}
        made["mixed"] = [made["zipf"][0], made["uniform"][1]]
        return [(q, name, i * 200_000, round(chernoff_tail(i / 5, models, (0.8, 0.9)), 6)) for name, models in made.items() for i in range(1, 9)]

    return _by_row(_pair_histograms(spark, sf_dir, 2).select("query_id", "raw0", "raw1"), rows, "query_id int, law string, delta_u long, p double")


def pred_poisson(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both bounds for the first two lists of each query, read down to 0.6, with rates fitted to their histograms."""

    def rows(q, h0, h1):
        alphas = [float((np.asarray(h, float) * np.arange(len(h) - 1, -1, -1)).sum() / np.sum(h)) for h in (h0, h1)]
        return [(q, i * 100_000, round(poisson_tail(i / 10, alphas, (0.6, 0.6), 10, "upper"), 6), round(poisson_tail(i / 10, alphas, (0.6, 0.6), 10, "lower"), 6)) for i in range(1, 13)]

    return _by_row(_pair_histograms(spark, sf_dir, 2).select("query_id", "raw0", "raw1"), rows, "query_id int, delta_u long, upper double, lower double")


def pred_undo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Convolutions kept up to date by taking out top cells, down to 0.6 in both lists: tails beyond 0.5."""

    def rows(q, h0, h1):
        undo = HistogramUndo([np.asarray(h0, float), np.asarray(h1, float)])
        for _ in range(4):
            undo.advance(0)
            undo.advance(1)
        return [(q, round(undo.tail(0.5, 10), 9))]

    return _by_row(_pair_histograms(spark, sf_dir, 2).select("query_id", "raw0", "raw1"), rows, "query_id int, p double")


def list_equi_depth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Upper edges of four cells of equal depth for the queried lists."""
    return stats.equi_depth(W.keyword(spark, sf_dir).lists, 4).select("list_id", F.posexplode("edges").alias("cell", "edge_u"))


def list_joint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Joint histogram of the first two lists of each query: entries by both lists' cells."""
    w = W.keyword(spark, sf_dir)
    return stats.joint_histograms(w.lists, w.queries, 10)


def list_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 parts nearest in price to 1200, as two sorted scans merged."""
    rows = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("item_id"), F.col("p_retailprice").cast("double").alias("value"))
    return numeric.neighbour_merge(rows, 1200.0, 20).select("item_id", F.round("distance", 6).alias("distance"))


def _pair_histograms(spark: SparkSession, sf_dir: str, t: int, cut_u: int | None = None) -> DataFrame:
    """One row for each query of at least t lists: the first t lists' histograms of ten cells."""
    w = W.keyword(spark, sf_dir, "zipf")
    hists = stats.list_histograms(w.lists, 10).select("list_id", F.transform("hist", lambda x: x.cast("double")).alias("hist"))
    rows = w.queries.where(F.col("ordinal") < t).join(hists, "list_id")
    grouped = rows.groupBy("query_id").agg(F.array_sort(F.collect_list(F.struct("ordinal", "hist"))).alias("x"), F.count("*").alias("n"))  # t lists
    whole = grouped.where(F.col("n") == t).select("query_id", *(F.get(F.col("x.hist"), F.lit(i)).alias(f"h{i}") for i in range(t)))
    cut = (lambda c: C.truncate(c, F.lit(cut_u), 10)) if cut_u else (lambda c: c)
    return whole.select("query_id", *(C.normalise(cut(F.col(f"h{i}"))).alias(f"h{i}") for i in range(t)), *(F.col(f"h{i}").alias(f"raw{i}") for i in range(t)))


def pred_hist_conv(spark: SparkSession, sf_dir: str, t: int) -> DataFrame:
    rows = _pair_histograms(spark, sf_dir, t)
    freq = reduce(C.convolve, (F.col(f"h{i}") for i in range(t)))
    return rows.select("query_id", F.posexplode(freq).alias("cell", "p")).select("query_id", F.col("cell").cast("long").alias("cell"), F.round("p", 9).alias("p"))


def pred_hist_tail(spark: SparkSession, sf_dir: str, bound: str) -> DataFrame:
    """Tails beyond 0.5 where both lists are read down to 0.6: rebuilt, or by the ratio of the full ones."""
    rows = _pair_histograms(spark, sf_dir, 2, 600_000 if bound == "truncated" else None)
    over = C.tail(C.convolve(F.col("h0"), F.col("h1")), 2, F.lit(500_000), 10)
    if bound == "truncated":
        return rows.select("query_id", F.round(over, 9).alias("p"))
    mass = lambda c: F.aggregate(F.slice(C.normalise(F.col(c)), 1, 6), F.lit(0.0), lambda a, x: a + x)
    return rows.select("query_id", F.round(F.greatest(F.lit(0.0), 1 - (1 - over) / (mass("raw0") * mass("raw1"))), 9).alias("p"))


def pred_max(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _pair_histograms(spark, sf_dir, 2)
    below = lambda c: F.aggregate(F.slice(F.col(c), 1, 5), F.lit(0.0), lambda a, x: a + x)
    return rows.select("query_id", F.round(1 - below("h0") * below("h1"), 9).alias("p"))


# --- guarantees and measures ---------------------------------------------------------------------


def _wanted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Results that each keyword query can have, 20 at most, counted in the documents."""
    counts = materialise(W.keyword_counts(spark, sf_dir), "counts")
    queries = materialise(W.keyword_queries(text.document_frequencies(counts)), "queries")
    return guarantees.wanted_results(counts.join(small(queries), "list_id").select("query_id", "item_id"), 20)


def precision_pmf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return guarantees.precision_pmf_of(_wanted(spark, sf_dir), EPS)


def expected_precision(spark: SparkSession, sf_dir: str) -> DataFrame:
    return precision_pmf(spark, sf_dir).groupBy("query_id", "k").agg(F.round(F.sum(F.col("p") * F.col("r") / F.col("k")), 6).alias("mean"))


def precision_tail_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    return guarantees.precision_tail_of(_wanted(spark, sf_dir), EPS)


def calibration(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Items that predictions dropped, by strategy: how many of them belong to the true top k."""
    w = W.keyword(spark, sf_dir, "zipf")
    run = run_topk_many(w.lists, w.queries, {s: plan(s, "hist", keep_drops=True) for s in ("grouped", "single_queue", "bounded")})
    return guarantees.calibration(run.drops, rank_all(bind(w.lists, w.queries), K), K, EPS)


def _unseen_quality(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    feed = feed_of(W.keyword(spark, sf_dir, "uniform"))
    results, accesses = relational.unseen_only_uniform(feed, K, PERIOD, EPS)
    return results, accesses, rank_all(feed)


def measure_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    results, _, ranking = _unseen_quality(spark, sf_dir)
    return measures.quality(results, ranking, K).select("query_id", "precision", "recall", "rank_distance", "score_error")


def measure_macro_micro(spark: SparkSession, sf_dir: str) -> DataFrame:
    results, _, ranking = _unseen_quality(spark, sf_dir)
    macro = measures.macro(measures.quality(results, ranking, K)).select(F.col("precision").alias("macro"))
    return macro.crossJoin(measures.micro_precision(results, ranking, K).select(F.col("precision").alias("micro")))


def measure_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.keyword(spark, sf_dir, "zipf")
    run = run_topk_many(w.lists, w.queries, {s: plan(s, "none") for s in ("exact_sorted", "exact_random")})
    return measures.totals(run.stats).select("strategy", "accesses")


def measure_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accesses by number of lists and score model with totals, as in a report."""
    rows = []
    for scores in ("uniform", "zipf"):
        w = W.keyword(spark, sf_dir, scores)
        sizes = w.queries.groupBy("query_id").agg(F.count("*").alias("m"))
        run = run_topk(w.lists, w.queries, plan("exact_sorted", "none"))
        rows.append(run.stats.select("query_id", "accesses").join(sizes, "query_id").withColumn("scores", F.lit(scores)))
    return rows[0].unionAll(rows[1]).cube("scores", "m").agg(F.sum("accesses").alias("accesses"), F.count("*").alias("queries"))


# --- experiments ---------------------------------------------------------------------------------

FIVE = (("exact_sorted", "none"), ("grouped", "hist"), ("unseen_only", "hist"), ("single_queue", "hist"), ("bounded", "hist"))
#: Parameters of the published baseline.
PUBLISHED = {"k": 20, "period": 200, "bound": 200, "eps": 0.1}
EPSILONS = (0.01, 0.05, 0.1, 0.2, 0.5)


def compare(w: W.Workload, runs: dict[str, Strategy], n_cells: int = CELLS) -> DataFrame:
    """Costs, savings against the exact scan of the same k, quality and its prediction, for several runs over one read of the lists."""
    return by_mass(w, runs, n_cells, {"list": None}).drop("mass")


def by_mass(w: W.Workload, runs: dict[str, Strategy], n_cells: int = CELLS, masses: dict[str, int | None] | None = None) -> DataFrame:
    """The same runs with histograms over a list's entries, and over all items of the corpus, over one read of the lists."""
    spark = w.queries.sparkSession
    masses = {"list": None, "corpus": w.n_items} if masses is None else masses
    ranking = materialise(rank_all(bind(w.lists, w.queries)), "ranking")
    bases = {s.k: f"base {s.k}" for s in runs.values()}
    every = {f"{mass} {name}": s for mass in masses for name, s in runs.items()}
    sizes = {f"{mass} {name}": n for mass, n in masses.items() for name in runs}
    every |= {name: Strategy("exact_sorted", "none", k=k, period=next(s.period for s in runs.values())) for k, name in bases.items()}
    own = {} if any(s.predictor == "normal" for s in runs.values()) and set(sizes.values()) == {None} else {"masses": sizes | dict.fromkeys(bases.values())}
    run = run_topk_many(w.lists, w.queries, every, n_cells=n_cells, **own)
    results, costs = materialise(run.results, "results"), materialise(measures.totals(run.stats, "run"), "costs")
    asked = spark.createDataFrame([(f"{mass} {name}", name, mass, s.k, s.eps, bases[s.k], guarantees.expected_precision(s.eps) if s.name != "exact_sorted" else 1.0) for mass in masses for name, s in runs.items()], "run string, name string, mass string, k int, eps double, base string, predicted double")
    good = measures.macro(measures.quality_of_runs(results, ranking, asked.select("run", "k")), "run")
    base = costs.select(F.col("run").alias("base"), F.col("accesses").alias("a0"), F.col("elapsed_ms").alias("t0"))
    found = costs.join(small(asked), "run").join(good, "run").join(small(base), "base")
    factors = [F.round(F.col("a0") / F.col("accesses"), 3).alias("access_factor"), F.round(F.col("t0") / F.greatest("elapsed_ms", F.lit(1e-3)), 3).alias("time_factor")]
    return found.select(F.col("name").alias("run"), "strategy", "predictor", "k", "eps", "queries", "accesses", "lookups", F.round("elapsed_ms", 1).alias("elapsed_ms"), "peak_queue", "predictor_calls", *factors, "precision", "tie_precision", "rank_distance", "score_error", F.col("predicted").alias("predicted_precision"), F.round(F.col("precision") - F.col("predicted"), 6).alias("prediction_gap"), "mass")


def five(**options) -> dict[str, Strategy]:
    return {s: Strategy(s, p, **(PUBLISHED | options)) for s, p in FIVE}


def exp_baseline(spark: SparkSession, sf_dir: str, workload) -> DataFrame:
    """The five methods at the published parameters, the same for all workloads."""
    return by_mass(workload(spark, sf_dir), five())


def exp_sweep(spark: SparkSession, sf_dir: str, option: str, values, strategies=FIVE) -> DataFrame:
    """One parameter varied around the published ones, on Zipf scores."""
    w = W.keyword(spark, sf_dir, "zipf")
    runs = {f"{s} {option}={v}": Strategy(s, p, **(PUBLISHED | {option: v})) for v in values for s, p in strategies}
    return compare(w, runs)


def exp_bins(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.keyword(spark, sf_dir, "zipf")
    return reduce(DataFrame.unionAll, [compare(w, {f"{s} n_cells={n}": x for s, x in five().items()}, n) for n in (25, 50, 100, 200, 1000)])


def exp_predictors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predictors under ``grouped`` over eps on three score models, without the three costliest queries (as published)."""
    out = []
    for scores in ("tfidf", "uniform", "zipf"):
        w = W.keyword(spark, sf_dir, scores)
        costly = bind(w.lists, w.queries).groupBy("query_id").count().orderBy(F.desc("count"), "query_id").limit(3)
        kept = W.Workload(w.lists, w.queries.join(F.broadcast(costly), "query_id", "left_anti"), w.n_items)
        runs = {f"{p} eps={e}": Strategy("grouped", p, **(PUBLISHED | {"eps": e})) for e in EPSILONS for p in PREDICTORS}
        out.append(compare(kept, runs).withColumn("scores", F.lit(scores)))
    return reduce(DataFrame.unionAll, out)


def exp_single_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three queries with the longest lists of the keyword and the catalogue workload, one by one."""
    out = []
    for name, w in {"keyword": W.keyword(spark, sf_dir, "zipf"), "catalogue": W.catalogue(spark, sf_dir)}.items():
        longest = bind(w.lists, w.queries).groupBy("query_id").count().orderBy(F.desc("count"), "query_id").limit(3)
        few = W.Workload(w.lists, w.queries.join(F.broadcast(longest), "query_id", "left_semi"), w.n_items)
        ranking = materialise(rank_all(bind(few.lists, few.queries)), "ranking")
        run = run_topk_many(few.lists, few.queries, five())
        good = measures.quality_of_runs(run.results, ranking, spark.createDataFrame([(s, 20) for s, _ in FIVE], "run string, k int"))
        costs = run.stats.select("run", "query_id", "accesses", "elapsed_ms", "peak_queue", "stop_reason")
        out.append(costs.join(good.select("run", "query_id", "precision", "rank_distance", "score_error"), ["run", "query_id"]).withColumn("workload", F.lit(name)))
    return out[0].unionAll(out[1])


def exp_comparators(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cheap ways to approximate that promise nothing, a test of every candidate at every step, and other readings of the strategies."""
    made = lambda name, predictor="hist", **o: Strategy(name, predictor, **(PUBLISHED | o))
    runs = {f"slack {x}": made("slack_stop", "none", slack=x) for x in (0.9, 0.7, 0.5)} | {f"depth {d}": made("prefix_cut", "none", depth=d) for d in (20, 60, 200)}
    runs |= {"every step": made("every_step"), "mean": made("grouped", "mean"), "normal": made("grouped", "normal"), "undo": made("grouped", "hist_undo"), "exact virtual": made("grouped", virtual="exact"), "random": made("exact_random", "none")}
    runs |= {f"{s} {x}": made(s, on_reencounter=x) for s in ("grouped", "single_queue", "bounded") for x in ("tombstone", "forget", "resume")}
    return compare(W.keyword(spark, sf_dir, "zipf"), runs)


def exp_overheads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predictions, groups, drops and queues of each strategy on the expanded workload, whose queries have most lists."""
    w = W.keyword(spark, sf_dir, "tfidf", expanded=True)
    run = run_topk_many(w.lists, w.queries, five(), n_items=w.n_items)
    rows = [measures.overheads(run.trace.where(F.col("run") == s)).withColumn("strategy", F.lit(s)) for s, _ in FIVE]
    return reduce(DataFrame.unionAll, rows)


def keyword(scores: str, expanded: bool = False):
    return partial(W.keyword, scores=scores, expanded=expanded)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Grouped candidates under the histogram predictor on the Zipf-scored keyword queries."""
    return strategy_run(spark, sf_dir, "grouped", "hist")[0].results


def queries() -> dict[str, Query]:
    from rankprobe import surrounding
    from rankprobe.streaming import events

    q: dict[str, Query] = {f"lists_{s}": partial(lists_text, scores=s) for s in ("tfidf", "uniform", "zipf")}
    q |= {f"lists_dice_{s}": partial(lists_dice, kind=s) for s in ("genre", "cast")}
    q |= {"lists_numeric": partial(lists_of, workload=W.preference), "lists_vector": partial(lists_of, workload=W.vectors), "lists_cosine": partial(lists_of, workload=partial(W.vectors, kind="cosine")), "lists_catalogue": partial(lists_of, workload=W.catalogue)}
    q |= {"lists_authority": W.authority_lists, "lists_labelled": W.labelled_list, "lists_product": lists_product, "list_stats": list_statistics, "list_histograms": list_histograms, "list_blocks_meta": list_blocks_meta}
    loads = {"keyword": keyword("tfidf"), "expanded": keyword("tfidf", True), "catalogue": W.catalogue, "preference": W.preference, "vector": W.vectors, "passages": W.passages, "turns": partial(W.passages, kind="turns")}
    q |= {f"queries_{n}": partial(queries_of, workload=w) for n, w in loads.items()}
    q |= {f"schedule_{s}": partial(schedule_of, kind=s) for s in ("round_robin", "merged")}
    q |= {f"state_{s}": partial(state_of, what=s) for s in ("worst_seen", "highs", "best", "min_k", "groups")}
    q |= {f"truth_{n}": partial(truth_of, workload=w) for n, w in (loads | {"uniform": keyword("uniform"), "zipf": keyword("zipf"), "cosine": partial(W.vectors, kind="cosine"), "authority": W.authority, "events": W.events}).items()}
    q |= {"truth_max": partial(truth_of, workload=keyword("uniform"), aggregate="max"), "truth_weighted": truth_weighted, "truth_product": truth_product}
    q |= {"list_equi_depth": list_equi_depth, "list_joint": list_joint, "list_neighbours": list_neighbours}
    q |= {"exact_sorted_topk": partial(exact_sorted_of, what="topk"), "exact_sorted_accesses": partial(exact_sorted_of, what="accesses"), "exact_sorted_kernel": exact_stored_accesses, "exact_random_accesses": exact_random_accesses, "exact_random_kernel": exact_random_kernel}
    q |= {"unseen_only_topk": partial(unseen_only_of, what=0), "unseen_only_accesses": partial(unseen_only_of, what=1)}
    q |= {f"{s}_uniform": partial(strategy_uniform, name=s) for s in ("grouped", "single_queue", "bounded", "unseen_only")}
    q |= {f"rounds_{s}": partial(rounds_uniform, name=s) for s in ("single_queue", "bounded")}
    q |= {f"{s}_topk": partial(strategy_topk, name=s) for s in ("grouped", "single_queue", "bounded")} | {"traces": traces, "reads_of_strategies": reads_of_strategies}
    q |= {f"{s}_eps0": partial(eps0_scores, name=s) for s in ("grouped", "single_queue", "exact_sorted")}
    q |= {"pred_uniform1": pred_uniform1, "pred_uniform2": pred_uniform2, "pred_uniform_exact": pred_uniform_exact, "pred_chernoff": pred_chernoff, "pred_dependent": pred_dependent, "pred_laws": pred_laws, "pred_poisson_tail": pred_poisson, "pred_undo": pred_undo, "pred_max": pred_max}
    q |= {"pred_hist_conv2": partial(pred_hist_conv, t=2), "pred_hist_conv3": partial(pred_hist_conv, t=3), "pred_hist_truncated": partial(pred_hist_tail, bound="truncated"), "pred_hist_lower": partial(pred_hist_tail, bound="lower")}
    q |= {"precision_pmf": precision_pmf, "expected_precision": expected_precision, "precision_tail_bound": precision_tail_bound, "predictor_calibration": calibration}
    q |= {"measure_quality": measure_quality, "measure_macro_micro": measure_macro_micro, "measure_totals": measure_totals, "measure_cube": measure_cube}
    q |= {"exp_baseline_keyword": partial(exp_baseline, workload=keyword("tfidf")), "exp_baseline_uniform": partial(exp_baseline, workload=keyword("uniform")), "exp_baseline_zipf": partial(exp_baseline, workload=keyword("zipf")), "exp_baseline_expanded": partial(exp_baseline, workload=keyword("tfidf", True)), "exp_baseline_authority": partial(exp_baseline, workload=W.authority), "exp_baseline_catalogue": partial(exp_baseline, workload=W.catalogue)}
    q |= {"exp_eps": partial(exp_sweep, option="eps", values=EPSILONS), "exp_k": partial(exp_sweep, option="k", values=(1, 10, 20, 50, 100, 200)), "exp_bins": exp_bins, "exp_bound": partial(exp_sweep, option="bound", values=(20, 50, 100, 200, 400), strategies=FIVE[4:])}
    q |= {"exp_predictors": exp_predictors, "exp_single_query": exp_single_query, "exp_comparators": exp_comparators, "exp_overheads": exp_overheads}
    return q | surrounding.queries() | events.queries()
