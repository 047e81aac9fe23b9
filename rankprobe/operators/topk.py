"""``run_topk``: many queries at once, each scanned by one task.

Queries read a prefix of their lists. A query that the prefix does not settle is read again with a
prefix several times as long, so what is read in total stays proportional to what it needs, and
no query's lists are read whole unless it needs them.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankprobe.functions.predictors import ListModel
from rankprobe.lists.blocks import StoredLists
from rankprobe.lists.stats import correlations, list_histograms
from rankprobe.operators.kernel import DROP_ONLY, Scan, Strategy
from rankprobe.operators.sweep import Entries, supports
from rankprobe.plans.query import bind
from rankprobe.plans.schedule import lengths_of, schedule
from rankprobe.session import materialise, ship_code, small

RESULT = "query_id int, rank int, item_id long, worst_u long, best_u long"
TRACE = "query_id int, checkpoint long, step long, min_k_u long, threshold_u long, queue_size long, dropped long, groups_alive long, predictor_calls long"
DROPS = "query_id int, step long, item_id long, worst_u long, best_u long"
STATS = "query_id int, strategy string, predictor string, accesses long, lookups long, elapsed_ms double, peak_queue long, predictor_calls long, stop_reason string, guarantee boolean, finished boolean, dropped long"
_BOTH = "kind string, run int, query_id int, a long, b long, c long, d long, e long, f long, g long, h long, elapsed_ms double, text string, flag boolean"

#: Entries of each list that a scan begins with, if two periods are not more: each further depth takes several jobs.
FIRST_PREFIX = 8192
#: Tasks for each core that queries are dealt to, as some have far more entries than others.
TASKS_PER_CORE = 4
#: Entries of a query that one task may hold (about 60 bytes each).
KERNEL_ENTRIES = 20_000_000


@dataclass
class TopkRun:
    """``reads``: what each query fetched at each depth (null: whole lists), and its lists' entries in all.

    ``drops``: items that the predictor dropped, where the strategy keeps them.
    """

    results: DataFrame
    stats: DataFrame
    trace: DataFrame
    reads: DataFrame | None = None
    drops: DataFrame | None = None


def list_models(lists: DataFrame, queries: DataFrame, n_cells: int = 100, n_items: int | None = None) -> DataFrame:
    """What the kernel needs to know of each query's lists; lists without entries are empty ones."""
    stats = list_histograms(lists.join(queries.select("list_id").distinct(), "list_id", "left_semi"), n_cells, n_items)
    rows = queries.join(stats, "list_id", "left")
    flat = F.coalesce("hist", F.array_repeat(F.lit(0).cast("long"), n_cells))
    return rows.select("query_id", "ordinal", F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("max_u", F.lit(0)).alias("max_u"), F.coalesce("min_u", F.lit(0)).alias("min_u"), F.coalesce("alpha", F.lit(0.0)).alias("alpha"), flat.alias("hist"), "weight")


def _essence(s: Strategy) -> Strategy:
    """The same for strategies that scan alike: an exact scan makes no predictions, so it has no eps."""
    return replace(s, predictor="none", eps=0.0, bound=1) if s.name == "exact_sorted" else s


def known_lists(rows: list, use_list_min: bool = False, n_items: int | None = None) -> list[ListModel]:
    """What `list_models` found of a query's lists, by ordinal, for its predictor; the same in all engines.

    ``n_items``: the corpus mass that these models lack.
    """
    out, most = [], int(max(r["ordinal"] for r in rows)) + 1
    for r in rows:
        hist, alpha, w = np.array(r["hist"], float), r["alpha"], r["weight"]
        if n_items is not None and r["n"]:
            hist[0] += n_items - r["n"]
            alpha = float((hist * np.arange(len(hist) - 1, -1, -1)).sum()) / float(hist.sum())
        if w != 1:  # such a weight stretches a list's cells: its histogram is laid out anew over (0, 1]
            place = np.clip(np.ceil((np.arange(len(hist)) + 1) * w).astype(int) - 1, 0, len(hist) - 1)
            hist = np.bincount(place, weights=hist, minlength=len(hist))
        rho = np.pad(np.asarray(r["rho"], float), (0, most))[:most] if "rho" in r else None
        out.append(ListModel(hist, alpha, r["min_u"] / 1e6 if use_list_min else 0.0, ordinal=int(r["ordinal"]), rho=rho))
    return out


def _scan_query(entries: pd.DataFrame, models: pd.DataFrame, runs: list[Strategy], use_list_min: bool, masses: list[int | None]) -> pd.DataFrame:
    names = [c.split()[0] for c in _BOTH.split(", ")]
    if not len(models):
        return pd.DataFrame(columns=names)
    models = models.sort_values("ordinal")
    found = models.to_dict("records")
    known = {mass: known_lists(found, use_list_min, mass) for mass in masses}
    entries = entries.sort_values("step")
    ordinal, item, score = entries.ordinal.to_numpy(), entries.item_id.to_numpy(), entries.score_u.to_numpy()
    firsts = np.round(models.max_u.to_numpy() * models.weight.to_numpy()).astype(np.int64)
    q, rows, lengths = int(models.query_id.iloc[0]), [], models.n.to_numpy()
    asked = [(n, _essence(runs[n])) for n in models["open"].iloc[0]]
    asked = [(n, s, masses[0] if s.predictor == "none" else masses[n]) for n, s in asked]
    shared = Entries(ordinal, item, score, lengths, firsts) if any(supports(s) for _, s, _ in asked) else None
    gaps, outcomes = {}, {}
    for n, s, mass in asked:
        if (s, mass) not in outcomes:
            own = gaps.setdefault((s.predictor, s.eps, s.aggregate, mass), {})
            outcomes[s, mass] = Scan(ordinal, item, score, known[mass], lengths, firsts, s, shared if supports(s) else None, own).run()
        out = outcomes[s, mass]
        rows += [("result", int(n), q, r + 1, int(i), int(w), int(b), 0, 0, 0, 0, 0.0, "", True) for r, (i, w, b) in enumerate(zip(out.items, out.worst, out.best, strict=True))]
        rows += [("trace", int(n), q, *map(int, t), 0.0, "", True) for t in out.trace]
        rows += [("drop", int(n), q, *map(int, d), 0, 0, 0, 0, 0.0, "", True) for d in out.drops]
        rows.append(("stats", int(n), q, out.accesses, out.lookups, out.peak_queue, out.predictor_calls, len(entries), out.dropped, 0, 0, out.elapsed_ms, out.stop_reason, out.finished))
    return pd.DataFrame(rows, columns=names)


def _heads(lists: DataFrame | StoredLists, asked: DataFrame, depth: int | None) -> DataFrame:
    if isinstance(lists, StoredLists):
        return lists.head(asked, depth)
    return lists if depth is None else lists.where(F.col("pos") <= depth)


def run_topk_many(lists: DataFrame | StoredLists, queries: DataFrame, runs: dict[str, Strategy], *, n_cells: int = 100, n_items: int | None = None, order: str = "round_robin", use_list_min: bool = False, prefix: int | None | str = "auto", growth: int = 4, models: DataFrame | None = None, masses: dict[str, int | None] | None = None) -> TopkRun:
    """Evaluate all queries with several strategies over one read of the lists; see `run_topk`.

    ``masses``: each run's ``n_items``, where runs differ in it; what does not depend on it is done once.
    All outputs have ``run``, the strategy's name in ``runs``, before their other columns.
    """
    from rankprobe.operators import rounds

    plans = list(runs.values())
    if masses is not None and (n_items is not None or any(s.predictor == "normal" for s in plans)):
        raise ValueError("runs with masses of their own have no common one, on which correlations depend")
    own_masses = [None if masses is None else masses[name] for name in runs]
    whole = order != "round_robin" or any(s.name == "exact_random" for s in plans)
    if prefix == "auto":
        prefix = None if whole else max(FIRST_PREFIX, 2 * max(s.period for s in plans))
    elif prefix is not None and whole:
        raise ValueError("only a round robin without look-ups reads the lists' heads first")
    ship_code(queries.sparkSession)
    models = materialise(list_models(_heads(lists, queries, None), queries, n_cells, n_items), "models") if models is None else models
    if any(s.predictor == "normal" for s in plans):
        models = materialise(models.join(correlations(bind(_heads(lists, queries, None), queries), n_items), ["query_id", "ordinal"], "left"), "models")
    lengths = materialise(lengths_of(models), "lengths")
    parts, reads, depth, apart = [], [], prefix, []
    left = queries.select("query_id").distinct().withColumn("open", F.array(*(F.lit(n) for n in range(len(plans)))))
    while True:
        asked = queries.join(small(left.select("query_id")), "query_id", "left_semi")
        feed = schedule(bind(_heads(lists, asked, depth), asked), order, lengths).select("query_id", "ordinal", "item_id", "score_u", "step")
        known = models.join(small(left), "query_id")
        tasks = TASKS_PER_CORE * queries.sparkSession.sparkContext.defaultParallelism
        both = feed.repartition(tasks, "query_id").groupBy("query_id").cogroup(known.repartition(tasks, "query_id").groupBy("query_id")).applyInPandas(lambda a, b: _scan_query(a, b, plans, use_list_min, own_masses), _BOTH)
        done = materialise(both, "scan")
        upto = F.col("n") if depth is None else F.least("n", F.lit(depth))
        reads.append(known.groupBy("query_id").agg(F.sum(upto).cast("long").alias("fetched"), F.sum("n").cast("long").alias("entries"), F.first("open").alias("open")).withColumn("depth", F.lit(depth).cast("long")))
        open_ = done.where("kind = 'stats' and not flag") if depth is not None else None
        if open_ is None or open_.isEmpty():
            parts.append(done)
            break
        parts.append(done.join(open_.select("query_id", "run"), ["query_id", "run"], "left_anti"))
        left = materialise(open_.groupBy("query_id").agg(F.sort_array(F.collect_list("run")).alias("open")), "open")  # a query's runs
        depth *= growth
        if all(rounds.supports(s) for s in plans):
            # queries that outgrow a task go on as rounds over a candidate table
            large = models.groupBy("query_id").agg(F.sum(F.least("n", F.lit(depth))).alias("held")).where(F.col("held") > KERNEL_ENTRIES).select("query_id")
            huge = materialise(left.join(large, "query_id", "left_semi").withColumn("run", F.explode("open")), "huge")
            for n in sorted(r.run for r in huge.select("run").distinct().collect()):
                few = queries.join(small(huge.where(F.col("run") == n).select("query_id")), "query_id", "left_semi")
                apart.append((list(runs)[n], rounds.run_rounds(lists, few, plans[n], models=models, use_list_min=use_list_min, mass=own_masses[n])))
            left = left.join(large, "query_id", "left_anti")
    rows = reduce(DataFrame.unionByName, parts)
    label = F.element_at(F.array(*(F.lit(x) for x in runs)), F.col("run") + 1).alias("run")
    by_run = lambda f: F.element_at(F.array(*(F.lit(f(s)) for s in plans)), F.col("run") + 1)
    of = lambda kind, schema, source: rows.where(F.col("kind") == kind).select(label, "query_id", *[F.col(a).cast(t).alias(n) for a, (n, t) in zip(source, [x.split() for x in schema.split(", ")[1:]], strict=False)])
    results, trace = of("result", RESULT, "abcd"), of("trace", TRACE, "abcdefgh")
    stats = rows.where("kind = 'stats'").select(label, "query_id", by_run(lambda s: s.name).alias("strategy"), by_run(lambda s: s.predictor).alias("predictor"), F.col("a").alias("accesses"), F.col("b").alias("lookups"), "elapsed_ms", F.col("c").alias("peak_queue"), F.col("d").alias("predictor_calls"), F.col("text").alias("stop_reason"), by_run(lambda s: s.name in DROP_ONLY).alias("guarantee"), F.col("flag").alias("finished"), F.col("f").alias("dropped"))
    fetched = reduce(DataFrame.unionAll, reads).withColumn("run", F.explode("open")).select(label, "query_id", "depth", "fetched", "entries")
    if apart:
        more = [[getattr(run, part).select(F.lit(name).alias("run"), "*") for name, run in apart] for part in ("results", "stats", "trace")]
        results, stats, trace = (reduce(DataFrame.unionByName, [own, *others]) for own, others in zip((results, stats, trace), more, strict=True))
        fetched = reduce(DataFrame.unionByName, [fetched, *(run.reads.withColumn("run", F.lit(name)) for name, run in apart)])
    return TopkRun(results, stats, trace, fetched, of("drop", DROPS, "abcd"))


def run_topk(lists: DataFrame | StoredLists, queries: DataFrame, strategy: Strategy | str = "grouped", *, n_cells: int = 100, n_items: int | None = None, order: str = "round_robin", use_list_min: bool = False, prefix: int | None | str = "auto", growth: int = 4, models: DataFrame | None = None, **options) -> TopkRun:
    """Evaluate all queries with one strategy.

    ``lists``: a table with positions, or `StoredLists`, of which only blocks within the asked depth
    are read. ``prefix``: entries of each list to begin with; ``auto`` takes two periods, at least
    FIRST_PREFIX; queries left open are read again ``growth`` times as deep (None: whole lists at
    once, which scans in descending score and with look-ups always take). ``n_items``: histograms
    then count the items a list lacks as scores of 0 (corpus mass). ``models``: what `list_models`
    gave for the same lists and queries, where several runs share it. Other options are `Strategy`'s.
    A query on lists that are all empty gives no results and reads nothing. A query whose next depth
    exceeds KERNEL_ENTRIES goes on in the round engine, where its strategy has one.
    """
    s = strategy if isinstance(strategy, Strategy) else Strategy(strategy, **options)
    run = run_topk_many(lists, queries, {s.name: s}, n_cells=n_cells, n_items=n_items, order=order, use_list_min=use_list_min, prefix=prefix, growth=growth, models=models)
    return TopkRun(*(x.drop("run") for x in (run.results, run.stats, run.trace, run.reads, run.drops)))
