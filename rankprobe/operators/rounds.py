"""The round engine: for few queries whose candidate sets outgrow a task.

Candidates are a table. Each round fetches the entries of the next ``period`` steps of every open
query, and no others: lists take turns, so the driver knows from their lengths which positions of
each list they are. Their scores are added to the candidates by an aggregate, and drops are joins
with tables that hold one row for each query or for each (query, mask) in use: highs, min-k and
the predictor's cutoffs. Only those small tables and the stop flags come to the driver. The state
is written to the shared folder after each round, so nothing is recomputed and lost executors cost
one round at most; the state before it is removed.

While all that a query has read fits in a task, its round takes many periods at once (a stint): a task gets
the query's candidates and the fresh entries, goes on as the kernel does, and gives the candidates back.

Answers, checkpoints and all other figures but times are those of the per-query kernel, so it does not matter to a
result at which size of a query this engine takes over.
"""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankprobe.functions.predictors import INFINITE
from rankprobe.lists.blocks import StoredLists
from rankprobe.lists.stats import correlations
from rankprobe.operators.kernel import DROP_ONLY, Outcome, Scan, Strategy
from rankprobe.operators.topk import KERNEL_ENTRIES, TopkRun, known_lists, list_models
from rankprobe.plans.query import bind
from rankprobe.plans.schedule import turn_step
from rankprobe.session import discard, materialise, ship_code, small

SUPPORTED = ("exact_sorted", "exact_random", "grouped", "unseen_only", "single_queue", "bounded", "every_step")
CANDIDATES = "query_id int, item_id long, seen long, worst_u long, queued long, dead boolean"
#: Entries that a query may have read where its round is a stint; beyond them a round takes one period.
STINT_ENTRIES = KERNEL_ENTRIES
#: Periods of the first stint; each stint takes STINT times as many as the one before.
STINT = 4
_STINT = CANDIDATES + ", kind string, row array<long>, reason string"


def supports(s: Strategy) -> bool:
    """Sums whose dropped items stay so or resume; scans by look-up or by the access are kernel matters in `run_topk`."""
    return s.name in SUPPORTED and s.aggregate == "sum" and s.again != "forget" and s.stop_check == "period" and not s.keep_drops


class _Query:
    """What the driver keeps of a query: its lists' models, highs and progress, and a scan without entries that finds cutoffs."""

    def __init__(self, rows, s: Strategy, use_list_min: bool, mass: int | None):
        rows = sorted((r.asDict() for r in rows), key=lambda r: r["ordinal"])
        self.lists, self.weights = [r["list_id"] for r in rows], [r["weight"] for r in rows]
        self.lengths, self.high, self.done = [r["n"] for r in rows], [round(r["max_u"] * r["weight"]) for r in rows], [0] * len(rows)
        none = np.empty(0, np.int64)
        self.scan = Scan(none, none, none, known_lists(rows, use_list_min, mass), np.array(self.lengths), np.array(self.high), s)
        self.admit, self.accesses, self.peak, self.reason, self.lookups = True, 0, 0, "", 0
        self.looks, self.calls, self.dropped, self.fetched, self.deepest, self.elapsed_ms = 0, 0, 0, 0, 0, 0.0

    def remainder(self, mask: int) -> int:
        return sum(h for k, h in enumerate(self.high) if not mask >> k & 1)

    def look(self) -> None:
        """Cutoffs are those of the bounds of now; predictions are counted on."""
        self.scan.high, self.scan.cutoffs, self.scan.sums = np.array(self.high, np.int64), {}, {}
        self.scan.predictor.calls = self.calls

    def cutoff(self, mask: int) -> float:
        gap = self.scan.cutoff(mask)
        self.calls = self.scan.predictor.calls
        return gap

    def fetch(self, upto: list[int]) -> None:
        """Counts what is read for a round that goes on to ``upto``."""
        self.fetched, self.deepest = self.fetched + sum(upto) - sum(self.done), max(self.deepest, *upto)

    def advance(self, period: int) -> list[int]:
        """How far each list is read after ``period`` further steps."""
        upto, want = list(self.done), sum(self.done) + period
        low, high = min((d for d, n in zip(upto, self.lengths, strict=True) if d < n), default=0), max(self.lengths, default=0)
        while low < high:  # the last whole turn that fits
            mid = (low + high + 1) // 2
            low, high = (mid, high) if sum(min(n, mid) for n in self.lengths) <= want else (low, mid - 1)
        upto = [min(n, low) for n in self.lengths]
        for k, n in enumerate(self.lengths):  # and the part of the next one
            if sum(upto) < want and n > low:
                upto[k] += 1
        return upto


def _fresh(lists: DataFrame | StoredLists, held: dict[int, _Query], plan: dict[int, list[int]]) -> DataFrame:
    """``query_id, ordinal, item_id, score_u, step, admit``: the entries between what is read and the plan."""
    rows = [(q, k, held[q].lists[k], float(held[q].weights[k]), held[q].done[k], upto[k], held[q].lengths, held[q].admit) for q, upto in plan.items() for k in range(len(upto)) if upto[k] > held[q].done[k]]
    spark = _session(lists)
    asked = spark.createDataFrame(rows, "query_id int, ordinal int, list_id string, weight double, first long, last long, lengths array<long>, admit boolean")
    deepest, least = max((r[5] for r in rows), default=0), min((r[4] for r in rows), default=0)
    entries = lists.head(asked, deepest) if isinstance(lists, StoredLists) else lists.where(F.col("pos") <= deepest)
    met = entries.where(F.col("pos") > least).join(small(asked), "list_id").where((F.col("pos") > F.col("first")) & (F.col("pos") <= F.col("last")))
    scaled = F.when(F.col("weight") == 1, F.col("score_u")).otherwise(F.round(F.col("score_u") * F.col("weight")).cast("long"))
    return met.select("query_id", "ordinal", "item_id", scaled.alias("score_u"), turn_step(F.col("pos"), F.col("ordinal"), F.col("lengths")).alias("step"), "admit")


def _session(lists: DataFrame | StoredLists) -> SparkSession:
    return SparkSession.active() if isinstance(lists, StoredLists) else lists.sparkSession


def _touched(fresh: DataFrame, held: dict[int, _Query], plan: dict[int, list[int]]) -> DataFrame:
    """``query_id, item_id, mask, gain, admit, highs``: each item met in the round, and the highs at its last touch.

    The window runs over the steps of one round, ``period`` of a query.
    """
    most = max((len(held[q].high) for q in plan), default=1)
    before = _session(fresh).createDataFrame([(q, held[q].high + [0] * (most - len(held[q].high)), [0 if upto >= n else 1 for upto, n in zip(plan[q], held[q].lengths, strict=True)] + [0] * (most - len(held[q].high)), plan[q] + [0] * (most - len(plan[q]))) for q in plan], "query_id int, start array<long>, alive array<int>, upto array<long>")
    order = Window.partitionBy("query_id").orderBy("step")
    own = lambda k: F.when(F.col("ordinal") == k, F.col("score_u"))
    reads = lambda k: F.count(own(k)).over(order) == F.count(own(k)).over(Window.partitionBy("query_id"))
    high = lambda k: F.when(reads(k) & (F.get("alive", F.lit(k)) == 0), 0).otherwise(F.coalesce(F.last(own(k), ignorenulls=True).over(order), F.get("start", F.lit(k))))
    timed = fresh.join(small(before), "query_id").withColumn("highs", F.array(*(high(k) for k in range(most))))
    return timed.groupBy("query_id", "item_id").agg(F.bit_or(F.expr("shiftleft(1L, ordinal)")).alias("mask"), F.sum("score_u").alias("gain"), F.first("admit").alias("admit"), F.max_by("highs", "step").alias("highs"))


def _grown(state: DataFrame, gained: DataFrame, resume: bool) -> DataFrame:
    """The candidates with what they gained; items met first enter if their query still admits any."""
    both = state.join(gained, ["query_id", "item_id"], "full")
    keep = F.col("seen").isNotNull() | F.coalesce("admit", F.lit(False))
    met, dead = F.col("mask").isNotNull(), F.coalesce("dead", F.lit(False))
    takes = F.lit(True) if resume else ~dead
    seen = F.coalesce("seen", F.lit(0).cast("long")).bitwiseOR(F.when(takes, F.coalesce("mask", F.lit(0).cast("long"))).otherwise(0).cast("long"))
    worst = (F.coalesce("worst_u", F.lit(0)) + F.when(takes, F.coalesce("gain", F.lit(0))).otherwise(0)).cast("long")
    grown = both.where(keep).withColumn("seen", seen).withColumn("worst_u", worst)
    missing = F.aggregate(F.transform("highs", lambda h, k: F.when(F.col("seen").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), k)) == 0, h).otherwise(0)), F.lit(0).cast("long"), lambda a, h: a + h)
    queued = F.when(met & takes, F.col("worst_u") + missing).otherwise(F.col("queued")).cast("long")
    return grown.select("query_id", "item_id", "seen", "worst_u", queued.alias("queued"), (dead & ~met if resume else dead).alias("dead"))


def _looked_up(state: DataFrame, fresh: DataFrame, lists: DataFrame | StoredLists, queries: DataFrame) -> tuple[DataFrame, DataFrame]:
    """State with the full scores of the items met first, and how many each query looked up."""
    new = materialise(fresh.select("query_id", "item_id").distinct().join(state.select("query_id", "item_id"), ["query_id", "item_id"], "left_anti"), "new")
    asked = queries.join(small(new.select("query_id").distinct()), "query_id", "left_semi")
    whole = lists.head(asked, None) if isinstance(lists, StoredLists) else lists
    found = bind(whole, asked).join(new, ["query_id", "item_id"], "left_semi").groupBy("query_id", "item_id").agg(F.bit_or(F.expr("shiftleft(1L, ordinal)")).alias("seen"), F.sum("score_u").alias("worst_u"))
    rows = found.select("query_id", "item_id", "seen", "worst_u", F.col("worst_u").alias("queued"), F.lit(False).alias("dead"))
    return state.unionByName(rows), new.groupBy("query_id").agg(F.count("*").alias("n"))


def _go_on(rows: pd.DataFrame, models: pd.DataFrame, s: Strategy, use_list_min: bool, mass: int | None) -> pd.DataFrame:
    """One query's stint: its candidates and fresh entries, and what is known of its lists, to rows of ``_STINT``."""
    began, models = time.perf_counter(), models.sort_values("ordinal")
    q, m, now = int(models.query_id.iloc[0]), len(models), models.iloc[0]
    old, new = rows[rows.ordinal < 0], rows[rows.ordinal >= 0].sort_values("step")
    known = known_lists(models.to_dict("records"), use_list_min, mass)
    firsts = np.array([round(x * w) for x, w in zip(models.max_u, models.weight, strict=True)], np.int64)
    scan = Scan(new.ordinal.to_numpy(np.int64), new.item_id.to_numpy(), new.score_u.to_numpy(np.int64), known, models.n.to_numpy(), firsts, s)
    scan.restore(old.item_id.to_numpy(np.int64), old.seen.to_numpy(np.int64), old.worst_u.to_numpy(np.int64), old.queued.to_numpy(np.int64), old.dead.to_numpy(bool), list(now.high), list(now.done), bool(now.admit))
    out, at, looks, reason, held = Outcome(scan.ids[:0], scan.worst[:0], scan.worst[:0], 0), 0, [], "", int(sum(now.done))
    while at < len(new) and not reason:
        upto = min(len(new), at + (1 if s.name == "every_step" else s.period))
        reason, row = scan.period(at, upto, out)
        at = upto
        looks.append([held + at, *map(int, row)])
    who = np.flatnonzero(scan.seen > 0)
    state = pd.DataFrame({"query_id": q, "item_id": scan.ids[who], "seen": scan.seen[who], "worst_u": scan.worst[who], "queued": scan.queued[who], "dead": scan.dead[who], "kind": "state", "row": None, "reason": ""})
    told = [("look", x, "") for x in looks] + [("end", [*map(int, scan.high), *map(int, scan.done), int(scan.admit), out.peak_queue, out.dropped, scan.predictor.calls, int((time.perf_counter() - began) * 1e6)], reason)]
    other = pd.DataFrame([(q, 0, 0, 0, 0, False, *x) for x in told], columns=list(state.columns))
    assert len(told[-1][1]) == 2 * m + 5
    return pd.concat([state, other], ignore_index=True) if len(state) else other


def _stint(lists: DataFrame | StoredLists, known: DataFrame, held: dict[int, _Query], plan: dict[int, list[int]], state: DataFrame, s: Strategy, use_list_min: bool, mass: int | None) -> tuple[DataFrame, dict[int, str], list[tuple]]:
    """The queries of ``plan`` go on to it, or to their stop: all candidates, why queries stopped, and rows of the trace."""
    spark = _session(lists)
    ship_code(spark)
    now = spark.createDataFrame([(q, held[q].high, held[q].done, held[q].admit) for q in plan], "query_id int, high array<long>, done array<long>, admit boolean")
    now = small(now)
    none = F.lit(0).cast("long")  # no nulls, which would make floats of whole numbers
    fresh = _fresh(lists, held, plan).select("query_id", "item_id", none.alias("seen"), none.alias("worst_u"), none.alias("queued"), F.lit(False).alias("dead"), "ordinal", "score_u", "step")
    own = state.join(now.select("query_id"), "query_id", "left_semi").select("query_id", "item_id", "seen", "worst_u", F.coalesce("queued", none).alias("queued"), "dead", F.lit(-1).alias("ordinal"), none.alias("score_u"), none.alias("step"))
    rows = fresh.unionByName(own)
    both = rows.groupBy("query_id").cogroup(known.join(now, "query_id").groupBy("query_id")).applyInPandas(lambda a, b: _go_on(a, b, s, use_list_min, mass), _STINT)
    others = state.join(now.select("query_id"), "query_id", "left_anti").withColumn("kind", F.lit("state"))
    done = materialise(both.unionByName(others, allowMissingColumns=True), "candidates")
    reasons, traces = {}, []
    for r in sorted(done.where("kind <> 'state'").select("query_id", "kind", "row", "reason").collect(), key=lambda r: (r.kind == "end", r.query_id, r.row[0])):  # a row for each look and query
        h = held[r.query_id]
        if r.kind == "look":
            h.looks += 1
            traces.append((r.query_id, h.looks, *r.row[:-1], r.row[-1] + h.calls))
            continue
        m = len(h.lists)
        h.fetch(plan[r.query_id])
        h.high, h.done, (admit, peak, dropped, calls, took) = r.row[:m], r.row[m : 2 * m], r.row[2 * m :]
        h.admit, h.peak, h.accesses = bool(admit), max(h.peak, peak), sum(h.done)
        h.dropped, h.calls = h.dropped + dropped, h.calls + calls
        h.elapsed_ms += took / 1000
        reasons[r.query_id] = r.reason
    return done, reasons, traces


def run_rounds(lists: DataFrame | StoredLists, queries: DataFrame, s: Strategy, n_cells: int = 100, n_items: int | None = None, models: DataFrame | None = None, use_list_min: bool = False, mass: int | None = None) -> TopkRun:
    """Like `run_topk`, by rounds over a candidate table; sums only, lists in turn, dropped items are not forgotten.

    ``models``: what `list_models` gave for these queries or more, ``mass``: the ``n_items`` that they lack. A query's time is that of its stints in their
    tasks and, of other rounds, the queries' shares.
    """
    if not supports(s):
        raise ValueError(f"rounds support {SUPPORTED} on sums, and dropped items that stay so or resume")
    spark, period = _session(lists), 1 if s.name == "every_step" else s.period
    stored = isinstance(lists, StoredLists)
    whole = lists.head(queries, None) if stored else lists
    models = list_models(whole, queries, n_cells, n_items) if models is None else models
    if s.predictor == "normal" and "rho" not in models.columns:
        models = models.join(correlations(bind(whole, queries), n_items), ["query_id", "ordinal"], "left")
    known = materialise(models.join(queries.select("query_id", "ordinal", "list_id"), ["query_id", "ordinal"]), "models")
    by_query: dict[int, list] = {}
    for r in known.collect():  # a row for each list of a query
        by_query.setdefault(r.query_id, []).append(r)
    held = {q: _Query(rows, s, use_list_min, mass) for q, rows in by_query.items()}
    state = materialise(spark.createDataFrame([], CANDIDATES), "candidates")
    open_, traces = {q for q in held if sum(held[q].lengths)}, []
    tables: list[DataFrame] = []  # the table that the last stint or look wrote, while the state is a part of it
    periods = STINT
    while open_:
        near = {}
        for q in sorted(open_) if s.name != "exact_random" else ():
            fits = (upto for n in (periods, 1) if sum(upto := held[q].advance(n * period)) <= STINT_ENTRIES)
            if (upto := next(fits, None)) is not None:
                near[q] = upto
        far = open_ - set(near)
        if near:
            last = state
            table, reasons, looks = _stint(lists, known, held, near, state, s, use_list_min, mass)
            state = table.where("kind = 'state'").select(*(c.split()[0] for c in CANDIDATES.split(", ")))
            traces += looks
            for q, reason in reasons.items():
                if reason or held[q].done == held[q].lengths:
                    held[q].reason = reason or "exhausted"
                    open_.discard(q)
            discard(tables.pop() if tables else last)
            tables.append(table)
            periods *= STINT
        if not far:
            continue
        began, plan = time.perf_counter(), {q: held[q].advance(period) for q in sorted(far)}
        fresh = materialise(_fresh(lists, held, plan), "fresh")
        last, resume = state, s.again == "resume"
        if s.name == "exact_random":
            grown, lookups = _looked_up(state, fresh, lists, queries)
            for r in lookups.collect():  # a row for each open query
                held[r.query_id].lookups += r.n * (len(held[r.query_id].lengths) - 1)
        else:
            grown = _grown(state, _touched(fresh, held, plan), resume)
        # a row for each list of an open query
        for r in fresh.groupBy("query_id", "ordinal").agg(F.min("score_u").alias("low")).collect():
            held[r.query_id].high[r.ordinal] = r.low
        for q, upto in plan.items():
            h = held[q]
            h.fetch(upto)
            h.accesses, h.done, h.looks = sum(upto), upto, h.looks + 1
            h.high = [0 if d >= n else x for x, d, n in zip(h.high, upto, h.lengths, strict=True)]
        state = materialise(grown, "candidates")
        discard(tables.pop() if tables else last)
        discard(fresh)
        state, table, looked = _look(state, held, far, s)
        if table is not None:
            tables.append(table)
        for q, (reason, row) in looked.items():
            traces.append((q, held[q].looks, held[q].accesses, *row))
            held[q].elapsed_ms += (time.perf_counter() - began) * 1000 / len(far)
            if reason or held[q].done == held[q].lengths:
                held[q].reason = reason or "exhausted"
                open_.discard(q)
    return _results(state, held, s, traces)


def _look(state: DataFrame, held: dict[int, _Query], open_: set[int], s: Strategy) -> tuple[DataFrame, DataFrame | None, dict]:
    """The tests at a round's end, as the kernel's: the state with drops applied, the table it is a part of, if a new one,
    and each open query's reason to stop and row of the trace.
    """
    spark = state.sparkSession
    order = Window.partitionBy("query_id").orderBy(F.desc("worst_u"), "item_id")
    names = spark.createDataFrame([(q, (1 << len(held[q].high)) - 1) for q in open_], "query_id int, full long")
    live = state.where("not dead and seen > 0").join(small(names), "query_id")
    # the rank filter is planned as a group limit: k rows of a query from each task
    top = live.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= s.k).select("query_id", "item_id", "worst_u", "rank")
    top = materialise(top, "top")
    kth = {r.query_id: (r.n, r.least) for r in top.groupBy("query_id").agg(F.count("*").alias("n"), F.min("worst_u").alias("least")).collect()}
    unknown = "false" if s.name == "exact_random" else "seen <> full"  # looked-up scores are whole
    rest = live.join(top.select("query_id", "item_id"), ["query_id", "item_id"], "left_anti").where(unknown)
    groups: dict[int, list] = {q: [] for q in open_}
    for r in rest.groupBy("query_id", "seen").agg(F.max("worst_u").alias("most"), F.count("*").alias("n")).collect():  # masks in use
        groups[r.query_id].append(r)
    out, cutoffs, tested = {}, [], {}
    for q in open_:
        h = held[q]
        h.look()
        n, least = kth.get(q, (0, 0))
        enough, min_k = n == s.k, least if n == s.k else 0
        virtual = h.remainder(0) if h.admit else 0
        size = sum(g.n for g in groups[q])
        if s.name != "unseen_only":
            h.peak = max(h.peak, size)
        bests = {g.seen: g.most + h.remainder(g.seen) for g in groups[q]}
        threshold, reason = max([virtual, *bests.values()]), ""
        if enough and threshold <= min_k:
            reason = "threshold"
        elif enough and s.name == "unseen_only":
            reason = "unlikely" if min_k >= h.cutoff(0) else ""
        elif enough and s.name != "exact_random":
            if s.name == "bounded":
                head = max(groups[q], key=lambda g: (bests[g.seen], g.most), default=None)
                mask, worst = (head.seen, head.most) if head is not None and bests[head.seen] >= virtual else (0, 0)
                if min_k - worst >= h.cutoff(mask):
                    reason = "unlikely"
            for g in groups[q]:
                rest_u = h.remainder(g.seen)
                cut = min_k - rest_u  # the exact test: drop up to here
                if s.name in ("grouped", "every_step", "single_queue"):
                    gap = h.cutoff(g.seen)
                    likely = -1 if gap == INFINITE else int(min_k - gap)
                    if s.name != "grouped" or g.most <= likely:
                        cut = max(cut, likely)
                cutoffs.append((q, g.seen, int(cut), int(rest_u), int(min_k)))
            if s.name in ("grouped", "every_step", "single_queue") and h.admit:
                unlikely = s.virtual == "drop" and min_k >= h.cutoff(0)
                if unlikely or virtual <= min_k:
                    h.admit = False
            tested[q] = min_k
        out[q] = reason, [min_k, threshold, size, 0, 0, h.calls]
    marked, left = None, {q: (0, 0, 0, 0) for q in tested}
    if cutoffs:
        marked = materialise(_dropped(state, rest, cutoffs, s), "candidates")
        discard(state)
        state = marked.select(*(c.split()[0] for c in CANDIDATES.split(", ")))
        # a row for each query
        by_mask = marked.where("lost is not null").groupBy("query_id", "seen").agg(F.count_if("lost").alias("lost"), F.count_if(F.expr("lost and likely")).alias("guessed"), F.count_if(~F.col("lost")).alias("stay"), F.max(F.when(~F.col("lost"), F.col("queued"))).alias("queued"))
        for r in by_mask.groupBy("query_id").agg(F.sum("lost").alias("lost"), F.sum("guessed").alias("guessed"), F.count_if(F.col("stay") > 0).alias("groups"), F.coalesce(F.max("queued"), F.lit(0)).alias("queued")).collect():
            left[r.query_id] = r.lost, r.guessed, r.groups, r.queued
    for q, min_k in tested.items():
        h, (reason, row), (lost, guessed, alive, queued) = held[q], out[q], left[q]
        h.dropped += guessed
        row[2:5] = row[2] - lost, lost, alive + int(h.admit)
        if s.name in ("grouped", "every_step", "single_queue") and not h.admit:
            if not alive:
                reason = "empty"
            elif s.name == "single_queue" and queued < min_k:  # the lazily kept priorities of what is left
                reason = "stale_top"
        out[q] = reason, row
    return state, marked, out


def _dropped(state: DataFrame, rest: DataFrame, cutoffs: list[tuple], s: Strategy) -> DataFrame:
    """The state with drops applied; ``lost`` (null for what was not tested) and ``likely``, whether its bound exceeds min-k."""
    # a row for each mask in use
    cuts = small(state.sparkSession.createDataFrame(cutoffs, "query_id int, seen long, cut long, rest long, min_k long"))
    tested = rest.select("query_id", "item_id", "seen", "worst_u").join(cuts, ["query_id", "seen"])
    best, gone = F.col("worst_u") + F.col("rest"), F.col("worst_u") <= F.col("cut")
    if s.name == "bounded":
        best_first = Window.partitionBy("query_id").orderBy(F.desc(best), F.desc("worst_u"), "item_id")
        first = tested.withColumn("place", F.row_number().over(best_first)).where(F.col("place") <= s.bound).where(~gone).select("query_id", "item_id", F.lit(True).alias("stays"))
        tested = tested.join(first, ["query_id", "item_id"], "left")
        gone = F.col("stays").isNull()
    verdict = tested.select("query_id", "item_id", gone.alias("lost"), (best > F.col("min_k")).alias("likely"))
    return state.join(verdict, ["query_id", "item_id"], "left").select("query_id", "item_id", "seen", "worst_u", "queued", (F.col("dead") | F.coalesce("lost", F.lit(False))).alias("dead"), "lost", "likely")


def _results(state: DataFrame, held: dict[int, _Query], s: Strategy, traces: list[tuple]) -> TopkRun:
    spark = state.sparkSession
    order = Window.partitionBy("query_id").orderBy(F.desc("worst_u"), "item_id")
    top = state.where("not dead").withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= s.k)
    unread = [(q, k, 0 if s.name == "exact_random" else h) for q, x in held.items() for k, h in enumerate(x.high)]
    highs = spark.createDataFrame(unread, "query_id int, ordinal int, high_u long")
    left = top.join(small(highs), "query_id", "left").groupBy("query_id", "rank", "item_id", "worst_u").agg(F.sum(F.when(F.expr("shiftrightunsigned(seen, ordinal) & 1L = 0"), F.col("high_u")).otherwise(0)).alias("rest"))
    results = left.select("query_id", "rank", "item_id", "worst_u", (F.col("worst_u") + F.col("rest")).alias("best_u"))
    stats = spark.createDataFrame([(q, s.name, s.predictor, h.accesses, h.lookups, h.elapsed_ms, h.peak, h.calls, h.reason or "exhausted", s.name in DROP_ONLY, True, h.dropped) for q, h in held.items()], "query_id int, strategy string, predictor string, accesses long, lookups long, elapsed_ms double, peak_queue long, predictor_calls long, stop_reason string, guarantee boolean, finished boolean, dropped long")
    trace = spark.createDataFrame(traces, "query_id int, checkpoint long, step long, min_k_u long, threshold_u long, queue_size long, dropped long, groups_alive long, predictor_calls long")
    reads = spark.createDataFrame([(q, h.deepest, h.fetched, sum(h.lengths)) for q, h in held.items()], "query_id int, depth long, fetched long, entries long")
    return TopkRun(results, stats, trace, reads)
