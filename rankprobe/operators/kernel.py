"""One query's scan: lists read in a fixed order, looked at every ``period`` accesses.

All strategies share the scan, the bounds and the exact test, and differ in whom they test and what
they do with a failed test (see `Strategy`). Work is done on arrays for a whole period at once;
within a period no candidate is dropped, so the state at its end depends on the prefix alone.
"""

from __future__ import annotations

import heapq
import math
import time
from dataclasses import dataclass, field

import numpy as np

from rankprobe.functions.predictors import INFINITE, HistogramUndo, ListModel, Predictor, convolved, histogram_cutoff, truncated
from rankprobe.operators import sweep
from rankprobe.operators.sweep import Entries

STRATEGIES = ("exact_sorted", "exact_random", "grouped", "unseen_only", "single_queue", "bounded", "every_step", "slack_stop", "prefix_cut")
#: Strategies that only drop candidates, so that misses are bounded one by one.
DROP_ONLY = ("exact_sorted", "exact_random", "grouped", "single_queue", "every_step")


@dataclass(frozen=True)
class Strategy:
    """How to evaluate; see the README for what each strategy does.

    stop_check: ``period`` or ``access`` (exact_sorted only). on_reencounter: ``tombstone`` (a drop is
    final), ``forget`` (a dropped item that is met again starts anew), ``resume`` (the table of items
    keeps its scores; it is queued again with them), or ``auto``: resume for bounded, whose cut only
    shortens the queue, tombstone for the others, which decide on the item. virtual: ``drop`` (the item
    not met yet may fail the probabilistic test; then no new item is admitted) or ``exact`` (it
    leaves only when its bound does not exceed min-k). slack: slack_stop ends at slack * min-k.
    depth: prefix_cut reads so many entries of each list. keep_drops: report each item that a
    prediction (not the exact bound) drops.
    """

    name: str = "grouped"
    predictor: str = "hist"
    k: int = 20
    eps: float = 0.1
    period: int = 200
    bound: int = 200
    stop_check: str = "period"
    on_reencounter: str = "auto"
    virtual: str = "drop"
    aggregate: str = "sum"
    slack: float = 1.0
    depth: int = 1000
    keep_drops: bool = False

    def __post_init__(self) -> None:
        if self.name not in STRATEGIES:
            raise ValueError(f"unknown strategy {self.name}")
        if self.k < 1 or self.period < 1 or self.bound < 1 or not 0 <= self.eps <= 1:
            raise ValueError("k, period and bound must be positive, eps between 0 and 1")
        if self.on_reencounter not in ("auto", "tombstone", "forget", "resume"):
            raise ValueError(f"unknown {self.on_reencounter} for an item that is met again")

    @property
    def again(self) -> str:
        """What the return of a dropped item means."""
        if self.on_reencounter != "auto":
            return self.on_reencounter
        return "resume" if self.name == "bounded" else "tombstone"


@dataclass
class Outcome:
    items: np.ndarray
    worst: np.ndarray
    best: np.ndarray
    accesses: int
    lookups: int = 0
    peak_queue: int = 0
    stop_reason: str = "exhausted"
    finished: bool = True
    elapsed_ms: float = 0.0
    predictor_calls: int = 0
    dropped: int = 0
    drops: list[tuple[int, int, int, int]] = field(default_factory=list)
    trace: list[tuple] = field(default_factory=list)


class Queue:
    """The candidates outside the top k, in groups by mask: what a look needs of them costs what was touched since the last.

    ``held`` has each candidate's mask and worst score. A group has a heap from either end; entries that
    ``held`` contradicts are left in the heaps until they come to the top.
    """

    def __init__(self):
        self.held: dict[int, tuple[int, int]] = {}
        self.size: dict[int, int] = {}  # of the groups in use
        self.low: dict[int, list[tuple[int, int]]] = {}
        self.high: dict[int, list[tuple[int, int]]] = {}

    def put(self, x: int, mask: int, worst: int) -> None:
        old = self.held.get(x)
        if old == (mask, worst):
            return
        if old is None or old[0] != mask:
            if old is not None:
                self._less(old[0])
            self.size[mask] = self.size.get(mask, 0) + 1
        self.held[x] = mask, worst
        heapq.heappush(self.low.setdefault(mask, []), (worst, x))
        heapq.heappush(self.high.setdefault(mask, []), (-worst, x))

    def take(self, x: int) -> None:
        old = self.held.pop(x, None)
        if old is not None:
            self._less(old[0])

    def _less(self, mask: int) -> None:
        self.size[mask] -= 1
        if not self.size[mask]:
            del self.size[mask], self.low[mask], self.high[mask]

    def most(self, mask: int) -> int:
        """The greatest worst score of a group in use."""
        heap = self.high[mask]
        while self.held.get(heap[0][1]) != (mask, -heap[0][0]):
            heapq.heappop(heap)
        return -heap[0][0]

    def drop(self, mask: int, cut: float) -> list[tuple[int, int]]:
        """Takes the candidates of a group whose worst score is at most ``cut``, with those scores."""
        out, heap = [], self.low[mask]
        while heap and heap[0][0] <= cut:
            worst, x = heapq.heappop(heap)
            if self.held.get(x) == (mask, worst):
                self.take(x)
                out.append((x, worst))
        return out


class Scan:
    def __init__(self, ordinal: np.ndarray, item: np.ndarray, score: np.ndarray, models: list[ListModel], lengths: np.ndarray, firsts: np.ndarray, s: Strategy, entries: Entries | None = None, gaps: dict | None = None):
        """Entries in the order of reading; lengths and firsts (scores) are those of the whole lists.

        Scans of the same read may share its `Entries`, and ``gaps`` if they have the same models, predictor and eps.
        """
        self.s, self.models, self.m = s, models, len(models)
        self.ordinal, self.score = ordinal.astype(np.int64), score.astype(np.int64)
        self.entries = entries
        self.ids, self.item = np.unique(item, return_inverse=True) if entries is None else (entries.ids, entries.item)
        self.lengths, self.firsts = lengths.astype(np.int64), firsts.astype(np.int64)
        self.full = (1 << self.m) - 1
        n = len(self.ids)
        self.worst, self.seen = np.zeros(n, np.int64), np.zeros(n, np.int64)
        self.dead, self.queued = np.zeros(n, bool), np.zeros(n, np.int64)
        self.high, self.done = self.firsts.copy(), np.zeros(self.m, np.int64)
        self.admit, self.predictor = True, Predictor(s.predictor, s.aggregate)
        self.cutoffs: dict[int, float] = {}
        self.sums: dict[tuple[int, ...], np.ndarray] = {}
        self.undo: dict[tuple[int, ...], HistogramUndo] = {}
        self.gaps: dict[tuple, float] = {} if gaps is None else gaps
        self.cells = [(-1, 0)] * self.m
        self.rest, self.chosen, self.touched, self.stale = Queue(), np.empty(0, np.int64), np.empty(0, np.int64), []

    # --- state -------------------------------------------------------------------------------

    def absorb(self, a: int, b: int) -> None:
        """Read the entries a to b."""
        o, it, sc = self.ordinal[a:b], self.item[a:b], self.score[a:b]
        if self.s.again == "forget":
            again = np.unique(it[self.dead[it]])
            self.worst[again] = self.seen[again] = 0
            self.dead[again] = False
        elif self.s.again == "resume":
            self.dead[it] = False
        valid = ~self.dead[it] & (self.admit | (self.seen[it] > 0))
        bits = np.left_shift(np.int64(1), o)
        if self.s.aggregate == "max":
            np.maximum.at(self.worst, it[valid], sc[valid])
        else:
            np.add.at(self.worst, it[valid], sc[valid])
        np.bitwise_or.at(self.seen, it[valid], bits[valid])
        self.touched = np.unique(it)
        if self.s.name == "single_queue":
            self._requeue(o, it, sc, valid)
        self.done += np.bincount(o, minlength=self.m)
        last = np.full(self.m, -1)
        last[o] = np.arange(len(o))  # the last write of an ordinal stays
        read = last >= 0
        self.high[read] = sc[last[read]]
        self.high[self.done >= self.lengths] = 0

    def _requeue(self, o, it, sc, valid) -> None:
        """Priority of each touched item: its best score at its last touch, with the highs of that moment."""
        rows = np.flatnonzero(valid)[::-1]
        touched, first = np.unique(it[rows], return_index=True)
        if not len(touched):
            return
        at = rows[first]  # the last valid row of each
        highs = np.empty((len(touched), self.m), np.int64)
        for k in range(self.m):
            own = np.flatnonzero(o == k)
            if not len(own):
                highs[:, k] = self.high[k]
                continue
            n = np.searchsorted(own, at, side="right")
            highs[:, k] = np.where(n > 0, sc[own[np.maximum(n - 1, 0)]], self.high[k])
            highs[self.done[k] + n >= self.lengths[k], k] = 0
        unseen = (self.seen[touched][:, None] >> np.arange(self.m)) & 1 == 0
        self.queued[touched] = self._plus(self.worst[touched], np.where(unseen, highs, 0))

    def _plus(self, worst, missing):
        return np.maximum(worst, missing.max(axis=-1, initial=0)) if self.s.aggregate == "max" else worst + missing.sum(axis=-1)

    def remainder(self, mask: int) -> int:
        missing = [int(self.high[k]) for k in range(self.m) if not mask >> k & 1]
        return (max(missing, default=0) if self.s.aggregate == "max" else sum(missing))

    def best_of(self, who: np.ndarray) -> np.ndarray:
        masks, inverse = np.unique(self.seen[who], return_inverse=True)
        rest = np.array([self.remainder(int(x)) for x in masks], np.int64)
        rest = rest[inverse] if len(masks) else np.empty(0, np.int64)
        return np.maximum(self.worst[who], rest) if self.s.aggregate == "max" else self.worst[who] + rest

    def top(self) -> tuple[np.ndarray, int, bool]:
        """The k best items (ties to the smaller id), min-k, and whether k items are there."""
        live = np.flatnonzero((self.seen > 0) & ~self.dead)
        if len(live) > self.s.k:
            kth = np.partition(self.worst[live], len(live) - self.s.k)[len(live) - self.s.k]
            live = live[self.worst[live] >= kth]
        order = np.lexsort((live, -self.worst[live]))[: self.s.k]
        chosen = live[order]
        enough = len(chosen) == self.s.k
        return chosen, int(self.worst[chosen[-1]]) if enough else 0, enough

    def candidates(self, chosen: np.ndarray) -> np.ndarray:
        out = (self.seen > 0) & ~self.dead & (self.seen != self.full)
        out[chosen] = False
        return np.flatnonzero(out)

    def cutoff(self, mask: int) -> float:
        """Least gap, in millionths, at which an item with this mask is unlikely to qualify; kept for a period.

        What follows from the highs alone (for histograms: from the cells they fall into) is found once in a scan.
        """
        if mask not in self.cutoffs:
            lists = [k for k in range(self.m) if not mask >> k & 1]
            live = tuple(k for k in lists if self.high[k] > 0)
            if self.predictor.name == "hist_undo" and self.s.eps > 0:
                self.predictor.calls += 1
                gap = histogram_cutoff(self.s.eps, self._undone(live), len(live), self.models[0].n_cells) if live else 0.0
            elif self.predictor.name == "hist" and self.s.eps > 0:
                self.predictor.calls += 1
                key = tuple((k, self._kept(k)) for k in live)
                if key not in self.gaps:
                    self.gaps[key] = histogram_cutoff(self.s.eps, self._sum_of(live), len(live), self.models[0].n_cells) if live else 0.0
                gap = self.gaps[key]
            else:
                key = self._poisson_key(live) if self.predictor.name.startswith("poisson") else tuple((k, int(self.high[k])) for k in lists)
                if key in self.gaps:
                    self.predictor.calls += 1
                else:
                    self.gaps[key] = self.predictor.cutoff(self.s.eps, [self.models[k] for k in lists], [self.high[k] / 1e6 for k in lists])
                gap = self.gaps[key]
            self.cutoffs[mask] = INFINITE if gap == INFINITE else float(np.ceil(round(gap * 1e6, 3)))
        return self.cutoffs[mask]

    def _poisson_key(self, live: tuple[int, ...]) -> tuple:
        """A Poisson cutoff depends on the cells above each bound, and on the sum of the bounds in cells."""
        n, highs = self.models[0].n_cells, [self.high[k] / 1e6 for k in live]
        return live, tuple(math.ceil(round((1 - h) * n, 9)) for h in highs), math.ceil(sum(highs) * n)

    def token(self, k: int) -> int:
        """What cutoffs depend on of a list's bound: its cell for histograms, else the bound itself."""
        return self._kept(k) if self.predictor.name in ("hist", "hist_undo") else int(self.high[k])

    def _kept(self, k: int) -> int:
        """Cells of a list that are left at its high; counted once for a high."""
        if self.cells[k][0] != self.high[k]:
            self.cells[k] = int(self.high[k]), len(truncated(self.models[k].hist, self.high[k] / 1e6))
        return self.cells[k][1]

    def _undone(self, lists: tuple[int, ...]) -> np.ndarray:
        """Convolution kept over the whole scan, from which each list's top cells go as its high falls."""
        if lists not in self.undo:
            self.undo[lists] = HistogramUndo([self.models[k].hist for k in lists])
        held = self.undo[lists]
        for n, k in enumerate(lists):
            while len(held.parts[n]) > len(truncated(self.models[k].hist, self.high[k] / 1e6)):
                held.advance(n)
        mass = held.freq.sum()
        return held.freq / mass if mass > 0 else held.freq

    def _sum_of(self, lists: tuple[int, ...]) -> np.ndarray:
        """Convolution of the truncated lists; masks that end alike share it for a period."""
        if lists not in self.sums:
            own = convolved([truncated(self.models[lists[0]].hist, self.high[lists[0]] / 1e6)])
            self.sums[lists] = np.convolve(self._sum_of(lists[1:]), own) if len(lists) > 1 else own
        return self.sums[lists]

    def prunable(self, worst, mask: int, min_k: int):
        """For a sum the missing part must exceed min-k less what is there; for a maximum, min-k itself."""
        gap = self.cutoff(mask)
        return min_k - (0 if self.s.aggregate == "max" else worst) >= gap

    # --- the scan ----------------------------------------------------------------------------

    def run(self) -> Outcome:
        began = time.perf_counter()
        if sweep.supports(self.s):
            entries = Entries(self.ordinal, self.item, self.score, self.lengths, self.firsts) if self.entries is None else self.entries
            out = sweep.Sweep(self, entries).run(Outcome(self.ids[:0], self.worst[:0], self.worst[:0], 0))
        else:
            out = self._lookup_scan() if self.s.name == "exact_random" else self._scan()
        out.elapsed_ms = (time.perf_counter() - began) * 1000
        out.predictor_calls = self.predictor.calls
        return out

    def _scan(self) -> Outcome:
        s, n = self.s, len(self.score)
        period = 1 if s.name == "every_step" else s.period
        out, at, number = Outcome(self.ids[:0], self.worst[:0], self.worst[:0], 0), 0, 0
        while True:
            upto = min(n, at + period)
            if upto < at + period and n < int(self.lengths.sum()):  # the prefix ends within a period
                out.stop_reason, out.finished = "prefix", False
                break
            self.cutoffs, self.sums = {}, {}
            before = self._saved() if s.stop_check == "access" and s.name == "exact_sorted" else None
            self.absorb(at, upto)
            number += 1
            reason, row = self._look(out)
            if reason and before is not None and reason == "threshold":
                upto = self._first_stop(before, at, upto, out)
            at = upto
            out.trace.append((number, at, *row))
            whole = bool((self.done >= self.lengths).all())
            if reason or at >= n:
                out.stop_reason = reason or ("exhausted" if whole else "prefix")
                out.finished = bool(reason) or whole
                break
        chosen, _, _ = self.top()
        out.items, out.worst, out.best, out.accesses = self.ids[chosen], self.worst[chosen], self.best_of(chosen), at
        return out

    def period(self, a: int, b: int, out: Outcome) -> tuple[str, tuple]:
        """Reads the entries a to b and looks: a reason to stop or an empty string, and the trace's row."""
        self.cutoffs, self.sums = {}, {}
        self.absorb(a, b)
        return self._look(out)

    def restore(self, items: np.ndarray, seen: np.ndarray, worst: np.ndarray, queued: np.ndarray, dead: np.ndarray, high: list[int], done: list[int], admit: bool) -> None:
        """The state of an earlier scan of the same lists, which the entries here go on from."""
        ids, place = np.unique(np.concatenate([items, self.ids]), return_inverse=True)
        self.item = place[len(items) :][self.item]
        self.ids, old, n = ids, place[: len(items)], len(ids)
        self.worst, self.seen, self.queued, self.dead = np.zeros(n, np.int64), np.zeros(n, np.int64), np.zeros(n, np.int64), np.zeros(n, bool)
        self.worst[old], self.seen[old], self.queued[old], self.dead[old] = worst, seen, queued, dead
        self.high, self.done, self.admit = np.array(high, np.int64), np.array(done, np.int64), admit
        self.touched = np.sort(old)
        self._settle()

    def _saved(self):
        return self.worst.copy(), self.seen.copy(), self.queued.copy(), self.high.copy(), self.done.copy()

    def _first_stop(self, before, a: int, b: int, out: Outcome) -> int:
        """First access of the period at which the exact test stops; the test, once true, stays true."""
        low, high = a, b
        while high - low > 1:
            mid = (low + high) // 2
            self.worst, self.seen, self.queued, self.high, self.done = (x.copy() for x in before)
            self.absorb(a, mid)
            low, high = (low, mid) if self._exact_stop() else (mid, high)
        self.worst, self.seen, self.queued, self.high, self.done = (x.copy() for x in before)
        self.absorb(a, high)
        return high

    def _exact_stop(self) -> bool:
        chosen, min_k, enough = self.top()
        rest = self.candidates(chosen)
        return enough and max(self.remainder(0), int(self.best_of(rest).max(initial=0))) <= min_k

    def _settle(self) -> tuple[int, bool]:
        """Brings the top k and the queue up to date with the touched items; min-k, and whether k items are there.

        Worst scores of live items only rise and none of the top k is dropped, so what is neither in the
        top k nor touched stays where it is.
        """
        live = self.touched[(self.seen[self.touched] > 0) & ~self.dead[self.touched]]
        both = np.union1d(self.chosen, live)
        both = both[np.lexsort((both, -self.worst[both]))]
        self.chosen, out = both[: self.s.k], both[self.s.k :]
        for x in self.chosen.tolist():
            self.rest.take(x)
        for x, mask, worst in zip(out.tolist(), self.seen[out].tolist(), self.worst[out].tolist(), strict=True):
            if mask == self.full:
                self.rest.take(x)
            else:
                self.rest.put(x, mask, worst)
        if self.s.name == "single_queue":
            for x, queued in zip(out.tolist(), self.queued[out].tolist(), strict=True):
                heapq.heappush(self.stale, (-queued, x))
        enough = len(self.chosen) == self.s.k
        return int(self.worst[self.chosen[-1]]) if enough else 0, enough

    def _stale_top(self) -> int:
        """The greatest priority in the queue, 0 if it is empty."""
        while self.stale and (self.stale[0][1] not in self.rest.held or self.queued[self.stale[0][1]] != -self.stale[0][0]):
            heapq.heappop(self.stale)
        return -self.stale[0][0] if self.stale else 0

    def _remainders(self, masks: list[int]) -> list[int]:
        missing = (np.array(masks, np.int64)[:, None] >> np.arange(self.m)) & 1 == 0
        highs = np.where(missing, self.high, 0)
        return (highs.max(axis=1, initial=0) if self.s.aggregate == "max" else highs.sum(axis=1)).tolist()

    def _look(self, out: Outcome) -> tuple[str, tuple]:
        """The tests at the end of a period: a reason to stop or an empty string, and the trace's row."""
        s, rest = self.s, self.rest
        most_of = s.aggregate == "max"
        min_k, enough = self._settle()
        held, masks = len(rest.held), sorted(rest.size)
        remainders, most = self._remainders(masks), [rest.most(mask) for mask in masks]
        virtual = self.remainder(0) if self.admit else 0
        bests = [max(w, r) if most_of else w + r for w, r in zip(most, remainders, strict=True)]
        threshold = max(virtual, max(bests, default=0))
        if s.name not in ("unseen_only", "prefix_cut"):
            out.peak_queue = max(out.peak_queue, held)
        dropped, groups, reason = 0, 0, ""
        if enough and threshold <= min_k * (1 / s.slack if s.name == "slack_stop" else 1):
            reason = "threshold"
        elif s.name == "prefix_cut" and int(self.done.max()) >= s.depth:
            reason = "depth"
        elif enough and s.name == "unseen_only":
            reason = "unlikely" if self.prunable(0, 0, min_k) else ""
        elif enough and s.name not in ("prefix_cut", "slack_stop"):
            gone = []  # item, worst and best score
            if s.name == "bounded":
                who = np.array(sorted(rest.held), np.int64)  # not many more than the bound
                best = self.best_of(who)
                order = np.lexsort((who, -self.worst[who], -best))
                head = who[order[0]] if len(who) else None
                mask, worst = (int(self.seen[head]), int(self.worst[head])) if head is not None and best[order[0]] >= virtual else (0, 0)
                if self.prunable(worst, mask, min_k):
                    reason = "unlikely"
                fails = best <= min_k
                fails[order[s.bound :]] = True
                gone = list(zip(who[fails].tolist(), self.worst[who[fails]].tolist(), best[fails].tolist(), strict=True))
                for x, _, _ in gone:
                    rest.take(x)
            else:
                for mask, remainder, top in zip(masks, remainders, most, strict=True):
                    cut = (min_k if remainder <= min_k else -1) if most_of else min_k - remainder
                    if s.name != "exact_sorted":
                        gap = self.cutoff(mask)
                        likely = (INFINITE if min_k >= gap else -1) if most_of else min_k - gap
                        if s.name != "grouped":
                            cut = max(cut, likely)
                        elif top <= likely:  # the best of a group stands for all of it
                            cut = INFINITE
                    gone += [(x, worst, max(worst, remainder) if most_of else worst + remainder) for x, worst in rest.drop(mask, cut)]
            if s.name in ("grouped", "single_queue", "every_step") and self.admit:
                unlikely = self.prunable(0, 0, min_k) if s.virtual == "drop" else False
                if unlikely or virtual <= min_k:
                    self.admit = False
            self.dead[[x for x, _, _ in gone]] = True
            guessed = sorted(x for x in gone if x[2] > min_k)
            dropped = len(gone)
            out.dropped += len(guessed)
            if s.keep_drops:
                step = int(self.done.sum())
                out.drops += [(step, int(self.ids[x]), worst, best) for x, worst, best in guessed]
            groups = len(rest.size) + int(self.admit)
            if not reason and s.name in ("grouped", "single_queue", "every_step") and not rest.held and not self.admit:
                reason = "empty"
            if not reason and s.name == "single_queue" and not self.admit and self._stale_top() < min_k:
                reason = "stale_top"
        return reason, (min_k, threshold, held - dropped, dropped, groups, self.predictor.calls)

    def _lookup_scan(self) -> Outcome:
        """Every item's missing scores are looked up when it is first met, so totals are known at once."""
        s, n = self.s, len(self.score)
        total = np.zeros(len(self.ids), np.int64)
        (np.maximum if s.aggregate == "max" else np.add).at(total, self.item, self.score)
        first = np.unique(self.item, return_index=True)[1]
        new = np.zeros(n, bool)
        new[first] = True
        best: list[int] = []  # heap of the k greatest totals met
        out, at, number, high, done = Outcome(self.ids[:0], self.worst[:0], self.worst[:0], 0), 0, 0, self.firsts.copy(), np.zeros(self.m, np.int64)
        while at < n:
            upto = min(n, at + s.period)
            if n < int(self.lengths.sum()):
                raise ValueError("looking up scores needs the whole lists")
            for k in range(self.m):
                own = np.flatnonzero(self.ordinal[at:upto] == k)
                done[k] += len(own)
                if len(own):
                    high[k] = self.score[at + own[-1]]
            high[done >= self.lengths] = 0
            for x in total[self.item[at:upto][new[at:upto]]].tolist():
                if len(best) < s.k:
                    heapq.heappush(best, x)
                elif x > best[0]:
                    heapq.heapreplace(best, x)
            at, number = upto, number + 1
            min_k = best[0] if len(best) == s.k else 0
            bound = int(high.max(initial=0) if s.aggregate == "max" else high.sum())
            out.trace.append((number, at, min_k, bound, 0, 0, 0, 0))
            if len(best) == s.k and bound <= min_k:
                out.stop_reason = "threshold"
                break
        met = np.flatnonzero(first < at)
        chosen = met[np.lexsort((met, -total[met]))[: s.k]]
        out.items, out.worst, out.best, out.accesses, out.lookups = self.ids[chosen], total[chosen], total[chosen], at, len(met) * (self.m - 1)
        return out
