"""The kernel's scan for sums, from what is known of all entries beforehand.

A dropped item's entries are left out for good, or (``resume``) the item goes on with all its scores. Either
way an item that counts has, after an entry, the mask and the worst score that its entries so far give,
whatever was dropped. `Entries` computes these for the whole read at once and all strategies share them; a
period then costs a few steps for each entry, and a look a few operations on arrays over the groups.
"""

from __future__ import annotations

import heapq

import numpy as np

#: Looks, and entries, for which bounds are computed at once.
CHUNK = 4096
NONE, ALL = -(1 << 62), 1 << 62


class Entries:
    """A query's entries in the order of reading, with each one's item, mask and worst score after it."""

    def __init__(self, ordinal: np.ndarray, item: np.ndarray, score: np.ndarray, lengths: np.ndarray, firsts: np.ndarray):
        self.ordinal, self.score = ordinal.astype(np.int64), score.astype(np.int64)
        self.ids, self.item = np.unique(item, return_inverse=True)
        self.lengths, self.firsts, self.m = lengths.astype(np.int64), firsts.astype(np.int64), len(lengths)
        own = [np.flatnonzero(self.ordinal == k) for k in range(self.m)]
        self.places, self.scores = own, [self.score[x] for x in own]
        n = len(self.score)
        order = np.argsort(self.item, kind="stable")
        bits = np.left_shift(np.int64(1), self.ordinal[order])
        twice = np.ones(n, bool)
        twice[np.unique(self.item[order] * self.m + self.ordinal[order], return_index=True)[1]] = False
        bits[twice] = 0
        begins = np.searchsorted(self.item[order], np.arange(len(self.ids)))
        self.first = order[begins] if n else order
        self.mask, self.worst = np.empty(n, np.int64), np.empty(n, np.int64)
        for out, value in ((self.mask, bits), (self.worst, self.score[order])):
            sums = np.cumsum(value)
            out[order] = sums - np.repeat(sums[begins] - value[begins], np.diff(np.append(begins, n))) if n else sums

    def highs(self, upto: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of each list: the bound on its unread scores, and its entries read, after so many entries in all."""
        high, done = np.empty((len(upto), self.m), np.int64), np.empty((len(upto), self.m), np.int64)
        for k in range(self.m):
            n = np.searchsorted(self.places[k], upto)
            known = np.append(self.firsts[k], self.scores[k])[n]
            high[:, k], done[:, k] = np.where(n >= self.lengths[k], 0, known), n
        return high, done

    def queued(self, a: int, b: int) -> np.ndarray:
        """The best score of each entry's item, with the bounds at the moment of that entry."""
        high, _ = self.highs(np.arange(a + 1, b + 1))
        unseen = (self.mask[a:b, None] >> np.arange(self.m)) & 1 == 0
        return self.worst[a:b] + np.where(unseen, high, 0).sum(axis=1)


def supports(s) -> bool:
    return s.aggregate == "sum" and s.again != "forget" and s.stop_check == "period" and s.name != "exact_random"


class Sweep:
    """One strategy over `Entries`; ``scan`` has the predictor, whose cutoffs hold while the bounds do."""

    def __init__(self, scan, entries: Entries):
        self.scan, self.s, self.e, self.m = scan, scan.s, entries, entries.m
        self.full = (1 << self.m) - 1
        self.top: dict[int, int] = {}  # the k best items and their worst scores
        self.top_mask: dict[int, int] = {}
        self.lead: list[tuple[int, int]] = []  # the same as a heap, the last of them first
        self.held: dict[int, tuple[int, int]] = {}  # the other candidates: group and worst score
        self.dead: set[int] = set()
        self.admit, self.closed = True, ALL  # entries from ``closed`` on bring no new item
        self.number: dict[int, int] = {}  # groups by mask; a group is kept when it is empty
        self.masks: list[int] = []
        self.sizes: list[int] = []
        self.low: list[list] = []
        self.high: list[list] = []
        self.most, self.least = np.full(8, NONE), np.full(8, ALL)  # the least is a lower bound
        self.missing, self.gap, self.known = np.zeros((8, self.m), np.int64), np.zeros(8), np.zeros(8, bool)
        self.in_use, self.dirty = 0, set()
        self.queued: dict[int, int] = {}
        self.stale: list[tuple[int, int]] = []  # from the end of admission on
        self.ahead: tuple[int, int, list] = (0, 0, [])
        self.tokens: list[int] = []
        self.gap_unmet: float | None = None
        self.never = self.s.predictor == "none" or self.s.eps <= 0
        self.calls = 0

    def _group(self, mask: int) -> int:
        g = self.number[mask] = len(self.masks)
        if g == len(self.most):
            self.most, self.least = np.append(self.most, np.full(g, NONE)), np.append(self.least, np.full(g, ALL))
            self.missing, self.gap, self.known = np.vstack([self.missing, np.zeros((g, self.m), np.int64)]), np.append(self.gap, np.zeros(g)), np.append(self.known, np.zeros(g, bool))
        self.masks.append(mask)
        self.sizes.append(0)
        self.low.append([])
        self.high.append([])
        self.missing[g] = (mask >> np.arange(self.m)) & 1 == 0
        return g

    def _leave(self, g: int, worst: int) -> None:
        self.sizes[g] -= 1
        if not self.sizes[g]:
            self.in_use -= 1
            self.low[g], self.high[g] = [], []
            self.most[g], self.least[g] = NONE, ALL
            self.dirty.discard(g)
        elif worst >= self.most[g]:
            self.dirty.add(g)

    def _out(self, x: int) -> None:
        old = self.held.pop(x, None)
        if old is not None:
            self._leave(*old)

    def _last(self) -> tuple[int, int]:
        """Worst score and (negative) number of the last of the k best."""
        lead, top = self.lead, self.top
        while top.get(-lead[0][1]) != lead[0][0]:
            heapq.heappop(lead)
        return lead[0]

    def _absorb(self, a: int, b: int) -> None:
        """Read the entries a to b. Worst scores only rise, so the k best may be kept entry by entry."""
        e, top, top_mask, held, dead, lead, number = self.e, self.top, self.top_mask, self.held, self.dead, self.lead, self.number
        resume, full, k, push, queues = self.s.again == "resume", self.full, self.s.k, heapq.heappush, self.s.name == "single_queue"
        of = e.item[a:b]
        late = [False] * (b - a) if self.admit else (e.first[of] >= self.closed).tolist()
        queued = self._queued(a, b) if queues else late
        enough = len(top) == k
        for x, mask, worst, out, best in zip(of.tolist(), e.mask[a:b].tolist(), e.worst[a:b].tolist(), late, queued, strict=True):
            if out:
                continue
            if x in dead:
                if not resume:
                    continue
                dead.discard(x)
            if queues:
                self.queued[x] = best
            if x in top:
                top[x], top_mask[x] = worst, mask
                push(lead, (worst, -x))
                continue
            if not enough:
                top[x], top_mask[x] = worst, mask
                push(lead, (worst, -x))
                enough = len(top) == k
                continue
            if worst >= lead[0][0] and (worst, -x) > self._last():
                if x in held:
                    self._out(x)
                top[x], top_mask[x] = worst, mask
                worst, x = heapq.heapreplace(lead, (worst, -x))
                x = -x
                del top[x]
                mask = top_mask.pop(x)
            old = held.get(x)
            if mask == full:
                if old is not None:
                    self._out(x)
                continue
            g = number.get(mask)
            if g is None:
                g = self._group(mask)
            if old is None or old[0] != g:
                if old is not None:
                    self._leave(*old)
                self.sizes[g] += 1
                self.in_use += self.sizes[g] == 1
            elif old[1] == worst:
                continue
            held[x] = g, worst
            push(self.low[g], (worst, x))
            push(self.high[g], (-worst, x))
            if worst > self.most[g]:
                self.most[g] = worst
            if worst < self.least[g]:
                self.least[g] = worst
            if queues and not self.admit:
                push(self.stale, (-self.queued[x], x))

    def _queued(self, a: int, b: int) -> list[int]:
        if b > self.ahead[1]:
            upto = min(len(self.e.score), max(b, a + CHUNK))
            self.ahead = a, upto, self.e.queued(a, upto).tolist()
        return self.ahead[2][a - self.ahead[0] : b - self.ahead[0]]

    def _stale_top(self) -> int:
        """The greatest priority in the queue, 0 if it is empty."""
        while self.stale and (self.stale[0][1] not in self.held or self.queued[self.stale[0][1]] != -self.stale[0][0]):
            heapq.heappop(self.stale)
        return -self.stale[0][0] if self.stale else 0

    def _cutoff(self, mask: int) -> float:
        self.scan.cutoffs.pop(mask, None)
        return self.scan.cutoff(mask)

    def _unmet(self) -> float:
        """The cutoff of the item not met yet."""
        if self.gap_unmet is None:
            self.gap_unmet = self._cutoff(0)
        return self.gap_unmet

    def _gaps(self, which: np.ndarray) -> np.ndarray:
        """The cutoffs of these groups; what the bounds have not changed since is kept."""
        for g in which[~self.known[which]].tolist():
            self.gap[g], self.known[g] = self._cutoff(self.masks[g]), True
        return self.gap[which]

    def _renew(self, high: np.ndarray) -> None:
        """New bounds; cutoffs of what lacks a list go where its bound (its cell, where only that counts) is another."""
        scan = self.scan
        scan.high = high
        if self.never:
            return
        tokens = [scan.token(k) for k in range(self.m)]
        if tokens != self.tokens:
            changed = [k for k in range(self.m) if not self.tokens or tokens[k] != self.tokens[k]]
            self.known[: len(self.masks)] &= ~self.missing[: len(self.masks), changed].any(axis=1)
            self.gap_unmet, self.tokens, scan.sums = None, tokens, {}

    def _drop(self, g: int, cut: float, remainder: int, gone: list) -> None:
        heap, held = self.low[g], self.held
        while heap and heap[0][0] <= cut:
            worst, x = heapq.heappop(heap)
            if held.get(x) == (g, worst):
                del held[x]
                self.sizes[g] -= 1
                gone.append((x, worst, worst + remainder))
        if self.sizes[g]:
            self.least[g] = heap[0][0]
        else:
            self.in_use -= 1
            self.low[g], self.high[g], self.most[g], self.least[g] = [], [], NONE, ALL

    def _look(self, out, at: int, done: list[int]) -> tuple[str, tuple]:
        """As the kernel's look."""
        s, held, high = self.s, self.held, self.scan.high
        for g in self.dirty:
            heap = self.high[g]
            while held.get(heap[0][1]) != (g, -heap[0][0]):
                heapq.heappop(heap)
            self.most[g] = -heap[0][0]
        self.dirty.clear()
        size, queue = len(self.masks), len(held)
        enough = len(self.top) == s.k
        min_k = self._last()[0] if enough else 0
        virtual = int(high.sum()) if self.admit else 0
        remainders, most = self.missing[:size] @ high, self.most[:size]
        threshold = max(virtual, int((most + remainders).max(initial=0)))
        if s.name not in ("unseen_only", "prefix_cut"):
            out.peak_queue = max(out.peak_queue, queue)
        dropped, groups, reason = 0, 0, ""
        if enough and threshold <= min_k * (1 / s.slack if s.name == "slack_stop" else 1):
            reason = "threshold"
        elif s.name == "prefix_cut" and max(done) >= s.depth:
            reason = "depth"
        elif enough and s.name == "unseen_only":
            self.calls += 1
            reason = "unlikely" if min_k >= self._unmet() else ""
        elif enough and s.name not in ("prefix_cut", "slack_stop"):
            gone: list[tuple[int, int, int]] = []  # item, worst and best score
            if s.name == "bounded":
                who = np.fromiter(held, np.int64, queue)
                group, worst = np.array(list(held.values()), np.int64).reshape(-1, 2).T
                best = worst + remainders[group]
                order = np.lexsort((who, -worst, -best))
                self.calls += 1
                if queue and best[order[0]] >= virtual:
                    unlikely = min_k - worst[order[0]] >= self._gaps(group[order[:1]])[0]
                else:
                    unlikely = min_k >= self._unmet()
                reason = "unlikely" if unlikely else ""
                fails = best <= min_k
                fails[order[s.bound :]] = True
                gone = list(zip(who[fails].tolist(), worst[fails].tolist(), best[fails].tolist(), strict=True))
                for x, _, _ in gone:
                    self._out(x)
            else:
                used = np.flatnonzero(most > NONE)
                cut = (min_k - remainders[used]).astype(float)
                if s.name != "exact_sorted":
                    self.calls += len(used)
                    if not self.never:
                        likely = min_k - self._gaps(used)
                        # the best of a group stands for all of it
                        cut = np.where(most[used] <= likely, np.inf, cut) if s.name == "grouped" else np.maximum(cut, likely)
                fails = np.flatnonzero(self.least[used] <= cut)
                for g, c in zip(used[fails].tolist(), cut[fails].tolist(), strict=True):
                    self._drop(g, c, int(remainders[g]), gone)
            if s.name in ("grouped", "single_queue", "every_step") and self.admit:
                unlikely = False
                if s.virtual == "drop":
                    self.calls += 1
                    unlikely = min_k >= self._unmet()
                if unlikely or virtual <= min_k:
                    self.admit, self.closed = False, at
                    self.stale = [(-self.queued[x], x) for x in held] if s.name == "single_queue" else []
                    heapq.heapify(self.stale)
            self.dead.update([x for x, _, _ in gone])
            guessed = sorted(x for x in gone if x[2] > min_k)
            dropped = len(gone)
            out.dropped += len(guessed)
            if s.keep_drops:
                out.drops += [(at, int(self.scan.ids[x]), worst, best) for x, worst, best in guessed]
            groups = self.in_use + int(self.admit)
            if not reason and s.name in ("grouped", "single_queue", "every_step") and not held and not self.admit:
                reason = "empty"
            if not reason and s.name == "single_queue" and not self.admit and self._stale_top() < min_k:
                reason = "stale_top"
        return reason, (min_k, threshold, queue - dropped, dropped, groups, self.calls)

    def run(self, out):
        s, e, at, number = self.s, self.e, 0, 0
        n, period, whole = len(e.score), 1 if s.name == "every_step" else s.period, int(e.lengths.sum())
        begun, highs, counts, last = 0, None, None, None
        while True:
            upto = min(n, at + period)
            if upto < at + period and n < whole:  # the prefix ends within a period
                out.stop_reason, out.finished = "prefix", False
                break
            if highs is None or number - begun == len(highs):
                begun = number
                highs, counts = e.highs(np.minimum(n, at + period * np.arange(1, CHUNK + 1)))
            high, done = highs[number - begun], counts[number - begun]
            self._absorb(at, upto)
            if last is None or (high != last).any():
                self._renew(high)
                last = high
            number, at = number + 1, upto
            reason, row = self._look(out, at, done)
            out.trace.append((number, at, *row))
            read = bool((done >= e.lengths).all())
            if reason or at >= n:
                out.stop_reason = reason or ("exhausted" if read else "prefix")
                out.finished = bool(reason) or read
                break
        chosen = sorted(self.top, key=lambda x: (-self.top[x], x))
        high = e.firsts if last is None else last
        out.items, out.worst, out.accesses = self.scan.ids[chosen] if chosen else self.scan.ids[:0], np.array([self.top[x] for x in chosen], np.int64), at
        out.best = out.worst + np.array([sum(int(high[k]) for k in range(self.m) if not self.top_mask[x] >> k & 1) for x in chosen], np.int64)
        self.scan.predictor.calls = self.calls
        self.scan.dead[list(self.dead)] = True
        return out
