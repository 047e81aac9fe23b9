"""The scan kernel on a hand-made trace, and its promises on random lists."""

import time

import numpy as np
import pytest

from rankprobe.functions.predictors import ListModel
from rankprobe.operators import sweep
from rankprobe.operators.kernel import Queue, Scan, Strategy

TINY = {"A": [(1, 90), (2, 80), (3, 50), (4, 30), (5, 10)], "B": [(2, 70), (5, 60), (1, 55), (6, 40), (3, 20)], "C": [(3, 85), (1, 45), (6, 35), (2, 25), (7, 15)]}
FULL = {1: 190, 2: 175, 3: 155, 6: 75, 5: 70, 4: 30, 7: 15}


def scan(lists, strategy, n_cells=10, upto=None):
    """lists: sequences of (item, score in millionths), in descending score."""
    rows = sorted((pos, o, item, score) for o, entries in enumerate(lists) for pos, (item, score) in enumerate(entries))[:upto]
    models = []
    for entries in lists:
        hist = np.bincount(np.clip([max(0, -(-s * n_cells // 1_000_000) - 1) for _, s in entries], 0, n_cells - 1), minlength=n_cells) if entries else np.zeros(n_cells)
        alpha = float((hist * np.arange(n_cells - 1, -1, -1)).sum() / max(1, hist.sum()))
        models.append(ListModel(hist, alpha))
    cols = [np.array(c, np.int64) for c in zip(*rows)] if rows else [np.zeros(0, np.int64)] * 4
    return Scan(cols[1], cols[2], cols[3], models, np.array([len(x) for x in lists]), np.array([x[0][1] if x else 0 for x in lists]), strategy)


def tiny(factor=1):
    return [[(i, s * factor) for i, s in TINY[k]] for k in "ABC"]


def test_trace_of_the_tiny_scan():
    """min-k, unseen bound and threshold at every access, until the exact test stops at the 12th."""
    want_min_k = [0, 70, 85, 90, 90, 135, 135, 150, 150, 150, 150, 175]
    want_virtual = [245, 245, 245, 235, 225, 185, 155, 150, 140, 120, 105, 95]
    want_threshold = [245, 245, 245, 235, 225, 225, 195, 190, 190, 190, 175, 175]
    s = scan(tiny(), Strategy("exact_sorted", "none", k=2, period=1))
    out = s.run()
    assert out.accesses == 12 and out.items.tolist() == [1, 2] and out.stop_reason == "threshold"
    assert [t[2] for t in out.trace] == want_min_k
    assert [t[3] for t in out.trace] == want_threshold
    virtual = []
    s = scan(tiny(), Strategy("exact_sorted", "none", k=2, period=1))
    for at in range(12):
        s.absorb(at, at + 1)
        virtual.append(s.remainder(0))
    assert virtual == want_virtual


def test_access_check_finds_the_same_stop_within_a_period():
    for period in (1, 4, 7, 15):
        out = scan(tiny(), Strategy("exact_sorted", "none", k=2, period=period, stop_check="access")).run()
        assert out.accesses == 12 and out.items.tolist() == [1, 2]


def random_lists(seed, m=3, n=60, levels=1000):
    r = np.random.default_rng(seed)
    out = []
    for _ in range(m):
        items = r.choice(100, n, replace=False)
        scores = np.sort(r.integers(1, levels + 1, n))[::-1] * (1_000_000 // levels)
        out.append(sorted(zip(items.tolist(), scores.tolist(), strict=True), key=lambda x: (-x[1], x[0])))
    return out


def totals(lists, aggregate=sum):
    t = {}
    for entries in lists:
        for i, s in entries:
            t.setdefault(i, []).append(s)
    return {i: aggregate(s) for i, s in t.items()}


@pytest.mark.parametrize("seed", range(6))
@pytest.mark.parametrize("name", ["exact_sorted", "exact_random", "grouped", "single_queue", "every_step"])
def test_exact_answers_without_predictions(seed, name):
    lists = random_lists(seed, levels=20 if seed % 2 else 1000)
    true = totals(lists)
    best = sorted(true.values(), reverse=True)[:10]
    for again in ("tombstone", "forget"):
        out = scan(lists, Strategy(name, "hist", k=10, eps=0.0, period=7, on_reencounter=again)).run()
        assert sorted((true[i] for i in out.items.tolist()), reverse=True) == best
        assert all(w <= true[i] <= b for i, w, b in zip(out.items.tolist(), out.worst.tolist(), out.best.tolist(), strict=True))


@pytest.mark.parametrize("seed", range(3))
def test_bounds_hold_at_every_checkpoint(seed):
    lists = random_lists(seed)
    true, n = totals(lists), sum(map(len, lists))
    s = scan(lists, Strategy("exact_sorted", "none", k=5))
    before = (0, s.high.copy())
    for at in range(n):
        s.absorb(at, at + 1)
        who = np.flatnonzero(s.seen > 0)
        best = s.best_of(who)
        assert all(w <= true[int(i)] <= b for i, w, b in zip(s.ids[who], s.worst[who], best, strict=True))
        assert s.top()[1] >= before[0] and (s.high <= before[1]).all()
        before = (s.top()[1], s.high.copy())


@pytest.mark.parametrize("predictor", ["uniform", "chernoff", "chernoff_dep", "chernoff_dep_sum", "chernoff_zipf", "chernoff_hist", "poisson", "poisson_upper", "hist", "hist_static", "hist_static_upper", "normal", "mean", "none"])
def test_every_predictor_runs_under_every_strategy(predictor):
    lists = random_lists(1)
    true = totals(lists)
    for name in ("grouped", "unseen_only", "single_queue", "bounded", "every_step"):
        out = scan(lists, Strategy(name, predictor, k=5, eps=0.1, period=10, bound=8)).run()
        assert len(out.items) == 5 and len(set(out.items.tolist())) == 5 and out.accesses <= 180
        assert all(w <= true[i] for i, w in zip(out.items.tolist(), out.worst.tolist(), strict=True))
        if name == "bounded":
            assert out.peak_queue <= 8 + 10
        if name == "unseen_only":
            assert out.peak_queue == 0


def test_maximum_as_aggregate():
    lists = random_lists(4)
    true = totals(lists, max)
    best = sorted(true.values(), reverse=True)[:10]
    for name in ("exact_sorted", "exact_random", "grouped"):
        out = scan(lists, Strategy(name, "max", k=10, eps=0.0, period=5, aggregate="max")).run()
        assert sorted(out.worst.tolist(), reverse=True) == best


def test_awkward_queries():
    one = [[(1, 500_000), (2, 400_000), (3, 400_000), (4, 1)]]
    assert scan(one, Strategy("exact_sorted", "none", k=2, period=1)).run().items.tolist() == [1, 2]  # tie to the smaller id
    assert scan(one, Strategy("grouped", k=9, period=1)).run().items.tolist() == [1, 2, 3, 4]  # k beyond all items
    assert scan([[]], Strategy("grouped", k=2)).run().items.tolist() == []
    assert scan([[], one[0]], Strategy("bounded", k=2, period=1)).run().items.tolist() == [1, 2]
    assert scan([[(2**62, 7)]], Strategy("single_queue", k=1)).run().items.tolist() == [2**62]
    same = [[(i, 300_000) for i in range(30)], [(i, 300_000) for i in range(29, -1, -1)]]
    out = scan([same[0], sorted(same[1])], Strategy("exact_sorted", "none", k=3, period=5)).run()
    assert out.items.tolist() == [0, 1, 2]
    wide = [[(i * 20 + k, 900_000 - i) for i in range(5)] for k in range(20)]
    assert len(scan(wide, Strategy("grouped", k=4, period=10)).run().items) == 4
    lists = random_lists(2)
    early = scan(lists, Strategy("grouped", k=5, eps=1.0, period=10)).run()
    late = scan(lists, Strategy("grouped", k=5, eps=0.0, period=10)).run()
    assert early.accesses <= late.accesses
    with pytest.raises(ValueError):
        Strategy("no such strategy")
    with pytest.raises(ValueError):
        Strategy("grouped", eps=2)
    with pytest.raises(ValueError):
        scan(lists, Strategy("grouped", "no such predictor", k=2, period=5)).run()


def test_prefixes_leave_a_query_open_or_settle_it():
    lists = random_lists(3)
    whole = scan(lists, Strategy("exact_sorted", "none", k=3, period=6)).run()
    settled = []
    for depth in (4, 16, 60):
        heads = [x[:depth] for x in lists]
        s = scan(heads, Strategy("exact_sorted", "none", k=3, period=6))
        s.lengths = np.array([len(x) for x in lists])
        out = s.run()
        settled.append(out.finished)
        if out.finished:
            assert (out.accesses, out.items.tolist()) == (whole.accesses, whole.items.tolist())
    assert settled[-1] and not settled[0]


def test_cheap_comparators():
    lists = random_lists(5)
    full = scan(lists, Strategy("exact_sorted", "none", k=5, period=5)).run().accesses
    slack = [scan(lists, Strategy("slack_stop", "none", k=5, period=5, slack=x)).run().accesses for x in (1.0, 0.8, 0.5)]
    assert slack[0] >= slack[1] >= slack[2] and slack[0] >= full
    assert scan(lists, Strategy("prefix_cut", "none", k=5, period=6, depth=10)).run().accesses == 30


def test_misses_stay_near_eps_where_the_model_holds():
    """Independent uniform lists that hold every item: dropped items belong to the top k rarely enough."""
    dropped = missed = 0
    for seed in range(30):
        r = np.random.default_rng(seed)
        lists = []
        for _ in range(3):
            s = r.integers(1, 1_000_001, 200)
            lists.append(sorted(zip(range(200), s.tolist(), strict=True), key=lambda x: (-x[1], x[0])))
        true = totals(lists)
        top = {i for i, _ in sorted(true.items(), key=lambda x: (-x[1], x[0]))[:10]}
        s = scan(lists, Strategy("single_queue", "hist", k=10, eps=0.1, period=20), n_cells=100)
        s.run()
        gone = {int(i) for i in s.ids[s.dead]}
        dropped, missed = dropped + len(gone), missed + len(gone & top)
    assert dropped and missed / dropped <= 0.1 + 3 * (0.09 / dropped) ** 0.5


def test_queue_holds_what_was_put_last():
    rng, queue, plain = np.random.default_rng(3), Queue(), {}
    for _ in range(3000):
        x, mask, worst = (int(v) for v in rng.integers((0, 1, 0), (40, 4, 50)))
        if rng.random() < 0.7:
            queue.put(x, mask, worst)
            plain[x] = mask, worst
        else:
            queue.take(x)
            plain.pop(x, None)
        assert queue.held == plain
        if rng.random() < 0.1:
            cut = int(rng.integers(0, 20))
            want = sorted((i, w) for i, (m, w) in plain.items() if m == mask and w <= cut)
            assert sorted(queue.drop(mask, cut) if mask in queue.size else []) == want
            for i, _ in want:
                del plain[i]
        for m in queue.size:
            assert queue.most(m) == max(w for n, w in plain.values() if n == m)


def test_looks_cost_what_was_read_since_the_last():
    """30,000 looks at up to 60,000 candidates; a pass over all candidates at each would take minutes."""
    n = 30_000
    ordinal, item = np.tile([0, 1], n), np.stack([np.arange(n), n + np.arange(n)], axis=1).ravel()
    score = np.repeat(1_000_000 - np.arange(n), 2)
    began = time.perf_counter()
    out = Scan(ordinal, item, score, [ListModel(np.ones(10))] * 2, np.array([n, n]), np.array([score[0]] * 2), Strategy("exact_sorted", "none", k=10, period=2)).run()
    assert (out.accesses, out.stop_reason, len(out.trace)) == (2 * n, "threshold", n)
    assert out.items.tolist() == [0, n, 1, n + 1, 2, n + 2, 3, n + 3, 4, n + 4]
    assert time.perf_counter() - began < 20


@pytest.mark.parametrize("name", ["exact_sorted", "grouped", "single_queue", "bounded", "unseen_only", "every_step", "slack_stop", "prefix_cut"])
def test_sweep_equals_the_scan_period_by_period(monkeypatch, name):
    """Whole outcomes and traces, with ties, prefixes and items met in several lists."""
    for seed in range(12):
        r = np.random.default_rng(seed)
        lists = []
        for _ in range(1 + seed % 5):
            items, scores = r.choice(90, int(r.integers(1, 80)), replace=False), r.integers(1, 21 if seed % 2 else 1_000_001, 80) * (50_000 if seed % 2 else 1)
            lists.append(sorted(((int(i), int(s)) for i, s in zip(items, scores, strict=False)), key=lambda x: (-x[1], x[0])))
        for predictor in ("none", "hist", "hist_undo", "poisson", "chernoff"):
            s = Strategy(name, predictor, k=1 + seed % 6, eps=(0.1, 0.5, 0.0)[seed % 3], period=1 + seed % 7, bound=4, slack=0.8, depth=20, keep_drops=True, virtual=("drop", "exact")[seed % 2])
            upto = None if seed % 3 else 60
            made = []
            for fast in (sweep.supports, lambda s: False):
                monkeypatch.setattr(sweep, "supports", fast)
                out = scan(lists, s, upto=upto).run()
                made.append((out.items.tolist(), out.worst.tolist(), out.best.tolist(), out.accesses, out.peak_queue, out.stop_reason, out.finished, out.predictor_calls, out.dropped, out.drops, out.trace))
                monkeypatch.undo()
            assert made[0] == made[1]


def test_period_of_an_entry_costs_little():
    """Every step of 60,000 is a look with predictions; it took about 0.2 ms each before."""
    r = np.random.default_rng(5)
    lists = [sorted(((int(i), int(s)) for i, s in zip(r.permutation(60_000)[:20_000], r.integers(1, 1001, 20_000) * 1000, strict=True)), key=lambda x: (-x[1], x[0])) for _ in range(3)]
    began = time.perf_counter()
    out = scan(lists, Strategy("every_step", "hist", k=20, eps=0.0)).run()
    assert len(out.trace) == out.accesses > 10_000
    assert (time.perf_counter() - began) / out.accesses < 1e-4
