"""Predictors against hand-computed tails, one another, and simulation."""

import numpy as np
import pytest

from rankprobe.functions import predictors as P

A, B = np.array([4, 3, 2, 1.0]), np.array([5, 3, 1, 1.0])


def test_histograms_by_hand():
    assert np.allclose(P.convolved([A, B]), [0.2, 0.27, 0.23, 0.18, 0.08, 0.03, 0.01])
    cut = P.convolved([P.truncated(A, 0.5), P.truncated(B, 0.75)])
    for delta, exact, lower, upper in ((0.5, 0.682540, 0.682540, 0.8), (0.75, 0.253968, 0.253968, 0.53), (1.0, 0.047619, 0.0, 0.3), (1.25, 0.0, 0.0, 0.12)):
        assert P.histogram_tail(delta, cut, 2, 4) == pytest.approx(exact, abs=1e-6)
        assert P.static_tail(delta, [A, B], [0.5, 0.75]) == pytest.approx(lower, abs=1e-6)
        assert P.static_tail(delta, [A, B], [0.5, 0.75], "upper") == pytest.approx(upper, abs=1e-6)
    assert P.histogram_cutoff(0.1, cut, 2, 4) == 1.0 and P.histogram_cutoff(0.0, cut, 2, 4) == P.INFINITE
    assert P.max_tail(0.25, [A, B], [0.5, 0.75]) == pytest.approx(0.682540, abs=1e-6)
    assert P.max_tail(0.5, [A, B], [0.5, 0.75]) == pytest.approx(0.111111, abs=1e-6)


def test_poisson_by_hand():
    for delta, p in ((0.5, 0.753143), (1.0, 0.395403), (1.5, 0.077977)):
        assert P.poisson_tail(delta, [2.0, 2.2], [1, 1], 4, "upper") == pytest.approx(p, abs=1e-6)
    assert P.poisson_cdf(3, 2.5) == pytest.approx(sum(np.exp(-2.5) * 2.5**k / f for k, f in enumerate((1, 1, 2, 6))))
    assert P.poisson_tail(0.7, [2.0, 2.2], [0.5, 0.5], 4) <= P.poisson_tail(0.7, [2.0, 2.2], [0.5, 0.5], 4, "upper")


def test_uniform_and_chernoff_by_hand():
    for highs, delta, exact, bound in (((0.4, 0.7), 0.9, 0.071429, 0.258323), ((0.5,) * 3, 1.2, 0.036, 0.157137), ((0.9, 0.6, 0.3, 0.8), 2.0, 0.039062, 0.174178)):
        models = [P.ListModel(np.ones(4)) for _ in highs]
        assert P.uniform_tail_exact(delta, highs) == pytest.approx(exact, abs=1e-6)
        assert P.chernoff_tail(delta, models, highs) == pytest.approx(bound, abs=5e-5)
        for eps in (0.05, 0.3):
            assert P.chernoff_tail(P.chernoff_cutoff(eps, models, highs), models, highs) == pytest.approx(eps, abs=1e-3)
    for x, below in ((0.2, 0.071429), (0.5, 0.428571), (0.9, 0.928571)):
        assert 1 - P.uniform_tail_2(x, 0.4, 0.7) == pytest.approx(below, abs=1e-6)
        assert P.uniform_tail_2(x, 0.4, 0.7) == pytest.approx(P.uniform_tail_exact(x, (0.4, 0.7)), abs=1e-12)
    assert P.dependent_tail(0.9, [P.ListModel(np.ones(4))] * 2, (0.4, 0.7)) == pytest.approx(0.492072, abs=1e-5)


def test_bounds_are_bounds():
    r = np.random.default_rng(0)
    hist = r.integers(1, 20, 50).astype(float)
    for highs in ((0.5, 0.8), (0.3, 0.3, 0.9)):
        models = [P.ListModel(hist, law="empirical") for _ in highs]
        exact = P.convolved([P.truncated(hist, h) for h in highs])
        for delta in np.linspace(0.05, sum(highs), 15):
            tail = P.histogram_tail(delta, exact, len(highs), 50)
            assert P.chernoff_tail(delta, models, highs) >= tail - 1e-6
            assert P.static_tail(delta, [hist] * len(highs), highs) <= tail + 1e-9
            assert P.static_tail(delta, [hist] * len(highs), highs, "upper") >= tail - 1e-9
            assert P.dependent_tail(delta, models, highs, "sum") >= P.dependent_tail(delta, models, highs, "max")


def test_undo_equals_rebuilding():
    r = np.random.default_rng(1)
    hists = [r.integers(1, 9, 12).astype(float) for _ in range(3)]
    kept = P.HistogramUndo(hists)
    cut = [12, 12, 12]
    for which in (0, 1, 0, 2, 2, 1, 0, 0):
        kept.advance(which)
        cut[which] -= 1
        rebuilt = P.convolved([h[:c] for h, c in zip(hists, cut, strict=True)])
        assert np.allclose(kept.freq / kept.freq.sum(), rebuilt)


def test_laws_by_simulation():
    r = np.random.default_rng(2)
    values, weights = P.zipf_lattice(100, 0.8)
    draws = r.choice(values, (100_000, 2), p=weights / weights.sum()).sum(axis=1)
    mixed = r.choice(values, 100_000, p=weights / weights.sum()) + r.uniform(0, 0.9, 100_000)
    zipf, uniform = P.ListModel(np.ones(4), law="zipf", law_args=(100,)), P.ListModel(np.ones(4))
    for delta in (0.3, 0.7, 1.1):
        assert P.chernoff_tail(delta, [zipf, zipf], (0.8, 0.8)) >= (draws > delta).mean() - 0.01
        assert P.chernoff_tail(delta, [zipf, uniform], (0.8, 0.9)) >= (mixed > delta).mean() - 0.01
    values, weights = P.hyperexponential_lattice((0.7, 0.3), (20.0, 4.0), 0.9)
    assert values[-1] == pytest.approx(0.9) and (weights > 0).all()


@pytest.mark.parametrize("name", ["uniform", "chernoff", "chernoff_dep", "poisson_upper", "hist", "hist_static_upper", "normal"])
def test_cutoffs_invert_tails(name):
    r = np.random.default_rng(3)
    models = [P.ListModel(r.integers(1, 30, 20).astype(float), alpha=5.0) for _ in range(3)]
    last = 0.0
    for eps in (0.9, 0.5, 0.2, 0.05, 0.01):
        cut = P.Predictor(name).cutoff(eps, models, (0.4, 0.8, 1.0))
        assert cut >= last - 1e-9
        last = cut
    assert P.Predictor(name).cutoff(0.0, models, (0.4, 0.8, 1.0)) == P.INFINITE
    assert P.Predictor(name).cutoff(0.1, models, (0.0, 0.0, 0.0)) == 0.0


def test_normal_and_mean():
    assert P.normal_tail(1.0, [0.5, 0.5], np.eye(2) * 0.01) == pytest.approx(0.5)
    assert P.normal_tail(1.2, [0.5, 0.5], np.array([[0.01, 0.01], [0.01, 0.01]])) > P.normal_tail(1.2, [0.5, 0.5], np.eye(2) * 0.01)
    assert P.expected_remainder([A], [1.0]) == pytest.approx((4 * 1 + 3 * 2 + 2 * 3 + 1 * 4) / 10 / 4)
