"""How likely is it that the scores still missing add up to more than a gap?

Each predictor answers for one set of unseen lists, given what is known of each list and the bound
``high`` on its unread scores. ``tail(delta)`` is the (bound on the) probability that the sum
exceeds delta; ``cutoff(eps)`` is the least delta from which on the tail is below eps, infinite
where it never is. As tails fall in delta, testing a candidate is comparing its gap with one cutoff
for all candidates that lack the same lists. Scores are in [0, 1] here.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import lru_cache
from itertools import combinations

import numpy as np

INFINITE = math.inf


@dataclass
class ListModel:
    """What a predictor may know of a list: cell counts, Poisson rate, least score, and a law's name.

    ``rho``: the list's correlations with its query's lists, by ordinal (None: taken as independent).
    """

    hist: np.ndarray
    alpha: float = 0.0
    low: float = 0.0
    law: str = "uniform"
    law_args: tuple = ()
    ordinal: int = 0
    rho: np.ndarray | None = None
    n_cells: int = field(init=False)

    def __post_init__(self) -> None:
        self.hist = np.asarray(self.hist, float)
        self.n_cells = len(self.hist)


# --- uniform scores ------------------------------------------------------------------------------


def uniform_tail_1(delta: float, low: float, high: float) -> float:
    if delta < low:
        return 1.0
    return 0.0 if delta >= high else (high - delta) / (high - low)


def uniform_tail_2(delta: float, a: float, b: float) -> float:
    """Two scores spread over [0, a] and [0, b]: the area of a rectangle above a diagonal."""
    a, b = min(a, b), max(a, b)
    if delta <= 0:
        return 1.0
    if delta >= a + b:
        return 0.0
    if a == 0:
        return uniform_tail_1(delta, 0, b)
    if delta <= a:
        below = delta * delta / 2 / (a * b)
    elif delta <= b:
        below = (delta - a / 2) / b
    else:
        below = 1 - (a + b - delta) ** 2 / 2 / (a * b)
    return 1 - below


def uniform_tail_exact(delta: float, highs: Sequence[float]) -> float:
    """Any number of lists, by inclusion and exclusion over subsets (2^t terms)."""
    highs = [h for h in highs if h > 0]
    t = len(highs)
    if not t:
        return float(delta < 0)
    if delta <= 0:
        return 1.0
    below = sum((-1) ** r * max(0.0, delta - sum(s)) ** t for r in range(t + 1) for s in combinations(highs, r))
    return min(1.0, max(0.0, 1 - below / (math.factorial(t) * math.prod(highs))))


# --- Chernoff bounds -----------------------------------------------------------------------------


def log_mgf_uniform(s: np.ndarray, low: float, high: float) -> np.ndarray:
    """log E exp(sX) for X spread over [low, high]; stable for any s >= 0."""
    w = s * (high - low)
    with np.errstate(divide="ignore", invalid="ignore"):
        body = np.where(w > 1e-8, w + np.log(-np.expm1(-w)) - np.log(np.maximum(w, 1e-300)), w / 2)
    return s * low + body


def log_mgf_lattice(s: np.ndarray, values: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """log E exp(sX) for X on a few values."""
    keep = weights > 0
    z = np.multiply.outer(s, values[keep]) + np.log(weights[keep] / weights[keep].sum())
    m = z.max(axis=-1)
    return m + np.log(np.exp(z - m[..., None]).sum(axis=-1))


def zipf_lattice(levels: int, high: float) -> tuple[np.ndarray, np.ndarray]:
    """Values level / levels up to high, weights 1 / level."""
    level = np.arange(1, max(1, min(levels, int(math.floor(high * levels + 1e-9)))) + 1)
    return level / levels, 1 / level


def hyperexponential_lattice(shares: Sequence[float], rates: Sequence[float], high: float, points: int = 200) -> tuple[np.ndarray, np.ndarray]:
    """A mix of exponential laws cut at high, on a fine lattice of upper edges."""
    edges = np.linspace(0, high, points + 1)
    cdf = sum(p * (1 - np.exp(-r * edges)) for p, r in zip(shares, rates, strict=True))
    return edges[1:], np.diff(cdf)


def list_log_mgf(model: ListModel, high: float, s: np.ndarray) -> np.ndarray:
    if high <= 0:
        return np.zeros_like(s)
    if model.law == "zipf":
        return log_mgf_lattice(s, *zipf_lattice(model.law_args[0] if model.law_args else 1000, high))
    if model.law == "hyperexp":
        return log_mgf_lattice(s, *hyperexponential_lattice(*model.law_args, high))
    if model.law == "empirical":
        kept = truncated(model.hist, high)
        return log_mgf_lattice(s, (np.arange(len(kept)) + 1) / model.n_cells, kept)
    return log_mgf_uniform(s, min(model.low, high), high)


def _sum_log_mgf(models: Sequence[ListModel], highs: Sequence[float]):
    """The sum of the lists' log-mgf as a function of s; lists with uniform scores are taken at once."""
    even = [(min(m.low, h), h) for m, h in zip(models, highs, strict=True) if m.law not in ("zipf", "hyperexp", "empirical")]
    rest = [(m, h) for m, h in zip(models, highs, strict=True) if m.law in ("zipf", "hyperexp", "empirical")]
    low, high = np.array(even, float).reshape(-1, 2).T[:, :, None]

    def total(s: np.ndarray) -> np.ndarray:
        own = log_mgf_uniform(s, low, high).sum(axis=0) if even else np.zeros_like(s)
        return sum((list_log_mgf(m, h, s) for m, h in rest), own)

    return total


_GRID = np.exp(np.linspace(math.log(1e-3), math.log(1e5), 120))


def _refined(f, s: float) -> float:
    """Least value of f near s, on two ever finer grids of log s (f has one valley)."""
    half = math.log(_GRID[1] / _GRID[0])
    for _ in range(2):
        near = s * np.exp(np.linspace(-half, half, 41))
        values = f(near)
        s, half = float(near[values.argmin()]), half / 20
    return float(values.min())


def chernoff_tail(delta: float, models: Sequence[ListModel], highs: Sequence[float]) -> float:
    """Least of exp(log-mgf(s) - s * delta) over s >= 0."""
    if delta >= sum(highs):
        return 0.0
    total = _sum_log_mgf(models, highs)
    bound = total(_GRID) - _GRID * delta
    if bound[0] >= 0 and bound.argmin() == 0:
        return 1.0
    least = _refined(lambda s: total(s) - s * delta, float(_GRID[bound.argmin()]))
    return min(1.0, math.exp(min(0.0, least, float(bound.min()))))


def chernoff_cutoff(eps: float, models: Sequence[ListModel], highs: Sequence[float]) -> float:
    """The bound is below eps from the least (log-mgf(s) - log eps) / s on; never beyond the sum of highs."""
    if eps <= 0:
        return INFINITE
    total = _sum_log_mgf(models, highs)
    line = (total(_GRID) - math.log(eps)) / _GRID
    least = _refined(lambda s: (total(s) - math.log(eps)) / s, float(_GRID[line.argmin()]))
    return max(0.0, min(float(sum(highs)), least, float(line.min())))


def dependent_tail(delta: float, models: Sequence[ListModel], highs: Sequence[float], combine: str = "max") -> float:
    """Lists that may depend on one another: the gap is split in proportion to the highs, each list bounded alone.

    ``sum`` (the union bound) always holds; ``max`` is the form the method prints.
    """
    whole = sum(highs)
    if delta >= whole:
        return 0.0
    parts = [chernoff_tail(delta * h / whole, [m], [h]) for m, h in zip(models, highs, strict=True) if h > 0]
    return min(1.0, max(parts) if combine == "max" else sum(parts))


@lru_cache(maxsize=256)
def dependent_share(eps: float) -> float:
    """Share of a high from which on the bound for one score spread over [0, high] is below eps."""
    return chernoff_cutoff(eps, [ListModel(np.ones(1))], [1.0])


# --- Poisson -------------------------------------------------------------------------------------


@lru_cache(maxsize=1 << 16)
def poisson_cdf(k: int, rate: float) -> float:
    """P[K <= k], the regularised upper incomplete gamma function of (k + 1, rate), in logarithms."""
    if k < 0:
        return 0.0
    if rate <= 0:
        return 1.0
    i = np.arange(k + 1)
    logs = i * math.log(rate) - rate - np.cumsum(np.log(np.maximum(i, 1)))
    m = logs.max()
    return float(min(1.0, math.exp(m) * np.exp(logs - m).sum()))


def poisson_tail(delta: float, alphas: Sequence[float], highs: Sequence[float], n_cells: int, bound: str = "lower") -> float:
    """Index sums counted from the highest cells add their rates; condition on the highs by the lower bound."""
    t = len(alphas)
    k = math.ceil(round((t - delta) * n_cells, 9)) - 1
    over = poisson_cdf(k, sum(alphas))
    if bound == "upper":
        return over
    within = math.prod(1 - poisson_cdf(math.ceil(round((1 - h) * n_cells, 9)) - 1, a) for a, h in zip(alphas, highs, strict=True))
    return 0.0 if within <= 0 else min(1.0, max(0.0, 1 - (1 - over) / within))


# --- histograms ----------------------------------------------------------------------------------


def truncated(hist: np.ndarray, high: float) -> np.ndarray:
    """Cells that hold scores up to high (the cell that high falls into stays whole)."""
    keep = max(1, math.ceil(round(high * len(hist), 9))) if high > 0 else 0
    return hist[:keep]


def convolved(hists: Sequence[np.ndarray]) -> np.ndarray:
    """Frequencies of index sums of independent draws, each histogram scaled to mass 1."""
    out = np.ones(1)
    for h in hists:
        total = h.sum()
        out = np.convolve(out, h / total if total > 0 else np.ones(1))
    return out


def histogram_tail(delta: float, freq: np.ndarray, t: int, n_cells: int) -> float:
    """Cell i of a t-fold convolution stands for the sum of its upper edges, (i + t) / n."""
    first = math.floor(round(delta * n_cells, 9)) - t + 1
    return float(freq[max(0, first) :].sum())


def histogram_cutoff(eps: float, freq: np.ndarray, t: int, n_cells: int) -> float:
    if eps <= 0:
        return INFINITE
    beyond = freq.sum() - np.cumsum(freq)  # mass in later cells
    if freq.sum() < eps:
        return 0.0
    return (int(np.argmax(beyond < eps)) + t) / n_cells


def static_tail(delta: float, hists: Sequence[np.ndarray], highs: Sequence[float], bound: str = "lower") -> float:
    """Full convolution, corrected for the highs by a ratio: a lower bound, or the plain tail as an upper one."""
    t, n = len(hists), len(hists[0])
    over = histogram_tail(delta, convolved(hists), t, n)
    if bound == "upper":
        return over
    within = math.prod(float(truncated(h, x).sum() / h.sum()) for h, x in zip(hists, highs, strict=True))
    return 0.0 if within <= 0 else max(0.0, 1 - (1 - over) / within)


class HistogramUndo:
    """A convolution kept up to date by taking out a list's top cell whenever its bound leaves it.

    The part taken out is convolved with the other lists as they are truncated by then; parts
    computed from the full lists would be taken out more than once.
    """

    def __init__(self, hists: Sequence[np.ndarray]):
        self.parts = [np.asarray(h, float) / np.sum(h) for h in hists]
        self.freq = np.ones(1)
        for h in self.parts:
            self.freq = np.convolve(self.freq, h)

    def advance(self, which: int) -> None:
        others = np.ones(1)
        for k, h in enumerate(self.parts):
            if k != which:
                others = np.convolve(others, h)
        cell = len(self.parts[which]) - 1
        self.freq[cell : cell + len(others)] -= others * self.parts[which][cell]
        self.parts[which] = self.parts[which][:cell]
        self.freq = self.freq[: sum(len(h) - 1 for h in self.parts) + 1]

    def tail(self, delta: float, n_cells: int) -> float:
        mass = self.freq.sum()
        return histogram_tail(delta, self.freq / mass, len(self.parts), n_cells) if mass > 0 else 0.0


def max_tail(delta: float, hists: Sequence[np.ndarray], highs: Sequence[float]) -> float:
    """The greatest of independent scores: one less the product of their distribution functions."""
    below = 1.0
    for h, high in zip(hists, highs, strict=True):
        kept = truncated(np.asarray(h, float), high)
        below *= kept[: math.floor(round(delta * len(h), 9))].sum() / kept.sum() if kept.sum() else 1.0
    return float(1 - below)


def normal_tail(delta: float, means: Sequence[float], covariance: np.ndarray) -> float:
    """A multivariate Normal law of the scores: the sum has the summed means and all covariances."""
    spread = math.sqrt(max(1e-18, float(np.sum(covariance))))
    return 0.5 * math.erfc((delta - float(np.sum(means))) / spread / math.sqrt(2))


def expected_remainder(hists: Sequence[np.ndarray], highs: Sequence[float]) -> float:
    """Mean of what is missing; pruning by it gives no guarantee."""
    kept = [(truncated(np.asarray(h, float), x), len(h)) for h, x in zip(hists, highs, strict=True)]
    return float(sum((k * (np.arange(len(k)) + 1)).sum() / k.sum() / n for k, n in kept if k.sum() > 0))


# --- one face for the engines --------------------------------------------------------------------


class Predictor:
    """``cutoff(eps, models, highs)`` by name; models and highs are those of the unseen lists.

    Names: none, uniform, chernoff, chernoff_dep, chernoff_dep_sum, chernoff_zipf, chernoff_hist,
    poisson, poisson_upper, hist (rebuilt from truncated lists), hist_undo (the same, kept up to date),
    hist_static, hist_static_upper, max, normal, mean.
    """

    def __init__(self, name: str = "hist", aggregate: str = "sum"):
        self.name, self.aggregate = ("max" if aggregate == "max" and name != "none" else name), aggregate
        self.calls = 0

    def cutoff(self, eps: float, models: Sequence[ListModel], highs: Sequence[float]) -> float:
        self.calls += 1
        live = [(m, h) for m, h in zip(models, highs, strict=True) if h > 0]
        if self.name == "none" or eps <= 0:
            return INFINITE
        if not live:
            return 0.0
        models, highs = [m for m, _ in live], [h for _, h in live]
        n = models[0].n_cells
        if self.name in ("hist", "hist_undo"):  # undoing is a matter of a whole scan, see the kernel
            return histogram_cutoff(eps, convolved([truncated(m.hist, h) for m, h in live]), len(live), n)
        if self.name == "chernoff":
            return chernoff_cutoff(eps, models, highs)
        if self.name in ("chernoff_zipf", "chernoff_hist"):
            law = {"chernoff_zipf": "zipf", "chernoff_hist": "empirical"}[self.name]
            return chernoff_cutoff(eps, [ListModel(m.hist, m.alpha, m.low, law) for m in models], highs)
        if self.name == "mean":
            return min(sum(highs), expected_remainder([m.hist for m in models], highs))
        if self.name in ("chernoff_dep", "chernoff_dep_sum") and all(m.law == "uniform" and not m.low for m in models):
            # the split gives every list the same share of its high, so all bounds are one number
            return sum(highs) * dependent_share(eps / len(highs) if self.name.endswith("sum") else eps)
        return self._search(eps, models, highs, n)

    def _search(self, eps: float, models, highs, n: int) -> float:
        """Least cell edge from which on the tail is below eps, by bisection."""
        if self.name == "uniform":
            tail = lambda d: uniform_tail_exact(d, highs)
        elif self.name.startswith("chernoff_dep"):
            tail = lambda d: dependent_tail(d, models, highs, "sum" if self.name.endswith("sum") else "max")
        elif self.name.startswith("poisson"):
            tail = lambda d: poisson_tail(d, [m.alpha for m in models], highs, n, "upper" if self.name.endswith("upper") else "lower")
        elif self.name.startswith("hist_static"):
            hists = [m.hist for m in models]
            freq, within = convolved(hists), math.prod(float(truncated(h, x).sum() / h.sum()) for h, x in zip(hists, highs, strict=True))
            upper = self.name.endswith("upper")

            def tail(d: float) -> float:
                over = histogram_tail(d, freq, len(hists), n)
                return over if upper else (max(0.0, 1 - (1 - over) / within) if within > 0 else 0.0)
        elif self.name == "max":
            tail = lambda d: max_tail(d, [m.hist for m in models], highs)
        elif self.name == "normal":
            cells = [(np.arange(m.n_cells) + 1) / m.n_cells for m in models]
            kept = [(truncated(m.hist, h), c) for m, h, c in zip(models, highs, cells, strict=True)]
            means = [float((k * c[: len(k)]).sum() / k.sum()) if k.sum() else 0.0 for k, c in kept]
            variances = [float((k * (c[: len(k)] - mu) ** 2).sum() / k.sum()) if k.sum() else 0.0 for (k, c), mu in zip(kept, means, strict=True)]
            spread = np.sqrt(variances)
            rho = np.array([[1.0 if i == j else (0.0 if a.rho is None else a.rho[b.ordinal]) for j, b in enumerate(models)] for i, a in enumerate(models)])
            covariance = rho * np.outer(spread, spread)
            tail = lambda d: normal_tail(d, means, covariance)
        else:
            raise ValueError(f"unknown predictor {self.name}")
        low, high = 0, math.ceil(sum(highs) * n)
        if tail(0.0) < eps:
            return 0.0
        while high - low > 1:
            mid = (low + high) // 2
            if tail(mid / n) < eps:
                high = mid
            else:
                low = mid
        return high / n
