"""Character tagger: a bidirectional LSTM under a linear-chain CRF, in numpy.

Training runs over a bounded set of labelled windows with hand-written gradients; decoding runs
over many windows at once. Each direction reads the windows once, so the cost is linear in the
text, and memory is bounded by the number of windows in a batch.
"""

from __future__ import annotations

import numpy as np

#: Tags: outside and one for each kind.
KINDS = ("email", "ip", "card", "phone")
TAGS = 1 + len(KINDS)
_F = np.float32


def _classes() -> np.ndarray:
    """Input symbol of each code point below 128: letters fold to a few symbols, digits too."""
    table = np.full(129, 1, np.uint8)  # 128: everything beyond
    table[128] = 2
    for c in range(128):
        ch = chr(c)
        if ch.isdigit():
            table[c] = 3 + (ch in "01") + 2 * (ch in "2")
        elif ch.isalpha():
            table[c] = 6 + (ch.islower()) + 2 * (ch in "aeiouAEIOU")
    for k, ch in enumerate(" \n\t.@-_+()%:,;/!?#\"'|=<>[]{}&*$~^\\`"):
        table[ord(ch)] = 10 + k
    return table


CLASS_OF = _classes()
SYMBOLS = int(CLASS_OF.max()) + 1


def symbols(text: str) -> np.ndarray:
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    return CLASS_OF[np.minimum(codes, 128)]


class Tagger:
    """Parameters: for each direction an input table (symbol to gates), recurrent weights; then
    emissions from both hidden states, tag transitions, and start scores."""

    def __init__(self, hidden: int = 8, seed: int = 5):
        r = np.random.default_rng(seed)
        h = self.hidden = hidden
        draw = lambda *s, scale: (r.standard_normal(s) * scale).astype(_F)
        self.p = {}
        for d in "fb":
            self.p[f"x{d}"] = draw(SYMBOLS, 4 * h, scale=0.4)
            self.p[f"x{d}"][:, h : 2 * h] += 1  # forget gates begin open
            self.p[f"u{d}"] = draw(h, 4 * h, scale=0.3)
        self.p["e"] = draw(2 * h, TAGS, scale=0.3)
        self.p["eb"] = np.zeros(TAGS, _F)
        self.p["t"] = np.zeros((TAGS, TAGS), _F)
        self.p["s"] = np.zeros(TAGS, _F)

    # gates in the order input, forget, output, candidate; the first three through a sigmoid
    def _run(self, x: np.ndarray, d: str, keep: list | None = None, first: list[int] | None = None) -> np.ndarray:
        """Hidden states (time, window, hidden) of one direction; x is (time, window).

        ``first`` has the first window that reaches each step; a window's states are zero beyond its
        end, so that they do not depend on the windows beside it.
        """
        h, (steps, n) = self.hidden, x.shape
        # sigmoid(z) = 1 / (1 + exp(-z)) and tanh(z) = 2 sigmoid(2 z) - 1, so one exponential, which numpy
        # computes many at a time, does for all four gates; each gate has its own contiguous block
        scale = np.array([-1, -1, -1, -2], _F)[:, None, None]
        tables = np.ascontiguousarray(self.p[f"x{d}"].reshape(-1, 4, h).transpose(1, 0, 2)) * scale
        u = np.ascontiguousarray(self.p[f"u{d}"].reshape(h, 4, h).transpose(1, 0, 2)) * scale
        kind = tables.dtype
        out = np.zeros((steps, n, h), kind)
        hid, whole_cell = np.zeros((n, h), kind), np.zeros((n, h), kind)
        gates, drive, rest = np.empty((4, n, h), kind), np.empty((4, n, h), kind), np.empty((n, h), kind)
        with np.errstate(over="ignore"):  # an infinite exponential gives the right limit
            for t in range(steps) if d == "f" else range(steps - 1, -1, -1):
                c = first[t] if first else 0
                z, cell, tmp = gates[:, c:], whole_cell[c:], rest[c:]
                at = x[t, c:].astype(np.intp)
                for k in range(4):
                    np.take(tables[k], at, axis=0, out=drive[k, c:], mode="clip")
                    np.dot(hid[c:], u[k], out=z[k])
                z += drive[:, c:]
                np.exp(z, out=z)
                z += 1
                np.reciprocal(z, out=z)
                z[3] *= 2
                z[3] -= 1
                if keep is not None:
                    keep.append((t, z.copy(), cell.copy(), hid.copy()))
                cell *= z[1]
                np.multiply(z[0], z[3], out=tmp)
                cell += tmp
                np.multiply(cell, -2, out=tmp)
                np.exp(tmp, out=tmp)
                tmp += 1
                np.reciprocal(tmp, out=tmp)
                tmp *= 2
                tmp -= 1
                hid = out[t]
                np.multiply(z[2], tmp, out=hid[c:])
        return out

    def emissions(self, x: np.ndarray, first: list[int] | None = None) -> np.ndarray:
        """(time, window, tag)."""
        h = self.hidden
        out = self._run(x, "f", first=first) @ self.p["e"][:h]
        out += self._run(x, "b", first=first) @ self.p["e"][h:]
        out += self.p["eb"]
        return out

    def decode(self, x: np.ndarray, sizes: np.ndarray | None = None) -> np.ndarray:
        """Best tag path of each window (time, window), by Viterbi.

        ``sizes`` has the windows' lengths, ascending, where some are shorter than ``x``; what
        stands beyond a window's end has no effect on its path, and the path there means nothing.

        A path that is not all "outside" has stretches of other tags. No stretch gains more over
        staying outside than its best emissions' lead, the best transitions within it, and the best
        way in and out; the greatest such sum over all stretches of a window is a running one. Where
        it is not positive the path is known to be all outside, and the window needs no search.
        """
        sizes = np.full(x.shape[1], len(x)) if sizes is None else sizes
        first = np.searchsorted(sizes, np.arange(len(x)), side="right")
        e, t, s = self.emissions(x, first.tolist()), self.p["t"] - self.p["t"][0, 0], self.p["s"]
        within, way_in, way_out, begin = float(t[1:, 1:].max()), float(t[0, 1:].max()), float(t[1:, 0].max()), float((s[1:] - s[0]).max())
        lead = np.maximum(e[:, :, 1], e[:, :, 2])
        for k in range(3, TAGS):
            np.maximum(lead, e[:, :, k], out=lead)
        lead -= e[:, :, 0]
        lead += within
        for k in range(int(sizes[0]), len(x)):
            lead[k, : first[k]] = 0  # the sum stays as it is, so its last value is the one at the window's end
        total = np.cumsum(lead, axis=0, dtype=np.float64)
        lowest = np.minimum.accumulate(np.concatenate([np.zeros((1, x.shape[1])), total[:-1]]), axis=0)
        inner = (total - lowest).max(axis=0, initial=-np.inf) + way_in + way_out
        first, last = total.max(axis=0, initial=-np.inf) + begin + way_out, (total - lowest)[-1] + way_in
        open_ = np.maximum.reduce([inner, first, last, total[-1] + begin]) - within > -1e-3
        path = np.zeros(x.shape, np.uint8)
        if open_.any():
            path[:, open_] = self._viterbi(np.ascontiguousarray(e[:, open_]), sizes[open_])
        return path

    def _viterbi(self, e: np.ndarray, sizes: np.ndarray | None = None) -> np.ndarray:
        trans = self.p["t"]
        steps, n, _ = e.shape
        sizes = np.full(n, steps) if sizes is None else sizes
        score, back = e[0] + self.p["s"], np.empty((steps, n, TAGS), np.uint8)
        back[:] = np.arange(TAGS)  # beyond a window's end its last tag is carried on
        for t, c in enumerate(np.searchsorted(sizes, np.arange(steps), side="right").tolist()):
            if t == 0:
                continue
            best, frm = score[c:, :1] + trans[0], np.zeros((n - c, TAGS), np.uint8)
            for a in range(1, TAGS):
                one = score[c:, a : a + 1] + trans[a]
                np.copyto(frm, a, where=one > best)
                np.maximum(best, one, out=best)
            back[t, c:], score[c:] = frm, best + e[t, c:]
        path = np.empty((steps, n), np.uint8)
        path[-1] = score.argmax(axis=1)
        rows = np.arange(n)
        for t in range(steps - 1, 0, -1):
            path[t - 1] = back[t][rows, path[t]]
        return path

    def loss_and_gradients(self, x: np.ndarray, y: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean negative log-likelihood of the tags y given x, both (time, window)."""
        h, (steps, n) = self.hidden, x.shape
        kept: dict[str, list] = {"f": [], "b": []}
        hid = {d: self._run(x, d, kept[d]) for d in "fb"}
        both = np.concatenate([hid["f"], hid["b"]], axis=2)
        e = both @ self.p["e"] + self.p["eb"]
        trans, start = self.p["t"], self.p["s"]

        def lse(a, axis):
            m = a.max(axis=axis, keepdims=True)
            return np.log(np.exp(a - m).sum(axis=axis)) + m.squeeze(axis)

        alpha, beta = np.empty_like(e), np.zeros_like(e)
        alpha[0] = e[0] + start
        for t in range(1, steps):
            alpha[t] = lse(alpha[t - 1][:, :, None] + trans[None], 1) + e[t]
        for t in range(steps - 2, -1, -1):
            beta[t] = lse(trans[None] + (e[t + 1] + beta[t + 1])[:, None, :], 2)
        log_z = lse(alpha[-1], 1)
        marginal = np.exp(alpha + beta - log_z[None, :, None])
        one = np.eye(TAGS, dtype=_F)[y]
        gold = (e * one).sum(axis=(0, 2)) + start[y[0]] + trans[y[:-1], y[1:]].sum(axis=0)
        de = (marginal - one) / n
        dt = np.zeros_like(trans)
        for t in range(1, steps):
            pair = np.exp(alpha[t - 1][:, :, None] + trans[None] + (e[t] + beta[t])[:, None, :] - log_z[:, None, None])
            dt += pair.sum(axis=0)
        np.subtract.at(dt, (y[:-1].ravel(), y[1:].ravel()), 1)
        g = {"t": dt / n, "s": de[0].sum(axis=0), "eb": de.sum(axis=(0, 1)), "e": np.einsum("tnh,tnk->hk", both, de)}
        for k, d in enumerate("fb"):
            dh_out = de @ self.p["e"][k * h : (k + 1) * h].T
            dh, dc = np.zeros((n, h), _F), np.zeros((n, h), _F)
            dx, du, u = np.zeros_like(self.p[f"x{d}"]), np.zeros_like(self.p[f"u{d}"]), self.p[f"u{d}"]
            for t, gates, before, hid_before in reversed(kept[d]):
                i, f, o, c = gates
                tc = np.tanh(f * before + i * c)
                dh = dh + dh_out[t]
                dc = dc + dh * o * (1 - tc * tc)
                dz = np.concatenate([dc * c * i * (1 - i), dc * before * f * (1 - f), dh * tc * o * (1 - o), dc * i * (1 - c * c)], axis=1)
                np.add.at(dx, x[t], dz)
                du += hid_before.T @ dz
                dh, dc = dz @ u.T, dc * f
            g[f"x{d}"], g[f"u{d}"] = dx, du
        return float((log_z - gold).mean()), g

    def fit(self, x: np.ndarray, y: np.ndarray, epochs: int, batch: int = 64, rate: float = 0.02, seed: int = 3) -> list[float]:
        """Adam over windows (window, time); returns the mean loss of each epoch."""
        r, m, v, step, losses = np.random.default_rng(seed), {}, {}, 0, []
        for k in self.p:
            m[k], v[k] = np.zeros_like(self.p[k]), np.zeros_like(self.p[k])
        for epoch in range(epochs):
            order, total = r.permutation(len(x)), []
            for at in range(0, len(x), batch):
                pick = order[at : at + batch]
                loss, g = self.loss_and_gradients(np.ascontiguousarray(x[pick].T), np.ascontiguousarray(y[pick].T))
                total.append(loss)
                step += 1
                norm = np.sqrt(sum(float((a * a).sum()) for a in g.values()))
                for k, a in g.items():
                    a = a * min(1, 5 / (norm + 1e-9))
                    m[k] = 0.9 * m[k] + 0.1 * a
                    v[k] = 0.999 * v[k] + 0.001 * a * a
                    self.p[k] = (self.p[k] - rate * 0.5 ** (epoch / 3) * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)).astype(_F)
            losses.append(float(np.mean(total)))
        return losses
