"""Ways to solve the time-domain system  (O'O + a I + w H'H) t = p  and which one to take."""

from __future__ import annotations

import numpy as np

from finegrain.kernels import intervals
from finegrain.kernels.banded import SMALL, BandedSolver
from finegrain.kernels.dct import dct, idct

#: Largest inner core that is inverted densely.
CORE = 4096


class BandSystem:
    def __init__(self, starts, ends, n: int, shift: float, rough: float):
        half = max(int((ends - starts).max(initial=1)) - 1, 1)
        d = intervals.gram_diagonals(starts, ends, n, min(half, max(n - 1, 0)))
        d[0] += shift
        if rough and n > 1:
            d[:2] += rough * intervals.roughness_diagonals(n)
        self.solver = BandedSolver(d)

    def solve(self, p, guess=None):
        return self.solver.solve(p)


class CoreSystem:
    """Few reports: the rest of the matrix is diagonal in the cosine domain, a core of M x M corrects it."""

    def __init__(self, starts, ends, n: int, shift: float, rough: float):
        self.starts, self.ends, self.n = starts, ends, n
        self.diag = shift + rough * 4 * np.sin(np.pi * np.arange(n) / (2 * n)) ** 2
        ot = intervals.dense(starts, ends, n).T
        self.back = self._plain(ot)
        self.core = np.linalg.inv(np.eye(len(starts)) + intervals.forward(self.back, starts, ends))

    def _plain(self, p):
        return idct(dct(p) / self.diag.reshape(-1, *[1] * (p.ndim - 1)))

    def solve(self, p, guess=None):
        q = self._plain(p)
        return q - self.back @ (self.core @ intervals.forward(q, self.starts, self.ends))


class GradientSystem:
    """Matrix-free conjugate gradients; the eigenvalues lie in a narrow known range."""

    def __init__(self, starts, ends, n: int, shift: float, rough: float, tol: float = 1e-13, most: int = 500):
        self.args, self.tol, self.most = (starts, ends, n, shift, rough), tol, most

    def times(self, x):
        starts, ends, n, shift, rough = self.args
        out = intervals.adjoint(intervals.forward(x, starts, ends), starts, ends, n) + shift * x
        if rough and n > 1:
            h = rough * np.diff(x, axis=0)
            out[:-1] -= h
            out[1:] += h
        return out

    def solve(self, p, guess=None):
        x = np.zeros_like(p) if guess is None else guess.copy()
        r = p - self.times(x)
        d, rr = r.copy(), (r * r).sum(axis=0)
        goal = self.tol**2 * np.maximum((p * p).sum(axis=0), 1e-300)
        for _ in range(self.most):
            if np.all(rr <= goal):
                break
            q = self.times(d)
            step = np.where(rr > goal, rr / np.maximum((d * q).sum(axis=0), 1e-300), 0.0)
            x, r = x + step * d, r - step * q
            new = (r * r).sum(axis=0)
            d = r + np.where(rr > 0, new / np.maximum(rr, 1e-300), 0.0) * d
            rr = new
        return x


def choose(starts: np.ndarray, ends: np.ndarray, n: int) -> str:
    """band, core or gradient: by the cost of one solve and the size of what is kept."""
    half = max(int((ends - starts).max(initial=1)) - 1, 1)
    m = len(starts)
    if n <= SMALL:
        return "band"
    band_cost, core_cost = 8 * n * max(half, 8), 2 * m * n + m * m + 10 * n * np.log2(n)
    if m <= CORE and core_cost < band_cost and m * n <= 1.5e8:
        return "core"
    return "band" if 16 * n * max(half, 8) <= 6e8 else "gradient"


def build(starts, ends, n: int, shift: float, rough: float, kind: str | None = None):
    kind = kind or choose(starts, ends, n)
    return {"band": BandSystem, "core": CoreSystem, "gradient": GradientSystem}[kind](starts, ends, n, shift, rough)
