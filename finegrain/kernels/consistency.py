"""Report systems as graphs: prefix sums are nodes, a report [a, b) of value y is the edge P[b] - P[a] = y."""

from __future__ import annotations

from functools import lru_cache

import numpy as np

from finegrain.kernels.banded import BandedSolver


def spanning(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, dict[int, int]]:
    """(forest flag per report, component root per node)."""
    up: dict[int, int] = {}

    def root(i: int) -> int:
        up.setdefault(i, i)
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    flag = np.zeros(len(starts), dtype=bool)
    for m, (a, b) in enumerate(zip(starts.tolist(), ends.tolist(), strict=True)):
        ra, rb = root(a), root(b)
        if ra != rb:
            up[max(ra, rb)] = min(ra, rb)
            flag[m] = True
    return flag, {i: root(i) for i in list(up)}


#: Boundary graphs whose nodes in tick order are linked over this distance at most are factored as a band; others take conjugate gradients.
WIDEST = 256


class Projector:
    """Least-squares potentials of one layout's boundary graph, one node of each component at zero.

    The Laplacian is never stored whole: nodes in tick order give a band, factored once, or,
    where a report spans too many nodes, products over the reports in conjugate gradients.
    """

    def __init__(self, starts: np.ndarray, ends: np.ndarray):
        flag, comp = spanning(starts, ends)
        self.consistent = bool(flag.all())
        if self.consistent:
            return
        nodes, at = np.unique(np.concatenate([starts, ends]), return_inverse=True)
        free = np.array([comp[v] != v for v in nodes.tolist()])
        place = np.where(free, np.cumsum(free) - 1, -1)  # -1: held at zero
        self.a, self.b, self.size = place[at[: len(starts)]], place[at[len(starts) :]], int(free.sum())
        both = (self.a >= 0) & (self.b >= 0)
        lo, hi = np.minimum(self.a, self.b)[both], np.maximum(self.a, self.b)[both]
        reach = int((hi - lo).max(initial=0))
        self.diagonal = self._gather(np.ones(len(starts)), np.ones(len(starts)))
        self.solver = None
        if reach <= WIDEST:
            band = np.zeros((reach + 1, self.size))
            band[0] = self.diagonal
            np.subtract.at(band, ((hi - lo)[hi > lo], lo[hi > lo]), 1.0)
            # An empty run joins a node to itself and says nothing.
            band[0] -= 2 * np.bincount(lo[hi == lo], minlength=self.size)
            self.diagonal = band[0]
            self.solver = BandedSolver(band)

    def _gather(self, at_a: np.ndarray, at_b: np.ndarray) -> np.ndarray:
        """Sums by node of values at the reports' two bounds."""
        a, b = self.a >= 0, self.b >= 0
        return np.bincount(self.a[a], weights=at_a[a], minlength=self.size) + np.bincount(self.b[b], weights=at_b[b], minlength=self.size)

    def sums(self, p: np.ndarray) -> np.ndarray:
        """Report sums of node potentials."""
        whole = np.concatenate([p, np.zeros((1, *p.shape[1:]))])
        return whole[self.b] - whole[self.a]

    def potentials(self, y: np.ndarray) -> np.ndarray:
        rhs = np.stack([self._gather(-c, c) for c in y.T], axis=1)
        if self.solver is not None:
            return self.solver.solve(rhs)
        return np.stack([self._descend(r) for r in rhs.T], axis=1)

    def _descend(self, rhs: np.ndarray) -> np.ndarray:
        """Conjugate gradients with the diagonal as preconditioner."""
        x, r = np.zeros_like(rhs), rhs.copy()
        z = r / self.diagonal
        p, rz, floor = z.copy(), float(r @ z), 1e-28 * max(float(rhs @ (rhs / self.diagonal)), 1e-300)
        for _ in range(20 * self.size + 100):
            if rz <= floor:
                break
            s = self.sums(p)
            q = self._gather(-s, s)
            step = rz / float(p @ q)
            x += step * p
            r -= step * q
            z = r / self.diagonal
            rz, old = float(r @ z), rz
            p = z + rz / old * p
        return x


@lru_cache(maxsize=4)
def _projector(starts: bytes, ends: bytes) -> Projector:
    return Projector(np.frombuffer(starts, dtype=np.int64), np.frombuffer(ends, dtype=np.int64))


def project(starts: np.ndarray, ends: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Orthogonal projection of y on the sums that some sequence can have; a layout's graph is factored once."""
    p = _projector(np.asarray(starts, dtype=np.int64).tobytes(), np.asarray(ends, dtype=np.int64).tobytes())
    if p.consistent or not p.size:
        return y.copy() if p.consistent else np.zeros_like(y, dtype=float)
    flat = np.asarray(y, dtype=float).reshape(len(y), -1)
    return p.sums(p.potentials(flat)).reshape(y.shape)


def project_dense(starts: np.ndarray, ends: np.ndarray, n: int, y: np.ndarray) -> np.ndarray:
    """The same by O O+ y; for tests."""
    t = np.arange(n)[None, :]
    o = ((starts[:, None] <= t) & (t < ends[:, None])).astype(float)
    return o @ (np.linalg.pinv(o) @ y)
