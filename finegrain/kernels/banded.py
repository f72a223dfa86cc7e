"""Solver for banded symmetric positive definite systems with many right-hand sides.

The matrix is cut into a block-tridiagonal one.  Groups of interior blocks are inverted as
one batch; what couples them, one separator block a group, is again block-tridiagonal
and handled the same way until it is small.  All loops over blocks are batched products.
"""

from __future__ import annotations

import numpy as np

SMALL = 640
GROUP = 6


class BandedSolver:
    def __init__(self, diagonals: np.ndarray):
        """diagonals[d, i] is the entry (i, i + d); rows past the end are ignored."""
        half, n = diagonals.shape[0] - 1, diagonals.shape[1]
        self.n, self.block = n, max(half, 1)
        if n <= SMALL:
            self.top = _Dense(_full(diagonals))
            self.pad = 0
            return
        self.block = max(half, 8)
        self.pad = -n % self.block
        size = n + self.pad
        wide = np.zeros((self.block + 1, size))
        wide[: half + 1, :n] = diagonals
        wide[0, n:] = 1.0
        b, nb = self.block, size // self.block
        diag, low = np.zeros((nb, b, b)), np.zeros((nb - 1, b, b))
        i = np.arange(size)
        for d in range(half + 1):
            ok = i + d < size
            a = i[ok]
            v = np.where(a + d < n, wide[d, a], 0.0) if d else wide[0, a]
            same = a // b == (a + d) // b
            x, y = a[same], a[same] + d
            diag[x // b, x % b, y % b] = v[same]
            diag[x // b, y % b, x % b] = v[same]
            x, y = a[~same], a[~same] + d
            low[x // b, y % b, x % b] = v[~same]
        self.top = _Level(diag, low) if nb > GROUP + 1 else _Dense(_full(wide))

    def solve(self, r: np.ndarray) -> np.ndarray:
        flat = r.reshape(len(r), -1)
        if self.pad:
            flat = np.concatenate([flat, np.zeros((self.pad, flat.shape[1]))])
        return self.top.solve(flat)[: self.n].reshape(r.shape)


def _full(diagonals: np.ndarray) -> np.ndarray:
    n = diagonals.shape[1]
    m = np.diag(diagonals[0])
    for d in range(1, min(diagonals.shape[0], n)):
        i = np.arange(n - d)
        m[i, i + d] = m[i + d, i] = diagonals[d, : n - d]
    return m


class _Dense:
    def __init__(self, matrix: np.ndarray):
        self.inverse = np.linalg.inv(matrix)
        self.inverse = 0.5 * (self.inverse + self.inverse.T)

    def solve(self, r: np.ndarray) -> np.ndarray:
        return self.inverse @ r


class _Level:
    """Groups of GROUP interior blocks, each followed by a separator block."""

    def __init__(self, diag: np.ndarray, low: np.ndarray):
        nb, b, _ = diag.shape
        self.b, self.nb = b, nb
        short = -(nb + 1) % (GROUP + 1)
        if short:  # identity blocks fill the last group
            diag = np.concatenate([diag, np.broadcast_to(np.eye(b), (short, b, b))])
            low = np.concatenate([low, np.zeros((short, b, b))])
        self.p = (nb + short + 1) // (GROUP + 1)
        first = np.arange(self.p) * (GROUP + 1)
        c = GROUP * b
        inner = np.zeros((self.p, c, c))
        for k in range(GROUP):
            s = slice(k * b, (k + 1) * b)
            inner[:, s, s] = diag[first + k]
            if k:
                before = slice((k - 1) * b, k * b)
                inner[:, s, before] = low[first + k - 1]
                inner[:, before, s] = low[first + k - 1].transpose(0, 2, 1)
        self.inverse = np.linalg.inv(inner)
        left, right = np.zeros((self.p, c, b)), np.zeros((self.p, c, b))
        left[1:, :b] = low[first[1:] - 1]
        right[:-1, c - b :] = low[first[:-1] + GROUP - 1].transpose(0, 2, 1)
        self.left, self.right = left, right
        self.wl, self.wr = self.inverse @ left, self.inverse @ right
        sep = first[:-1] + GROUP
        d = diag[sep] - right[:-1].transpose(0, 2, 1) @ self.wr[:-1] - left[1:].transpose(0, 2, 1) @ self.wl[1:]
        e = -(right[1:-1].transpose(0, 2, 1) @ self.wl[1:-1])
        self.next = _Level(d, e) if len(d) > GROUP + 1 and len(d) * b > SMALL else _Dense(_blocks(d, e))
        self.short = short

    def solve(self, r: np.ndarray) -> np.ndarray:
        b, e = self.b, r.shape[1]
        pad = (self.short + 1) * b
        g = np.concatenate([r, np.zeros((pad, e))]).reshape(self.p, (GROUP + 1) * b, e)
        inner, sep = g[:, : GROUP * b], g[:-1, GROUP * b :]
        y = self.inverse @ inner
        s = sep - self.right[:-1].transpose(0, 2, 1) @ y[:-1] - self.left[1:].transpose(0, 2, 1) @ y[1:]
        x = self.next.solve(s.reshape(-1, e)).reshape(-1, b, e)
        y[:-1] -= self.wr[:-1] @ x
        y[1:] -= self.wl[1:] @ x
        out = np.empty_like(g)
        out[:, : GROUP * b], out[:-1, GROUP * b :] = y, x
        return out.reshape(-1, e)[: self.nb * b]


def _blocks(d: np.ndarray, e: np.ndarray) -> np.ndarray:
    n, b, _ = d.shape
    m = np.zeros((n * b, n * b))
    for i in range(n):
        s = slice(i * b, (i + 1) * b)
        m[s, s] = d[i]
        if i:
            before = slice((i - 1) * b, i * b)
            m[s, before], m[before, s] = e[i - 1], e[i - 1].T
    return m
