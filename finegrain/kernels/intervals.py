"""Report sums without a matrix: a report is the half-open run of ticks [start, end)."""

from __future__ import annotations

import numpy as np


def forward(x: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """O x: differences of prefix sums."""
    p = np.zeros((len(x) + 1, *x.shape[1:]))
    np.cumsum(x, axis=0, out=p[1:])
    return p[ends] - p[starts]


def adjoint(y: np.ndarray, starts: np.ndarray, ends: np.ndarray, n: int) -> np.ndarray:
    """O' y: running sum of a difference array."""
    d = np.zeros((n + 1, *y.shape[1:]))
    np.add.at(d, starts, y)
    np.subtract.at(d, ends, y)
    return np.cumsum(d, axis=0)[:n]


def dense(starts: np.ndarray, ends: np.ndarray, n: int) -> np.ndarray:
    t = np.arange(n)[None, :]
    return ((starts[:, None] <= t) & (t < ends[:, None])).astype(float)


def overlaps(starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """O O': lengths of overlap of all report pairs."""
    return np.maximum(np.minimum(ends[:, None], ends[None, :]) - np.maximum(starts[:, None], starts[None, :]), 0).astype(float)


def gram_diagonals(starts: np.ndarray, ends: np.ndarray, n: int, half: int) -> np.ndarray:
    """(half + 1, n): number of reports that cover both i and i + d, by difference arrays."""
    out = np.zeros((half + 1, n))
    for d in range(half + 1):
        use = ends - starts > d
        delta = np.zeros(n + 1)
        np.add.at(delta, starts[use], 1)
        np.subtract.at(delta, ends[use] - d, 1)
        out[d] = np.cumsum(delta)[:n]
    return out


def roughness_diagonals(n: int) -> np.ndarray:
    """(2, n): diagonals 0 and 1 of H'H for first differences."""
    out = np.zeros((2, n))
    if n > 1:
        out[0] = 2.0
        out[0, [0, -1]] = 1.0
        out[1, : n - 1] = -1.0
    return out
