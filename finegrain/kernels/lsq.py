"""Least-squares baselines, each in a dense and a fast form."""

from __future__ import annotations

import numpy as np

from finegrain.kernels import intervals
from finegrain.kernels.banded import BandedSolver
from finegrain.kernels.consistency import project, spanning
from finegrain.kernels.splitting import _report_solver


def least_norm(starts, ends, n, y, impl="fast") -> np.ndarray:
    """Shortest sequence among the least-squares solutions."""
    if impl == "dense":
        return np.linalg.pinv(intervals.dense(starts, ends, n)) @ y
    flag, _ = spanning(starts, ends)
    a, b = starts[flag], ends[flag]
    return intervals.adjoint(_report_solver(a, b)(project(starts, ends, y)[flag]), a, b, n)


def smooth(starts, ends, n, y, impl="fast") -> np.ndarray:
    """Squared misfit plus squared first differences."""
    if impl == "dense":
        stack = np.concatenate([intervals.dense(starts, ends, n), np.diff(np.eye(n), axis=0)])
        return np.linalg.pinv(stack) @ np.concatenate([y, np.zeros((n - 1, y.shape[1]))])
    half = max(int((ends - starts).max(initial=1)) - 1, 1)
    d = intervals.gram_diagonals(starts, ends, n, min(half, max(n - 1, 0)))
    if n > 1:
        d[:2] += intervals.roughness_diagonals(n)
    return BandedSolver(d).solve(intervals.adjoint(y, starts, ends, n))


def periodic(starts, ends, n, y, period: int) -> np.ndarray:
    """Squared misfit plus squared differences at one period; the shortest solution where it is not unique."""
    step = np.eye(n)[: max(n - period, 0)] - np.eye(n)[period:]
    stack = np.concatenate([intervals.dense(starts, ends, n), step])
    return np.linalg.pinv(stack) @ np.concatenate([y, np.zeros((len(step), y.shape[1]))])


def spread(starts, ends, n, y) -> np.ndarray:
    """Each tick gets the mean of y / duration over the reports that cover it, zero where none does."""
    share = intervals.adjoint(y / (ends - starts)[:, None], starts, ends, n)
    cover = intervals.adjoint(np.ones((len(starts), 1)), starts, ends, n)
    return np.where(cover > 0, share / np.maximum(cover, 1), 0.0)
