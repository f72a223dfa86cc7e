"""The three sparse-spectrum methods as two-block splitting, direct (dense) and fast, batched over columns."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from finegrain.kernels import intervals, systems
from finegrain.kernels.banded import BandedSolver
from finegrain.kernels.consistency import project, spanning
from finegrain.kernels.dct import dct, dictionary, idct

ITERATIONS = 3000


@dataclass
class Result:
    x: np.ndarray
    iterations: int
    res_reports: np.ndarray
    res_nonneg: np.ndarray
    res_split: np.ndarray
    objective: np.ndarray
    state: dict = field(default_factory=dict)


def soft(v: np.ndarray, t: float) -> np.ndarray:
    return np.sign(v) * np.maximum(np.abs(v) - t, 0.0)


def iterate(step, state: dict, most: int, tol: float | None, gap, scale: np.ndarray) -> tuple[dict, int]:
    """Run ``step`` a fixed number of times, or until ``gap(state)`` is small in every column."""
    for k in range(1, most + 1):
        state = step(state)
        if tol is not None and np.all(gap(state) <= tol * scale):
            return state, k
    return state, most


def objective(x: np.ndarray, s: np.ndarray, lam: float) -> np.ndarray:
    return np.abs(s).sum(axis=0) + 0.5 * lam * (np.diff(x, axis=0) ** 2).sum(axis=0)


def basic(starts, ends, n, y, rho=1.0, max_iter=ITERATIONS, tol=None, impl="fast", init=None, kind=None) -> Result:
    """L1-least spectrum among all that repeat the reports exactly."""
    flag, _ = spanning(starts, ends)
    full = y
    y = project(starts, ends, y)[flag]
    a, b = starts[flag], ends[flag]
    if impl == "direct":
        op = intervals.dense(a, b, n) @ dictionary(n).T
        inv = np.linalg.inv(op @ op.T)
        onto = lambda v: v + op.T @ (inv @ (y - op @ v))
    else:
        gram = _report_solver(a, b)

        def onto(v):
            return v + dct(intervals.adjoint(gram(y - intervals.forward(idct(v), a, b)), a, b, n))

    zero = np.zeros((n, y.shape[1]))
    state = init or {"s": zero, "z": zero, "u": zero}

    def step(st):
        s = onto(st["z"] - st["u"])
        z = soft(s + st["u"], 1 / rho)
        return {"s": s, "z": z, "u": st["u"] + s - z}

    gap = lambda st: np.abs(st["s"] - st["z"]).max(axis=0)
    state, k = iterate(step, state, max_iter, tol, gap, 1 + np.abs(y).max(axis=0, initial=0))
    x = idct(state["s"])
    return Result(x, k, np.abs(intervals.forward(x, starts, ends) - project(starts, ends, full)).max(axis=0, initial=0), np.maximum(-x, 0).max(axis=0), gap(state), objective(x, state["s"], 0.0), state | {"a": a, "b": b, "y": y})


def _report_solver(a: np.ndarray, b: np.ndarray):
    """Solver for overlap lengths of full row rank: dense while small, else banded (reports sorted by start)."""
    if len(a) <= 1500:
        inv = np.linalg.inv(intervals.overlaps(a, b)) if len(a) else np.zeros((0, 0))
        return lambda r: inv @ r
    reach = np.maximum.accumulate(b)
    half = int(max(np.arange(len(a)) - np.searchsorted(reach, a, side="right")))
    d = np.zeros((half + 1, len(a)))
    for k in range(half + 1):
        i = np.arange(len(a) - k)
        d[k, : len(i)] = np.maximum(np.minimum(b[i], b[i + k]) - np.maximum(a[i], a[i + k]), 0)
    return BandedSolver(d).solve


def constrained(starts, ends, n, y, lam=1.0, rho=1.0, max_iter=ITERATIONS, tol=None, impl="fast", init=None, kind=None, output="s") -> Result:
    """Adds x >= 0 and, for lam > 0, half the squared first differences; lam = 0 is the non-negative method."""
    y = project(starts, ends, y)
    m, e = y.shape
    zero, none = np.zeros((n, e)), np.zeros((m, e))
    state = init or {"s": zero, "r": zero, "t": zero, "u1": none, "u2": zero, "u3": zero}
    weight = lam / rho
    if impl == "direct":
        d, o = dictionary(n), intervals.dense(starts, ends, n)
        rough = np.sqrt(weight) * np.diff(np.eye(n), axis=0) @ d.T
        stack = np.concatenate([o @ d.T, d.T, np.eye(n)] + ([rough] if lam else []))
        inv = np.linalg.pinv(stack)
        tail = np.zeros((n - 1, e)) if lam else np.zeros((0, e))

        def first(st):
            z = inv @ np.concatenate([y - st["u1"], st["r"] - st["u2"], st["s"] - st["u3"], tail])
            return d.T @ z, z
    else:
        system = systems.build(starts, ends, n, 2.0, weight, kind)

        def first(st):
            p = intervals.adjoint(y - st["u1"], starts, ends, n) + (st["r"] - st["u2"]) + idct(st["s"] - st["u3"])
            t = system.solve(p, st["t"])
            return t, dct(t)

    def step(st):
        t, z = first(st)
        s, r = soft(z + st["u3"], 1 / rho), np.maximum(t + st["u2"], 0.0)
        return {"t": t, "s": s, "r": r, "z": z, "u1": st["u1"] + intervals.forward(t, starts, ends) - y, "u2": st["u2"] + t - r, "u3": st["u3"] + z - s}

    def gaps(st):
        return np.abs(intervals.forward(st["t"], starts, ends) - y).max(axis=0, initial=0), np.abs(st["t"] - st["r"]).max(axis=0), np.abs(st["z"] - st["s"]).max(axis=0)

    state, k = iterate(step, state, max_iter, tol, lambda st: np.max(gaps(st), axis=0), 1 + np.abs(y).max(axis=0, initial=0))
    x = {"s": idct(state["s"]), "r": state["r"], "t": state["t"]}[output]
    g = gaps(state)
    return Result(x, k, *g, objective(x, dct(x), lam), state | {"y": y})


def basic_certificate(res: Result, n: int, rho: float = 1.0) -> dict[str, np.ndarray]:
    """Weak duality for the basic method: dual feasibility (at most 1) and the gap to the spectrum's L1 norm."""
    st = res.state
    nu = rho * _report_solver(st["a"], st["b"])(intervals.forward(idct(st["u"]), st["a"], st["b"]))
    bound = np.abs(dct(intervals.adjoint(nu, st["a"], st["b"], n))).max(axis=0)
    return {"dual_bound": bound, "gap": np.abs((st["y"] * nu).sum(axis=0) - np.abs(st["s"]).sum(axis=0))}


def constrained_certificate(res: Result, starts, ends, n: int, lam: float = 1.0, rho: float = 1.0) -> dict[str, np.ndarray]:
    """The six optimality quantities of the constrained methods; all are zero (the second: at most one) at the optimum."""
    st = res.state
    h = np.zeros_like(st["t"])
    if n > 1:
        d = np.diff(st["t"], axis=0)
        h[:-1] -= d
        h[1:] += d
    force = lam * h + rho * (intervals.adjoint(st["u1"], starts, ends, n) + st["u2"] + idct(st["u3"]))
    return {
        "feasible": res.res_reports, "dual_bound": np.abs(rho * st["u3"]).max(axis=0), "l1_gap": np.abs((rho * st["u3"] * st["s"]).sum(axis=0) - np.abs(st["s"]).sum(axis=0)),
        "sign": np.maximum(st["u2"], 0).max(axis=0), "complementary": np.abs(st["u2"] * st["r"]).max(axis=0), "force": np.abs(force).max(axis=0),
    }
