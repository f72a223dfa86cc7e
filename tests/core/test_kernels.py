"""Kernels against dense linear algebra, worked fixtures and certificates."""

import numpy as np
import pytest

from finegrain.kernels import consistency, dct, intervals, lsq, splitting, systems
from finegrain.operators.solve import run_method
from finegrain.plans import planner

X = np.array([364, 339, 333, 326, 353, 331, 302, 312, 317, 330, 340, 354, 338, 329, 317, 335, 329, 356, 323, 354, 314, 339, 334, 325, 345, 326, 341, 320, 345, 329], dtype=float)
S = np.arange(0, 24, 3)
E = S + 7
Y = intervals.forward(X[:, None], S, E)


def rmse(x):
    return float(np.sqrt(np.mean((x[:, 0] - X) ** 2)))


@pytest.mark.parametrize("n", [1, 2, 3, 5, 7, 31, 343, 357])
def test_transform(n):
    x, d = np.random.default_rng(n).normal(size=(n, 3)), dct.dictionary(n)
    assert np.allclose(d @ d.T, np.eye(n), atol=1e-12)
    assert np.allclose(dct.dct(x), d @ x, atol=1e-12) and np.allclose(dct.idct(x), d.T @ x, atol=1e-12)
    flat = dct.dct(np.ones(n))
    assert flat[0] == pytest.approx(np.sqrt(n)) and np.allclose(flat[1:], 0, atol=1e-12)


def test_roughness_is_diagonal_in_frequency():
    n = 57
    h, d = np.diff(np.eye(n), axis=0), dct.dictionary(n)
    assert np.allclose(d @ h.T @ h @ d.T, np.diag(4 * np.sin(np.pi * np.arange(n) / (2 * n)) ** 2), atol=1e-12)


def test_intervals_against_dense():
    rng = np.random.default_rng(1)
    s = rng.integers(0, 30, 12)
    e = s + rng.integers(1, 10, 12)
    o, x, y = intervals.dense(s, e, 40), rng.normal(size=(40, 2)), rng.normal(size=(12, 2))
    assert np.allclose(intervals.forward(x, s, e), o @ x) and np.allclose(intervals.adjoint(y, s, e, 40), o.T @ y)
    assert np.allclose(intervals.overlaps(s, e), o @ o.T)
    band, gram = intervals.gram_diagonals(s, e, 40, 9), o.T @ o
    for d in range(10):
        assert np.allclose(band[d, : 40 - d], np.diagonal(gram, d))


@pytest.mark.parametrize("n,half", [(10, 3), (700, 1), (900, 7), (1500, 20), (5000, 3), (3001, 41)])
@pytest.mark.parametrize("rough", [0.0, 1.0])
def test_systems_agree(n, half, rough):
    s = np.arange(0, n - half - 1, 2)
    e, p = s + half + 1, np.random.default_rng(n).normal(size=(n, 2))
    free = systems.GradientSystem(s, e, n, 2.0, rough)
    x = systems.build(s, e, n, 2.0, rough, "band").solve(p)
    assert np.allclose(free.times(x), p, atol=1e-9) and np.allclose(free.solve(p), x, atol=1e-8)
    if n < 2000:
        assert np.allclose(systems.build(s, e, n, 2.0, rough, "core").solve(p), x, atol=1e-8)


def test_known_errors():
    want = {"bp": 11.8203, "bp_nn": 11.8203, "bp_nns": 12.1163, "ls_smooth": 12.0465, "ls_min": 114.3854}
    for m, v in want.items():
        assert rmse(run_method(m, S, E, 30, Y, {}).x) == pytest.approx(v, abs=1e-3)
        assert np.allclose(run_method(m, S, E, 30, Y, {}).x, run_method(m, S, E, 30, Y, {"impl": "direct"}).x, atol=1e-8)
    assert run_method("bp_nns", S, E, 30, Y, {}).x[:3, 0] == pytest.approx([351.832, 348.761, 342.942], abs=1e-3)


def test_options():
    base = run_method("bp_nn", S, E, 30, Y, {}).x
    assert np.allclose(splitting.constrained(S, E, 30, Y, lam=0.0).x, base)
    assert np.allclose(run_method("bp_nn", S, E, 30, Y, {"rho": 2.0}).x, base, atol=1e-5)
    a = run_method("bp_nns", S, E, 30, Y, {"normalize": True}).x
    assert np.allclose(run_method("bp_nns", S, E, 30, 100 * Y, {"normalize": True}).x, 100 * a, rtol=1e-6)
    r = run_method("bp_nns", S, E, 30, Y, {"output": "r"})
    assert r.x.min() >= 0 and r.iterations == 3000
    stop = run_method("bp_nns", S, E, 30, Y, {"tol": 1e-6})
    assert stop.iterations < 3000 and stop.res_split.max() <= 1e-6 * (1 + Y.max())
    warm = splitting.constrained(S, E, 30, Y, init={k: v for k, v in r.state.items() if k in ("s", "r", "t", "u1", "u2", "u3")}, max_iter=5)
    assert np.allclose(warm.x, run_method("bp_nns", S, E, 30, Y, {}).x, atol=1e-6)


def test_certificates():
    c = splitting.basic_certificate(splitting.basic(S, E, 30, Y), 30)
    assert c["dual_bound"][0] <= 1 + 1e-9 and c["gap"][0] < 1e-7
    for lam in (0.0, 1.0):
        c = splitting.constrained_certificate(splitting.constrained(S, E, 30, Y, lam=lam), S, E, 30, lam)
        assert c.pop("dual_bound")[0] <= 1 + 1e-9 and all(v[0] < 1e-6 for v in c.values())


def test_least_squares_properties():
    x = lsq.least_norm(S, E, 30, Y)
    assert np.allclose(intervals.forward(x, S, E), Y)
    for m in ("bp", "bp_nns", "ls_smooth"):
        assert np.linalg.norm(x) <= np.linalg.norm(run_method(m, S, E, 30, Y, {}).x) + 1e-9
    assert splitting.basic(S, E, 30, Y).objective[0] <= np.abs(dct.dct(X)).sum()


def test_special_cases():
    one = np.arange(30)
    for m in ("bp", "ls_min"):
        assert np.allclose(run_method(m, one, one + 1, 30, X[:, None], {}).x[:, 0], X)
    gaps = np.arange(0, 29, 7)
    x = run_method("ls_min", gaps, gaps + 2, 30, intervals.forward(X[:, None], gaps, gaps + 2), {}).x
    assert np.allclose(x[2:7], 0)
    for m in ("bp", "bp_nn", "bp_nns", "ls_min", "ls_smooth", "uniform"):
        assert run_method(m, np.array([0]), np.array([1]), 1, np.array([[5.0]]), {"max_iter": 500}).x[0, 0] == pytest.approx(5, abs=1e-2 if m.startswith("bp_n") else 1e-6)
        assert np.allclose(run_method(m, S, E, 30, 0 * Y, {"max_iter": 50}).x, 0)
    signed = np.sin(np.arange(64.0))[:, None]
    a = np.arange(0, 61, 2)
    assert np.allclose(intervals.forward(run_method("bp", a, a + 4, 64, intervals.forward(signed, a, a + 4), {}).x, a, a + 4), intervals.forward(signed, a, a + 4), atol=1e-9)


def test_consistency_against_dense():
    rng = np.random.default_rng(6)
    for _ in range(60):
        n = int(rng.integers(3, 20))
        s = rng.integers(0, n - 1, int(rng.integers(1, 14)))
        e = np.array([int(rng.integers(a + 1, n + 1)) for a in s])
        y = rng.normal(size=(len(s), 1))
        flag, comp = consistency.spanning(s, e)
        rank = np.linalg.matrix_rank(intervals.dense(s, e, n))
        assert flag.sum() == rank == len(comp) - len(set(comp.values()))
        assert np.allclose(consistency.project(s, e, y), consistency.project_dense(s, e, n, y), atol=1e-9)
        assert np.allclose(lsq.least_norm(s, e, n, y), lsq.least_norm(s, e, n, y, "dense"), atol=1e-8)
    got = consistency.project(np.array([0, 7, 0]), np.array([7, 14, 14]), np.array([[100.0], [200.0], [330.0]]))
    assert got[:, 0] == pytest.approx([110, 210, 320])


def test_conflicting_reports_solve():
    s, e = np.append(S, 0), np.append(E, 7)
    y = np.append(Y, Y[:1] + 70, axis=0)
    x = run_method("bp", s, e, 30, y, {}).x
    assert intervals.forward(x, s, e)[[0, -1], 0] == pytest.approx([Y[0, 0] + 35] * 2)


def test_plan_and_compaction():
    assert planner.plan_layout(S, E, 30).system == "band"
    big = np.arange(0, 199_000, 50_000)
    assert planner.plan_layout(big, big + 1000, 200_000).system == "core"
    assert planner.plan_layout(np.arange(0, 2_000_000 - 52), np.arange(52, 2_000_000), 2_000_000).system == "gradient"
    t = np.arange(200)
    x = 10 + np.cos(2 * np.pi * t / 50)
    assert np.abs(dct.compact(x, 0.1) - x).max() < 0.05


def test_methods_order_on_a_periodic_series():
    """The final method beats both least-squares baselines when reports overlap."""
    t = np.arange(200)
    x = np.round(100 * (1 + 0.8 * np.cos(2 * np.pi * t / 50)))[:, None]
    wins = 0
    for rd, shift in ((12, 1), (22, 7), (22, 13), (32, 13)):
        s = np.arange(0, 200 - rd + 1, shift)
        y = intervals.forward(x, s, s + rd)
        err = {m: np.sqrt(np.mean((run_method(m, s, s + rd, 200, y, {"max_iter": 1500}).x - x) ** 2)) for m in ("bp_nns", "ls_smooth", "ls_min")}
        wins += err["bp_nns"] <= err["ls_smooth"] and err["bp_nns"] <= err["ls_min"]
    assert wins >= 3


def test_projection_in_bands_and_by_gradients_equals_dense(monkeypatch):
    from finegrain.kernels import consistency

    rng = np.random.default_rng(12)
    for widest in (256, 0):
        monkeypatch.setattr(consistency, "WIDEST", widest)
        consistency._projector.cache_clear()
        for _ in range(6):
            s = rng.integers(0, 40, 30)
            e = s + rng.integers(1, 15, 30)
            y = rng.normal(size=(30, 2))
            assert np.allclose(consistency.project(s, e, y), consistency.project_dense(s, e, 60, y), atol=1e-8)
    consistency._projector.cache_clear()


def test_long_conflicting_layout_stays_sparse():
    """Weeks, months of them, years and contradicting copies over 100,000 ticks: seconds and little memory."""
    import time
    import tracemalloc

    from finegrain.kernels import consistency

    n = 100_000
    runs = [(a, a + w) for w in (6, 24, 312) for a in range(0, n - w + 1, w)] + [(a, a + 6) for a in range(0, n - 6, 600)]
    s, e = np.array(runs).T
    x = np.random.default_rng(1).poisson(9, n).astype(float)[:, None]
    from finegrain.kernels import intervals

    y = intervals.forward(x, s, e)
    bad = y + np.where(np.arange(len(s)) >= len(s) - 100, 12.0, 0.0)[:, None]
    tracemalloc.start()
    t = time.perf_counter()
    got = consistency.project(s, e, bad)
    assert time.perf_counter() - t < 20 and tracemalloc.get_traced_memory()[1] < 300e6
    tracemalloc.stop()
    assert np.allclose(consistency.project(s, e, got), got, atol=1e-6) and np.abs(got - bad).max() > 1
    assert np.allclose(consistency.project(s, e, y), y, atol=1e-6)
