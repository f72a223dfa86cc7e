"""The iterations in built-in higher-order functions only, for short sequences and no Python worker."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from finegrain.functions import columns as C
from finegrain.kernels import intervals
from finegrain.kernels.dct import dictionary
from finegrain.operators.solve import pack_reports


def matrix(m: np.ndarray) -> Column:
    rows = ",".join("array(" + ",".join(f"{v!r}D" for v in r) + ")" for r in m.tolist())
    return F.expr(f"array({rows})")


def _times(m: Column, v: Column) -> Column:
    return F.transform(m, lambda r: C.dot(r, v))


def _add(a: Column, b: Column, sign: float = 1.0) -> Column:
    return F.zip_with(a, b, lambda x, y: x + sign * y)


def _soft(a: Column, t: float) -> Column:
    return F.transform(a, lambda x: C.soft_threshold(x, t))


def _loop(steps: int, start: Column, step, finish) -> Column:
    return F.aggregate(F.sequence(F.lit(1), F.lit(steps)), start, lambda st, _: step(st), finish)


def _zeros(n: int) -> Column:
    return F.array_repeat(F.lit(0.0), n)


def bp_sql(reports: DataFrame, n: int, starts: list[int], ends: list[int], rho: float = 1.0, steps: int = 3000) -> DataFrame:
    """Basic method for entities that share the layout (starts, ends) of full row rank."""
    a = intervals.dense(np.array(starts), np.array(ends), n) @ dictionary(n).T
    pinv = np.linalg.pinv(a)
    p = pack_reports(reports, n).withColumns({"keep": matrix(np.eye(n) - pinv @ a), "back": matrix(dictionary(n).T), "q": _times(matrix(pinv), F.col("y"))})
    state = F.struct(_zeros(n).alias("s"), _zeros(n).alias("z"), _zeros(n).alias("u"))

    def step(st: Column) -> Column:
        s = _add(_times(F.col("keep"), _add(st["z"], st["u"], -1.0)), F.col("q"))
        # Each name is bound by a nested aggregate over one element, so nothing is computed twice.
        return _bind(s, lambda s: _bind(_soft(_add(s, st["u"]), 1 / rho), lambda z: F.struct(s.alias("s"), z.alias("z"), _add(_add(st["u"], s), z, -1.0).alias("u"))))

    x = _loop(steps, state, step, lambda st: _times(F.col("back"), st["s"]))
    return p.select("entity", F.posexplode(x).alias("tick", "x_hat"))


def bp_nns_sql(reports: DataFrame, n: int, starts: list[int], ends: list[int], lam: float = 1.0, rho: float = 1.0, steps: int = 3000) -> DataFrame:
    """Final method (lam = 0: non-negative method) for entities that share one layout."""
    o, d = intervals.dense(np.array(starts), np.array(ends), n), dictionary(n)
    h = np.diff(np.eye(n), axis=0)
    inv = np.linalg.inv(o.T @ o + 2 * np.eye(n) + lam / rho * h.T @ h)
    p = pack_reports(reports, n).withColumns({"o": matrix(o), "ot": matrix(o.T), "d": matrix(d), "dt": matrix(d.T), "inv": matrix(inv)})
    m = len(starts)
    state = F.struct(*[_zeros(m if k == "u1" else n).alias(k) for k in ("s", "r", "u1", "u2", "u3")])

    def step(st: Column) -> Column:
        g = _add(_times(F.col("dt"), _add(st["s"], st["u3"], -1.0)), _add(_times(F.col("ot"), _add(F.col("y"), st["u1"], -1.0)), _add(st["r"], st["u2"], -1.0)))

        def rest(t: Column) -> Column:
            def last(z: Column) -> Column:
                s, r = _soft(_add(z, st["u3"]), 1 / rho), F.transform(_add(t, st["u2"]), C.nonneg)
                u1 = _add(st["u1"], _add(_times(F.col("o"), t), F.col("y"), -1.0))
                return _bind(s, lambda s: _bind(r, lambda r: F.struct(s.alias("s"), r.alias("r"), u1.alias("u1"), _add(_add(st["u2"], t), r, -1.0).alias("u2"), _add(_add(st["u3"], z), s, -1.0).alias("u3"))))

            return _bind(_times(F.col("d"), t), last)

        return _bind(_times(F.col("inv"), g), rest)

    x = _loop(steps, state, step, lambda st: _times(F.col("dt"), st["s"]))
    return p.select("entity", F.posexplode(x).alias("tick", "x_hat"))


def _bind(value: Column, body) -> Column:
    """let value in body."""
    return F.element_at(F.transform(F.array(value), body), 1)
