"""SQL building blocks: the stand-in series, layouts, and the iterations as recursive queries."""

from __future__ import annotations

import numpy as np

from finegrain.kernels import intervals
from finegrain.kernels.dct import dictionary

S1 = "SELECT 'S1' AS entity, CAST(t.tick AS INTEGER) AS tick, CAST(coalesce(c.n, 0) AS DOUBLE) AS value FROM range(357) t(tick) LEFT JOIN (SELECT CAST(floor(date_diff('day', DATE '1995-01-02', CAST(l_shipdate AS DATE)) / 7.0) AS BIGINT) AS tick, count(*) AS n FROM lineitem GROUP BY 1) c USING (tick)"
S2 = "SELECT 'S2' AS entity, CAST(t.tick AS INTEGER) AS tick, CAST(coalesce(c.n, 0) AS DOUBLE) AS value FROM range(343) t(tick) LEFT JOIN (SELECT CAST(floor(date_diff('day', DATE '1995-01-02', CAST(o_orderdate AS DATE)) / 7.0) AS BIGINT) AS tick, count(*) AS n FROM orders GROUP BY 1) c USING (tick)"
S3 = "SELECT 'S3' AS entity, CAST(t.tick AS INTEGER) AS tick, CAST(coalesce(c.n, 0) AS DOUBLE) AS value FROM range(720) t(tick) LEFT JOIN (SELECT date_diff('hour', TIMESTAMP '2024-01-01', date_trunc('hour', ts)) AS tick, count(*) AS n FROM events GROUP BY 1) c USING (tick)"
S4 = "SELECT 'S4' AS entity, CAST(t.tick AS INTEGER) AS tick, CAST(coalesce(c.n, 0) AS DOUBLE) AS value FROM range(30) t(tick) LEFT JOIN (SELECT date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS tick, count(*) AS n FROM events GROUP BY 1) c USING (tick)"
S5 = f"SELECT 'S5' AS entity, tick, floor(value * (1 + 0.8 * cos(2 * pi() * tick / 52)) + 0.5) AS value FROM ({S1})"
TYPES = "SELECT e.entity, CAST(t.tick AS INTEGER) AS tick, CAST(coalesce(c.n, 0) AS DOUBLE) AS value FROM (SELECT DISTINCT event_type AS entity FROM events) e CROSS JOIN range(30) t(tick) LEFT JOIN (SELECT event_type AS entity, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS tick, count(*) AS n FROM events GROUP BY 1, 2) c ON c.entity = e.entity AND c.tick = t.tick"


def regular(n: int, rd: int, shift: int) -> str:
    return f"SELECT 'rd{rd}-s{shift}' AS layout_id, i AS report_id, CAST(i * {shift} AS INTEGER) AS start_tick, CAST(i * {shift} + {rd} AS INTEGER) AS end_tick FROM range({(n - rd) // shift + 1}) r(i)"


def reports(series: str, layout: str) -> str:
    return f"SELECT s.entity, l.layout_id, l.report_id, l.start_tick, l.end_tick, sum(s.value) AS y FROM ({layout}) l JOIN ({series}) s ON s.tick >= l.start_tick AND s.tick < l.end_tick GROUP BY ALL"


def grid(n: int, rds, shifts) -> str:
    values = lambda v: ", ".join(f"({x})" for x in v)
    return (f"SELECT concat('rd', rd, '-s', shift) AS layout_id, rd, shift, i AS report_id, CAST(i * shift AS INTEGER) AS start_tick, CAST(i * shift + rd AS INTEGER) AS end_tick "
            f"FROM (VALUES {values(rds)}) a(rd) CROSS JOIN (VALUES {values(shifts)}) b(shift), range(({n} - rd) // shift + 1) r(i)")


def basis(k: str, t: str, n: int) -> str:
    return f"(CASE WHEN {k} = 0 THEN sqrt(1.0 / {n}) ELSE sqrt(2.0 / {n}) END * cos(pi() * {k} * (2 * {t} + 1) / (2 * {n})))"


def spectrum(series: str, n: int) -> str:
    return f"SELECT entity, CAST(k AS INTEGER) AS k, sum(value * {basis('k', 'tick', n)}) AS coef FROM ({series}), range({n}) f(k) GROUP BY ALL"


def r(c: str, digits: int = 6) -> str:
    return f"(round({c}, {digits}) + 0.0)"


def _m(m: np.ndarray) -> str:
    return "[" + ", ".join("[" + ", ".join(f"{float(v)!r}::DOUBLE" for v in row) + "]" for row in m) + "]"


def _mv(m: str, v: str) -> str:
    return f"list_transform({m}, lambda w: list_dot_product(w, {v}))"


def _zip(a: str, b: str, sign: str = "+") -> str:
    return f"list_transform(list_zip({a}, {b}), lambda p: p[1] {sign} p[2])"


def _soft(v: str, t: float) -> str:
    return f"list_transform({v}, lambda c: sign(c) * greatest(abs(c) - {t!r}, 0))"


def packed(reports_sql: str) -> str:
    return f"SELECT entity, list(y ORDER BY start_tick, end_tick) AS y FROM ({reports_sql}) GROUP BY entity"


def linear(reports_sql: str, m: np.ndarray) -> str:
    """x = m y for each entity."""
    n = len(m)
    return f"WITH p AS ({packed(reports_sql)}), x AS (SELECT entity, {_mv(_m(m), 'y')} AS x FROM p) SELECT entity, CAST(t AS INTEGER) AS tick, {r('x[t + 1]', 3)} AS x_hat FROM x, range({n}) g(t)"


def linear_maps(starts: np.ndarray, ends: np.ndarray, n: int, period: int = 7) -> dict[str, np.ndarray]:
    """The matrices of the linear baselines, from their definitions: reports to sequence."""
    o, m = intervals.dense(starts, ends, n), len(starts)
    eye = np.eye(n)
    cover = np.maximum(o.sum(axis=0), 1)
    return {
        "ls_min": np.linalg.pinv(o), "ls_smooth": np.linalg.pinv(np.concatenate([o, np.diff(eye, axis=0)]))[:, :m],
        "ls_periodic": np.linalg.pinv(np.concatenate([o, eye[period:] - eye[:-period]]))[:, :m], "uniform": o.T / (ends - starts) / cover[:, None],
    }


def baseline_cells(series: str, n: int, rds, shifts) -> str:
    """(dataset, rd, shift, smooth, least, even): the errors of three baselines in every cell of a grid."""
    def error(x: str) -> str:
        return f"sqrt(list_sum(list_transform(list_zip({x}, v), lambda p: (p[1] - p[2]) * (p[1] - p[2]))) / {n})"

    out = []
    for rd in rds:
        for shift in shifts:
            a = np.arange(0, n - rd + 1, shift)
            maps = linear_maps(a, a + rd, n)
            x = ", ".join(f"{_mv(_m(maps[k]), 'y')} AS {name}" for k, name in (("ls_smooth", "xs"), ("ls_min", "xl"), ("uniform", "xu")))
            out.append(f"SELECT entity AS dataset, {rd} AS rd, {shift} AS shift, {error('xs')} AS smooth, {error('xl')} AS least, {error('xu')} AS even FROM (SELECT entity, v, {x} FROM ({packed(reports(series, regular(n, rd, shift)))}) JOIN (SELECT entity, list(value ORDER BY tick) AS v FROM ({series}) GROUP BY entity) USING (entity))")
    return " UNION ALL ".join(out)


def iterated(reports_sql: str, n: int, starts: np.ndarray, ends: np.ndarray, method: str, lam: float = 1.0, rho: float = 1.0, steps: int = 3000, output: str = "s") -> str:
    """The iterations of bp or of the constrained methods in a recursive query; matrices of the layout are constants."""
    o, d = intervals.dense(starts, ends, n), dictionary(n)
    zero = f"list_transform(range({n}), lambda i: 0::DOUBLE)"
    if method == "bp":
        a = o @ d.T
        pinv = np.linalg.pinv(a)
        mats = f"mm AS (SELECT {_m(np.eye(n) - pinv @ a)} AS keep, {_m(pinv)} AS pinv, {_m(d.T)} AS back)"
        new_s = _zip(_mv("keep", _zip("z", "u", "-")), "q")
        return f"""WITH RECURSIVE p AS ({packed(reports_sql)}), {mats}, q0 AS (SELECT entity, {_mv('pinv', 'y')} AS q FROM p, mm),
it AS (SELECT entity, 0 AS step, {zero} AS s, {zero} AS z, {zero} AS u, q FROM q0 UNION ALL
 SELECT entity, step, s1 AS s, z1 AS z, {_zip(_zip('u', 's1'), 'z1', '-')} AS u, q FROM (
  SELECT *, {_soft(_zip('s1', 'u'), 1 / rho)} AS z1 FROM (SELECT entity, step + 1 AS step, {new_s} AS s1, u, q FROM it, mm WHERE step < {steps}))),
x AS (SELECT entity, {_mv('back', 's')} AS x FROM it, mm WHERE step = {steps})
SELECT entity, CAST(t AS INTEGER) AS tick, {r('x[t + 1]', 3)} AS x_hat FROM x, range({n}) g(t)"""
    h = np.diff(np.eye(n), axis=0)
    inv = np.linalg.inv(o.T @ o + 2 * np.eye(n) + lam / rho * h.T @ h)
    mats = f"mm AS (SELECT {_m(inv)} AS zi, {_m(o)} AS o, {_m(o.T)} AS ot, {_m(d)} AS d, {_m(d.T)} AS dt)"
    zm = f"list_transform(range({len(starts)}), lambda i: 0::DOUBLE)"
    g = _zip(_zip(_mv("ot", _zip("y", "u1", "-")), _zip("r", "u2", "-")), _mv("dt", _zip("s", "u3", "-")))
    return f"""WITH RECURSIVE p AS ({packed(reports_sql)}), {mats},
it AS (SELECT entity, 0 AS step, {zero} AS s, {zero} AS r, {zm} AS u1, {zero} AS u2, {zero} AS u3, y FROM p UNION ALL
 SELECT entity, step, s1 AS s, r1 AS r, {_zip(_zip('u1', _mv('o', 't')), 'y', '-')} AS u1, {_zip(_zip('u2', 't'), 'r1', '-')} AS u2, {_zip(_zip('u3', 'z'), 's1', '-')} AS u3, y FROM (
  SELECT *, {_soft(_zip('z', 'u3'), 1 / rho)} AS s1, list_transform({_zip('t', 'u2')}, lambda c: greatest(c, 0)) AS r1 FROM (
   SELECT *, {_mv('d', 't')} AS z FROM (
    SELECT entity, step + 1 AS step, {_mv('zi', g)} AS t, s, r, u1, u2, u3, y, o, d FROM it, mm WHERE step < {steps})))),
x AS (SELECT entity, {_mv('dt', 's') if output == 's' else 'r'} AS x FROM it, mm WHERE step = {steps})
SELECT entity, CAST(tt AS INTEGER) AS tick, {r('x[tt + 1]', 3)} AS x_hat FROM x, range({n}) g(tt)"""
