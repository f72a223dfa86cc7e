"""The distributed driver of the kernels.

Reports are packed to one row per entity, entities with one layout meet in groups of bounded
width, and each group is solved inside one task: no iteration ever shuffles.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from finegrain.functions.columns import rounded
from finegrain.kernels import dct as transform
from finegrain.kernels import lsq, splitting
from finegrain.kernels.consistency import project
from finegrain.plans.planner import STATE_ARRAYS, TASK_BYTES, TASKS_PER_PARTITION

METHODS = ("bp", "bp_nn", "bp_nns", "bp_l2", "ls_min", "ls_smooth", "ls_periodic", "uniform")
SOLVED = "entity string, method string, values array<double>, iterations int, res_reports double, res_nonneg double, res_split double, objective double, was_conflict boolean, rejected long, options map<string,double>, certificate map<string,double>"


def run_method(method: str, starts, ends, n: int, y: np.ndarray, opt: dict) -> splitting.Result:
    """One method on a batch of columns y (M, E)."""
    opt = dict(opt)
    period, normalize = int(opt.pop("period", 52)), opt.pop("normalize", False)
    impl = opt.pop("impl", "fast")
    scale = np.maximum(y.mean(axis=0) / max(float(np.mean(ends - starts)), 1e-300), 1e-300) if normalize and len(y) else np.ones(y.shape[1])
    y = y / scale
    if method in ("bp", "bp_nn", "bp_nns"):
        if method == "bp":
            keep = {k: v for k, v in opt.items() if k in ("rho", "max_iter", "tol", "init")}
            res = splitting.basic(starts, ends, n, y, impl=impl, **keep)
        else:
            keep = {k: v for k, v in opt.items() if k in ("lam", "rho", "max_iter", "tol", "init", "kind", "output")}
            if method == "bp_nn":
                keep["lam"] = 0.0
            res = splitting.constrained(starts, ends, n, y, impl=impl, **keep)
        res.x = res.x * scale
        return res
    if method in ("ls_min", "bp_l2"):
        x = lsq.least_norm(starts, ends, n, y, "dense" if impl == "direct" else impl)
    elif method == "ls_smooth":
        x = lsq.smooth(starts, ends, n, y, "dense" if impl == "direct" else impl)
    elif method == "ls_periodic":
        x = lsq.periodic(starts, ends, n, y, period)
    elif method == "uniform":
        x = lsq.spread(starts, ends, n, y)
    else:
        raise ValueError(f"unknown method {method}")
    from finegrain.kernels.intervals import forward

    gap = np.abs(forward(x, starts, ends) - y).max(axis=0, initial=0)
    zero = np.zeros(y.shape[1])
    return splitting.Result(x * scale, 0, gap, np.maximum(-x, 0).max(axis=0), zero, splitting.objective(x, transform.dct(x), 0.0))


def pack_reports(reports: DataFrame, n: int, *keys: str) -> DataFrame:
    """One row per entity (and further keys) with sorted arrays; equal layouts get equal layout_id.

    Reports without a sum cannot be used; ``rejected`` counts them, and an entity that has no
    other keeps its row, with empty arrays.
    """
    known = F.col("y").isNotNull()
    rows = F.array_sort(F.collect_list(F.when(known, F.struct("start_tick", "end_tick", "y"))))
    g = reports.groupBy("entity", *keys).agg(rows.alias("r"), F.count_if(~known).alias("rejected"))
    get = lambda f: F.transform("r", lambda x: x[f])
    g = g.select("entity", *keys, "rejected", F.lit(n).alias("n"), get("start_tick").alias("starts"), get("end_tick").alias("ends"), get("y").alias("y"))
    return g.withColumn("layout_id", F.md5(F.to_json(F.struct("n", "starts", "ends"))))


def solve_packed(packed: DataFrame, n: int, methods: list[str], certify: bool = False, keys: tuple[str, ...] = (), **opt) -> DataFrame:
    """Solved rows, one per packed row and method.  ``keys`` are further string columns that are carried along."""
    width = max(1, TASK_BYTES // (8 * STATE_ARRAYS * max(n, 1)))
    options = {k: float(v) for k, v in opt.items() if isinstance(v, (int, float)) and not isinstance(v, bool)}
    schema = ", ".join(f"{k} string" for k in keys) + (", " if keys else "") + SOLVED

    def group(g: pd.DataFrame) -> pd.DataFrame:
        s, e = np.asarray(g["starts"].iloc[0]), np.asarray(g["ends"].iloc[0])
        method, out = g["method"].iloc[0], []
        for at in np.array_split(np.arange(len(g)), max(1, round(len(g) / width))):
            part = g.iloc[at]
            y = np.stack(part["y"].to_numpy()).T.astype(float) if len(s) else np.zeros((0, len(part)))
            if not len(s):  # nothing is known: zero is the least answer of every method
                none = np.zeros(len(part))
                res = splitting.Result(np.zeros((n, len(part))), 0, none, none, none, none)
            else:
                res = run_method(method, s, e, n, y, opt)
            bad = np.zeros(len(part), dtype=bool) if not len(s) else np.abs(project(s, e, y) - y).max(axis=0) > 1e-9 * (1 + np.abs(y).max(axis=0))
            cert = {}
            if certify and len(s) and method == "bp":
                cert = splitting.basic_certificate(res, n, opt.get("rho", 1.0))
            elif certify and len(s) and method in ("bp_nn", "bp_nns"):
                cert = splitting.constrained_certificate(res, s, e, n, 0.0 if method == "bp_nn" else opt.get("lam", 1.0), opt.get("rho", 1.0))
            f = lambda a, k=len(part): np.broadcast_to(a, k).tolist()
            out.append(pd.DataFrame({
                **{k: part[k].to_numpy() for k in keys}, "entity": part["entity"].to_numpy(), "method": method, "values": list(res.x.T), "iterations": res.iterations, "res_reports": f(res.res_reports), "res_nonneg": f(res.res_nonneg),
                "res_split": f(res.res_split), "objective": f(res.objective), "was_conflict": bad, "rejected": part["rejected"].to_numpy(), "options": [options] * len(part), "certificate": [{k: float(v[i]) for k, v in cert.items()} for i in range(len(part))],
            }))
        return pd.concat(out) if out else pd.DataFrame({c.split()[0]: [] for c in schema.split(", ")})

    # Layouts that more than one group shares, at most one in ``width`` entities; AQE broadcasts them only by their measured size.
    hot = packed.groupBy("layout_id").agg(F.ceil(F.count(F.lit(1)) / width).cast("int").alias("shards")).where(F.col("shards") > 1)
    rows = packed.join(hot, "layout_id", "left").withColumn("shard", F.pmod(F.xxhash64("entity", *keys), F.coalesce("shards", F.lit(1))).cast("int")).drop("shards")
    rows = rows.withColumn("method", F.explode(F.array(*map(F.lit, methods))))
    # A group is much arithmetic over few bytes: a stated number of partitions keeps AQE from joining them into one task.
    parts = TASKS_PER_PARTITION * int(packed.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartition(parts, "layout_id", "method", "shard").groupBy("layout_id", "method", "shard").applyInPandas(group, schema)


def disaggregate(reports: DataFrame, n: int, method: str | list[str] = "bp_nns", **opt) -> DataFrame:
    """(entity, method, tick, x_hat): recover the sequence behind the reports of each entity.

    Options: rho, lam, max_iter, tol, impl ("fast" or "direct"), kind, output ("s", "r", "t"),
    period, normalize.  The defaults are 3000 iterations with rho = lam = 1 and no early stop.
    """
    methods = [method] if isinstance(method, str) else list(method)
    return solved_long(solve_packed(pack_reports(reports, n), n, methods, **opt))


def solved_long(solved: DataFrame, *keys: str) -> DataFrame:
    return solved.select("entity", *keys, "method", F.posexplode("values").alias("tick", "x_hat"))


def disaggregate_rows(reports: DataFrame, n: int, method: str = "bp_nns", **opt) -> DataFrame:
    """The same by a partition map over packed rows: one row is one entity, no second shuffle."""
    packed = pack_reports(reports, n)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = [run_method(method, np.asarray(s), np.asarray(e), n, np.asarray(y, dtype=float)[:, None], opt).x[:, 0] if len(s) else np.zeros(n) for s, e, y in zip(b["starts"], b["ends"], b["y"], strict=True)]
            yield pd.DataFrame({"entity": b["entity"], "values": out})

    got = packed.mapInPandas(run, "entity string, values array<double>")
    return got.select("entity", F.lit(method).alias("method"), F.posexplode("values").alias("tick", "x_hat"))


def segmented(reports: DataFrame, n: int, length: int, halo: int, method: str = "bp_nns", **opt) -> DataFrame:
    """An approximation for sequences beyond one node: overlapping segments, each with its own spectrum.

    A segment of ``length`` ticks is solved with ``halo`` ticks on both sides (the longest report where that
    is more), from the reports that lie inside, and only its own ticks are kept: so every report is in the
    segments that it touches.  Never the default.
    """
    halo = max(halo, reports.agg(F.max(F.col("end_tick") - F.col("start_tick"))).first()[0] or 0)
    seg = F.explode(F.sequence(F.lit(0), F.lit(-(-n // length) - 1)))
    lo, hi = F.greatest(F.col("seg") * length - halo, F.lit(0)), F.least((F.col("seg") + 1) * length + halo, F.lit(n))
    r = reports.withColumn("seg", seg).withColumn("lo", lo).where((F.col("start_tick") >= F.col("lo")) & (F.col("end_tick") <= hi))
    local = r.select(F.concat_ws("\u0001", "entity", "seg").alias("entity"), "report_id", (F.col("start_tick") - F.col("lo")).cast("int").alias("start_tick"), (F.col("end_tick") - F.col("lo")).cast("int").alias("end_tick"), "y")
    out = disaggregate(local, min(n, length + 2 * halo), method, **opt)
    part = F.split("entity", "\u0001")
    out = out.select(part[0].alias("entity"), "method", part[1].cast("int").alias("seg"), "tick", "x_hat").withColumn("tick", (F.col("tick") + lo).cast("int"))
    return out.where((F.col("tick") >= F.col("seg") * length) & (F.col("tick") < (F.col("seg") + 1) * length) & (F.col("tick") < n)).drop("seg")


def diagnostics(solved: DataFrame) -> DataFrame:
    return solved.select("entity", "method", "iterations", "res_reports", "res_nonneg", "res_split", "objective", "was_conflict", "rejected", "options")


def estimate(solved_rows: DataFrame, digits: int = 3) -> DataFrame:
    """The common form of the solver queries."""
    x: Column = rounded(F.col("x_hat"), digits)
    return solved_rows.select("entity", "tick", x.alias("x_hat"))
