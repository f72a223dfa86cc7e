"""The experiment workloads: one distributed solve over all cells, no driver loop over them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from finegrain.functions import columns as C
from finegrain.functions.vector import pack
from finegrain.operators import layouts as L
from finegrain.operators import metrics as M
from finegrain.operators import spectrum as S
from finegrain.operators.consistency import reconcile
from finegrain.operators.solve import disaggregate, pack_reports, solve_packed, solved_long


def cells(series: DataFrame, n: int, grid=L.G15, methods=("bp_nns", "ls_smooth", "ls_min"), **opt) -> DataFrame:
    """(dataset, rd, shift, m, method, rmse) for every cell of the grid."""
    layout = L.layout_grid(series.sparkSession, n, *grid)
    return _solve_cells(series, layout, n, list(methods), **opt).select("dataset", F.regexp_extract("cell", r"rd(\d+)", 1).cast("int").alias("rd"), F.regexp_extract("cell", r"-s(\d+)", 1).cast("int").alias("shift"), "m", "method", "rmse")


def _solve_cells(series: DataFrame, layout: DataFrame, n: int, methods: list[str], **opt) -> DataFrame:
    reports = L.aggregate_reports(series, layout, "prefix").withColumnRenamed("layout_id", "cell")
    packed = pack_reports(reports, n, "cell")
    m = packed.select("entity", "cell", F.size("y").alias("m"))
    solved = solve_packed(packed, n, methods, keys=("cell",), **opt)
    scored = M.packed_rmse(solved, pack(series), "cell")
    return scored.join(m, ["entity", "cell"]).withColumnRenamed("entity", "dataset")


def exp_grid(series: DataFrame, n: int, proposed: str, bases: list[str], grid=L.G78, **opt) -> DataFrame:
    """(dataset, rd, shift, base_method, base, proposed, red): relative error difference in each cell."""
    c = cells(series, n, grid, (proposed, *bases), **opt)
    p = c.where(F.col("method") == proposed).select("dataset", "rd", "shift", F.col("rmse").alias("proposed"))
    b = c.where(F.col("method") != proposed).select("dataset", "rd", "shift", F.col("method").alias("base_method"), F.col("rmse").alias("base"))
    return b.join(p, ["dataset", "rd", "shift"]).select("dataset", "rd", "shift", "base_method", "base", "proposed", C.red(F.col("base"), F.col("proposed")).alias("red"))


def exp_rmse_table(series: DataFrame, n: int, grid=L.G15, methods=("bp_nns", "ls_smooth", "ls_min"), **opt) -> DataFrame:
    return M.rmse_table(cells(series, n, grid, methods, **opt), list(methods))


def exp_summary(reds: DataFrame) -> DataFrame:
    return M.red_summary(reds, "dataset")


def exp_random(series: DataFrame, n: int, ms: list[int], reps: int, methods=("bp_nns", "ls_smooth", "ls_min"), **opt) -> DataFrame:
    """(dataset, m, method, rmse, repeats): mean over random layouts."""
    layout = L.random_layout(series.sparkSession, n, ms, reps=reps)
    c = _solve_cells(series, layout, n, list(methods), **opt).withColumn("m", F.regexp_extract("cell", r"m(\d+)", 1).cast("int"))
    return M.repeat_mean(c, "dataset", "m")


def exp_sign_map(reds: DataFrame, thr: float = 0.015) -> DataFrame:
    return reds.select("dataset", "rd", "shift", C.regime(F.col("rd"), F.col("shift")).alias("regime"), C.red_sign(F.col("red"), thr).alias("outcome"))


def exp_compaction(series: DataFrame, n: int, share: float = 0.1) -> DataFrame:
    """(entity, rmse, scale): error of the series rebuilt from its largest coefficients, over its deviation."""
    back = S.compact(series, share, n).select("entity", "tick", F.col("value").alias("x_hat"), F.lit("compact").alias("method"))
    sd = series.groupBy("entity").agg(F.stddev_pop("value").alias("sd"))
    return M.rmse(back, series).join(sd, "entity").select("entity", "rmse", (F.col("rmse") / F.col("sd")).alias("relative"))


def exp_norms(series: DataFrame, n: int, rd: int = 21, shift: int = 13, **opt) -> DataFrame:
    """(entity, k, l1, l2): spectra of the least-L1 and least-L2 answers to the same reports."""
    r = L.aggregate_reports(series, L.regular_layout(series.sparkSession, n, rd, shift))
    x = disaggregate(r, n, ["bp", "bp_l2"], **opt)
    spec = S.spectrum(x.select(F.concat_ws("|", "entity", "method").alias("entity"), "tick", F.col("x_hat").alias("value")))
    part = F.split("entity", r"\|")
    return spec.select(part[0].alias("entity"), part[1].alias("method"), "k", "coef").groupBy("entity", "k").pivot("method", ["bp", "bp_l2"]).agg(F.first("coef")).withColumnsRenamed({"bp": "l1", "bp_l2": "l2"})


def exp_headline(series: DataFrame, n: int, rd: int = 2, shift: int = 1, methods=("bp_nns", "ls_smooth"), **opt) -> DataFrame:
    """Per-tick errors of one cell."""
    r = L.aggregate_reports(series, L.regular_layout(series.sparkSession, n, rd, shift))
    return M.tick_error(disaggregate(r, n, list(methods), **opt), series)


def exp_by_reports(reds: DataFrame, n: int) -> DataFrame:
    """Relative error difference against the number of reports."""
    m = F.floor((n - F.col("rd")) / F.col("shift")).cast("int") + 1
    return reds.select("dataset", m.alias("m"), "rd", "shift", (100 * F.col("red")).alias("improvement")).orderBy("dataset", "m", "rd")


def exp_ablation(c: DataFrame) -> DataFrame:
    """The three variants side by side and which is best."""
    p = c.groupBy("dataset", "rd", "shift").pivot("method", ["bp", "bp_nn", "bp_nns"]).agg(F.first("rmse"))
    return p.withColumn("best", F.when((F.col("bp_nns") <= F.col("bp_nn")) & (F.col("bp_nns") <= F.col("bp")), "bp_nns").when(F.col("bp_nn") <= F.col("bp"), "bp_nn").otherwise("bp"))


def exp_conflict(series: DataFrame, n: int, year: int = 52, by: float = 100.0, **opt) -> DataFrame:
    """Quarter and year totals with the years perturbed: reconcile, then solve."""
    spark = series.sparkSession
    quarters = L.aggregate_reports(series, L.regular_layout(spark, n, year // 4, year // 4))
    years = L.perturb(L.aggregate_reports(series, L.regular_layout(spark, n, year, year)), 1, by).withColumn("report_id", F.col("report_id") + 1000)
    good = reconcile(quarters.unionByName(years).drop("layout_id"))
    return disaggregate(good, n, **opt)


def exp_gap_regime(reds: DataFrame) -> DataFrame:
    """Mean absolute difference by regime of shift against duration."""
    r = reds.withColumn("regime", C.regime(F.col("rd"), F.col("shift")))
    return r.groupBy("dataset", "regime").agg(F.avg(F.abs(F.col("red"))).alias("mean_abs_red"), F.count(F.lit(1)).alias("cells"))


def calendar_reports(orders: DataFrame, n_days: int, origin: str, units=("month", "quarter", "year")) -> DataFrame:
    """Totals of whole months, quarters and years inside the day axis."""
    r = L.union_sources([L.month_reports(orders, "o_orderdate", u, origin) for u in units])
    return r.where((F.col("start_tick") >= 0) & (F.col("end_tick") <= n_days))


def exp_month_to_week(orders: DataFrame, n_days: int, origin: str, **opt) -> DataFrame:
    """Months, quarters and years of a day axis to days, then weeks."""
    r = calendar_reports(orders, n_days, origin)
    x = disaggregate(r.select(F.lit("orders").alias("entity"), "start_tick", "end_tick", "y"), n_days, **opt)
    return x.groupBy("entity", F.floor(F.col("tick") / 7).cast("int").alias("week")).agg(F.sum("x_hat").alias("x_hat"))


__all__ = [n for n in dir() if n.startswith("exp_")] + ["cells", "solved_long"]
