"""Accuracy measures and their summaries over experiment cells."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from finegrain.functions import columns as C


def tick_error(est: DataFrame, truth: DataFrame) -> DataFrame:
    """(…, tick, error) = estimate minus truth."""
    t = truth.select("entity", "tick", "value")
    return est.join(t.hint("merge"), ["entity", "tick"]).withColumn("error", F.col("x_hat") - F.col("value"))


def rmse(est: DataFrame, truth: DataFrame, *keys: str) -> DataFrame:
    e = tick_error(est, truth)
    return e.groupBy("entity", *keys, "method").agg(F.sqrt(F.avg(F.col("error") * F.col("error"))).alias("rmse"))


def packed_rmse(solved: DataFrame, packed_truth: DataFrame, *keys: str) -> DataFrame:
    """The same on packed rows: one join per entity, which grows with the entities and is left to the optimizer, the sum inside the row."""
    t = packed_truth.select("entity", F.col("values").alias("truth"))
    sq = F.aggregate(F.zip_with("values", "truth", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v)
    return solved.join(t, "entity").select("entity", *keys, "method", F.sqrt(sq / F.size("truth")).alias("rmse"))


def red_cells(cells: DataFrame, base: str, proposed: str, *keys: str) -> DataFrame:
    """(keys, red) of one method against another in each cell (columns method, rmse)."""
    p = cells.groupBy(*keys).pivot("method", [base, proposed]).agg(F.first("rmse"))
    return p.select(*keys, F.col(base).alias("base"), F.col(proposed).alias("proposed"), C.red(F.col(base), F.col(proposed)).alias("red"))


def red_summary(reds: DataFrame, *keys: str) -> DataFrame:
    return reds.groupBy(*keys).agg((100 * F.max("red")).alias("max_red"), (100 * F.avg("red")).alias("mean_red"))


def win_tie_loss(reds: DataFrame, thr: float = 0.015, *keys: str) -> DataFrame:
    s = C.red_sign(F.col("red"), thr)
    return reds.groupBy(*keys).agg(F.count_if(s == 1).alias("wins"), F.count_if(s == 0).alias("ties"), F.count_if(s == -1).alias("losses"))


def improvement(reds: DataFrame) -> DataFrame:
    return reds.withColumn("improvement", 100 * F.col("red"))


def repeat_mean(cells: DataFrame, *keys: str) -> DataFrame:
    return cells.groupBy(*keys, "method").agg(F.avg("rmse").alias("rmse"), F.count(F.lit(1)).alias("repeats"))


def worst_tick(errors: DataFrame) -> DataFrame:
    """Per entity and method the tick with the largest error, the first of equals."""
    return errors.groupBy("entity", "method").agg(F.max_by("tick", F.struct(F.abs(F.col("error")).alias("e"), (-F.col("tick")).alias("t"))).alias("tick"), F.max(F.abs(F.col("error"))).alias("error"))


def error_quantiles(errors: DataFrame) -> DataFrame:
    return errors.groupBy("entity", "method").agg(*[F.percentile(F.abs(F.col("error")), F.lit(q)).alias(f"q{int(100 * q)}") for q in (0.5, 0.9)])


def rank_methods(cells: DataFrame, *keys: str) -> DataFrame:
    w = Window.partitionBy(*keys).orderBy("rmse", "method")
    return cells.withColumns({"place": F.rank().over(w), "dense": F.dense_rank().over(w)})


def rmse_table(cells: DataFrame, methods: list[str]) -> DataFrame:
    """Methods as columns."""
    return cells.groupBy("dataset", "rd", "shift").pivot("method", methods).agg(F.first("rmse"))


def best_cells(reds: DataFrame, k: int) -> DataFrame:
    return reds.orderBy(F.desc("red"), "rd", "shift").limit(k)


def page(df: DataFrame, order: list[str], offset: int, size: int) -> DataFrame:
    return df.orderBy(*order).offset(offset).limit(size)


def evaluate_cogroup(est: DataFrame, truth: DataFrame) -> DataFrame:
    """RMSE per entity from two co-grouped tables."""

    def one(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        m = a.merge(b, on="tick")
        if m.empty:
            return pd.DataFrame({"entity": [], "rmse": []})
        return pd.DataFrame({"entity": [m["entity_x"].iloc[0]], "rmse": [float(np.sqrt(np.mean((m["x_hat"] - m["value"]) ** 2)))]})

    return est.select("entity", "tick", "x_hat").groupBy("entity").cogroup(truth.select("entity", "tick", "value").groupBy("entity")).applyInPandas(one, "entity string, rmse double")


def scale_slope(times: DataFrame) -> DataFrame:
    """Slope of log time over log length, per method; 1 is linear."""
    return times.groupBy("method").agg(F.regr_slope(F.log("seconds"), F.log("n")).alias("slope"))
