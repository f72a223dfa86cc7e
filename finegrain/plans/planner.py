"""Cost of a layout and the physical choices that follow from it."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from finegrain.kernels import systems

#: Bytes of working state of the columns solved together.  At 357 ticks this is 146 columns: one column takes
#: 296 us a step alone, 20 us among 128, and 36 us among 2048, whose state no longer fits the cache.
TASK_BYTES = 4 * 2**20
STATE_ARRAYS = 10
#: Solver partitions for each shuffle partition of the session, so that groups of unequal cost even out.
TASKS_PER_PARTITION = 2


@dataclass(frozen=True)
class SolvePlan:
    system: str
    width: int
    half_band: int


def plan_layout(starts: np.ndarray, ends: np.ndarray, n: int) -> SolvePlan:
    """System kind, columns solved together, and half bandwidth for one layout."""
    half = max(int((ends - starts).max(initial=1)) - 1, 1)
    return SolvePlan(systems.choose(starts, ends, n), max(1, TASK_BYTES // (8 * STATE_ARRAYS * max(n, 1))), half)


def cost_model(layout: DataFrame, n: int, iterations: int = 3000) -> DataFrame:
    """Operation counts per layout: factor, transforms, report products and band solves per step, and the dense form."""
    g = layout.groupBy("layout_id").agg(F.count(F.lit(1)).alias("m"), F.max(F.col("end_tick") - F.col("start_tick")).alias("rd_max"), F.sum(F.col("end_tick") - F.col("start_tick")).alias("nnz"))
    b = 2 * F.col("rd_max") - 1
    return g.select(
        "layout_id", "m", "rd_max", "nnz", b.alias("bandwidth"), (b * b * n).alias("factor_ops"), F.round(n * F.log2(F.lit(float(n))), 3).alias("transform_ops"), (b * n).alias("solve_ops"),
        (n * (F.col("m") + 3 * n)).alias("direct_step_ops"), F.round(iterations * (2 * n * F.log2(F.lit(float(n))) + 2 * F.col("nnz") + b * n) + b * b * n, 3).alias("total_ops"))
