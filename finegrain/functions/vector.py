"""Vectorised functions and table functions over packed sequences, and their SQL registration."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, DoubleType, IntegerType, LongType, StringType, StructType

from finegrain.functions import columns as C
from finegrain.kernels import dct as kernel


def _each(s: pd.Series, f) -> pd.Series:
    return s.map(lambda v: None if v is None else f(np.asarray(v, dtype=float)).tolist() if len(v) else [])


@pandas_udf(ArrayType(DoubleType()))
def dct(a: pd.Series) -> pd.Series:
    return _each(a, kernel.dct)


@pandas_udf(ArrayType(DoubleType()))
def idct(a: pd.Series) -> pd.Series:
    return _each(a, kernel.idct)


@pandas_udf(ArrayType(DoubleType()))
def dct_compact(a: pd.Series, share: pd.Series) -> pd.Series:
    return pd.Series([None if v is None else kernel.compact(np.asarray(v, dtype=float), f).tolist() if len(v) else [] for v, f in zip(a, share, strict=True)])


@pandas_udf(DoubleType())
def rmse_agg(truth: pd.Series, est: pd.Series) -> float:
    d = truth.to_numpy(dtype=float) - est.to_numpy(dtype=float)
    return float(np.sqrt(np.mean(d * d)))


@pandas_udf(ArrayType(DoubleType()))
def spectrum_agg(tick: pd.Series, value: pd.Series) -> list:
    """Spectrum of a group given as (tick, value) rows in any order; ticks must run from 0 without holes."""
    return kernel.dct(value.to_numpy(dtype=float)[np.argsort(tick.to_numpy(), kind="stable")]).tolist()


@udtf(returnType=StructType().add("report_id", LongType()).add("start_tick", IntegerType()).add("end_tick", IntegerType()))
class RegularLayout:
    """regular_layout_tvf(n, rd, shift)"""

    def eval(self, n: int, rd: int, shift: int) -> Iterator[tuple]:
        for i, s in enumerate(range(0, n - rd + 1, shift)):
            yield i, s, s + rd


@udtf(returnType=StructType().add("entity", StringType()).add("tick", IntegerType()).add("x_hat", DoubleType()))
class DisaggregateTable:
    """disaggregate_tvf(TABLE(reports) PARTITION BY entity ORDER BY (start_tick), method, n)"""

    def __init__(self):
        self.rows, self.method, self.n = [], "bp_nns", 0

    def eval(self, row: Row, method: str, n: int) -> None:
        self.method, self.n = method, n
        self.rows.append((row["entity"], row["start_tick"], row["end_tick"], row["y"]))

    def terminate(self) -> Iterator[tuple]:
        from finegrain.operators.solve import run_method

        if self.rows:
            s, e = np.array([r[1] for r in self.rows]), np.array([r[2] for r in self.rows])
            x = run_method(self.method, s, e, self.n, np.array([[r[3]] for r in self.rows], dtype=float), {}).x[:, 0]
            for t, v in enumerate(x.tolist()):
                yield self.rows[0][0], t, v


def register(spark: SparkSession) -> None:
    """Every function under its SQL name."""
    for name, f in (("dct", dct), ("idct", idct), ("dct_compact", dct_compact), ("rmse_agg", rmse_agg), ("spectrum_agg", spectrum_agg)):
        spark.udf.register(name, f)
    spark.udtf.register("regular_layout_tvf", RegularLayout)
    spark.udtf.register("disaggregate_tvf", DisaggregateTable)


def pack(series: DataFrame) -> DataFrame:
    """(entity, n, values): one row per entity, values in tick order."""
    rows = F.array_sort(F.collect_list(F.struct("tick", "value")))
    return series.groupBy("entity").agg(rows.alias("r")).select("entity", F.size("r").alias("n"), F.transform("r", lambda x: x["value"]).alias("values"))


def unpack(packed: DataFrame, column: str = "values", name: str = "value", *keep: str) -> DataFrame:
    return packed.select("entity", *keep, F.posexplode(column).alias("tick", name))


__all__ = ["C", "dct", "dct_compact", "idct", "pack", "register", "rmse_agg", "spectrum_agg", "unpack"]
