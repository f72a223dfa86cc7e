"""Spectra of series: relational and packed forms, compaction, energy, periods."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from finegrain.functions import columns as C
from finegrain.functions import vector as V


def dct_dictionary(spark: SparkSession, n: int) -> DataFrame:
    """(k, tick, phi)."""
    return dictionary_over(spark.range(n).select(F.col("id").cast("int").alias("tick")), n)


def dictionary_over(axis: DataFrame, n: int) -> DataFrame:
    """(k, tick, phi) for the ticks of an axis (one column, tick, each once) of n ticks."""
    k, t = axis.select(F.col("tick").alias("k")), axis.select("tick")
    return k.crossJoin(F.broadcast(t)).select("k", "tick", C.dct_basis(F.col("k"), F.col("tick"), n).alias("phi"))


def dct_long(series: DataFrame, n: int) -> DataFrame:
    """(entity, k, coef) by the definition, O(N^2) rows before the partial sums; for short series."""
    k = series.sparkSession.range(n).select(F.col("id").cast("int").alias("k"))
    x = series.crossJoin(F.broadcast(k))
    return x.groupBy("entity", "k").agg(F.sum(F.col("value") * C.dct_basis(F.col("k"), F.col("tick"), n)).alias("coef"))


def idct_long(spectrum: DataFrame, n: int) -> DataFrame:
    t = spectrum.sparkSession.range(n).select(F.col("id").cast("int").alias("tick"))
    x = spectrum.crossJoin(F.broadcast(t))
    return x.groupBy("entity", "tick").agg(F.sum(F.col("coef") * C.idct_basis(F.col("tick"), F.col("k"), n)).alias("value"))


def spectrum(series: DataFrame) -> DataFrame:
    """(entity, k, coef) through packed rows and one FFT per entity."""
    p = V.pack(series).select("entity", V.dct("values").alias("s"))
    return p.select("entity", F.posexplode("s").alias("k", "coef"))


def top_coefficients(spec: DataFrame, share: float) -> DataFrame:
    """The largest ``share`` of each entity's coefficients, ties by frequency."""
    w = Window.partitionBy("entity").orderBy(F.abs(F.col("coef")).desc(), "k")
    n = F.count(F.lit(1)).over(Window.partitionBy("entity"))
    return spec.withColumn("r", F.row_number().over(w)).withColumn("n", n).where(F.col("r") <= F.ceil(F.col("n") * share - 1e-9)).select("entity", "k", "coef")


def compact(series: DataFrame, share: float, n: int) -> DataFrame:
    """(entity, tick, value): the series from its largest coefficients only, by packed rows and two FFTs an entity."""
    return V.unpack(V.pack(series.where(F.col("tick") < n)).select("entity", V.dct_compact("values", F.lit(share)).alias("values")))


def energy_curve(spec: DataFrame) -> DataFrame:
    """(entity, rank, share): running share of the squared coefficients, largest first."""
    w = Window.partitionBy("entity").orderBy(F.abs(F.col("coef")).desc(), "k")
    e = F.col("coef") * F.col("coef")
    run = F.sum(e).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return spec.select("entity", F.row_number().over(w).alias("rank"), (run / F.sum(e).over(Window.partitionBy("entity"))).alias("share"))


def energy_fraction(spec: DataFrame, share: float = 0.1, skip_constant: bool = True) -> DataFrame:
    """(entity, energy): energy share of the largest coefficients."""
    s = spec.where("k > 0") if skip_constant else spec
    n = s.groupBy("entity").agg(F.count(F.lit(1)).alias("n"))
    c = energy_curve(s).join(n, "entity").where(F.col("rank") == F.greatest(F.ceil(F.col("n") * share - 1e-9), F.lit(1)))
    return c.select("entity", F.col("share").alias("energy"))


def dominant_periods(spec: DataFrame, n: int, top: int = 3) -> DataFrame:
    """(entity, rank, k, period): periods 2N/k of the largest coefficients except the constant."""
    w = Window.partitionBy("entity").orderBy(F.abs(F.col("coef")).desc(), "k")
    return spec.where("k > 0").withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= top).select("entity", "rank", "k", (2.0 * n / F.col("k")).alias("period"))


def roughness(series: DataFrame) -> DataFrame:
    """(entity, rough): sum of squared first differences."""
    d = F.col("value") - F.lag("value").over(Window.partitionBy("entity").orderBy("tick"))
    return series.select("entity", d.alias("d")).groupBy("entity").agg(F.coalesce(F.sum(F.col("d") * F.col("d")), F.lit(0.0)).alias("rough"))


def roughness_by_frequency(spec: DataFrame, n: int) -> DataFrame:
    """The same number from the spectrum: the penalty is a weight 4 sin^2(pi k / 2N) per frequency."""
    w = 4 * F.pow(F.sin(F.pi() * F.col("k") / (2 * n)), F.lit(2))
    return spec.groupBy("entity").agg(F.sum(w * F.col("coef") * F.col("coef")).alias("rough"))


def lag1_corr(series: DataFrame) -> DataFrame:
    before = F.lag("value").over(Window.partitionBy("entity").orderBy("tick"))
    return series.select("entity", "value", before.alias("before")).where("before IS NOT NULL").groupBy("entity").agg(F.corr("value", "before").alias("lag1"))


def profile(series: DataFrame, n: int) -> DataFrame:
    """(entity, lag1, energy, least): what the choice of a method looks at."""
    least = series.groupBy("entity").agg(F.min("value").alias("least"))
    return lag1_corr(series).join(energy_fraction(spectrum(series.where(F.col("tick") < n))), "entity").join(least, "entity")


def recommend(profile_: DataFrame, smooth: float = 0.5, compact_: float = 0.6) -> DataFrame:
    """Signed data: basic; smooth, compact and non-negative: final; otherwise non-negative."""
    m = F.when(F.col("least") < 0, "bp").when((F.col("lag1") >= smooth) & (F.col("energy") >= compact_), "bp_nns").otherwise("bp_nn")
    return profile_.select("entity", m.alias("method"))
