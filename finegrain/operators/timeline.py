"""Tick axes and the stand-in series: counts per tick, dense from tick 0."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from finegrain.functions import columns as C
from finegrain.sources.io import load

WEEK_ORIGIN, HOUR_ORIGIN = "1995-01-02", "2024-01-01"
#: Whole ticks of each stand-in series.
LENGTHS = {"S1": 357, "S2": 343, "S3": 720, "S4": 30, "S5": 357}


def calendar(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").cast("int").alias("tick"))


def series(df: DataFrame, entity: Column, tick: Column, n: int, measure: Column | None = None) -> DataFrame:
    """Sum of ``measure`` (rows if none) per entity and tick, only ticks 0..n-1, holes left out."""
    rows = df.select(entity.alias("entity"), tick.alias("tick"), *([] if measure is None else [measure.alias("m")]))
    total = F.count(F.lit(1)) if measure is None else F.sum("m")
    return rows.where(F.col("tick").between(0, n - 1)).groupBy("entity", "tick").agg(total.cast("double").alias("value"))


def densify(sparse: DataFrame, n: int) -> DataFrame:
    """Every entity gets every tick; a tick without rows is a true zero."""
    axis = sparse.select("entity").distinct().crossJoin(F.broadcast(calendar(sparse.sparkSession, n)))
    return axis.join(sparse, ["entity", "tick"], "left").select("entity", "tick", F.coalesce("value", F.lit(0.0)).alias("value"))


def _weeks(df: DataFrame, column: str, n: int) -> DataFrame:
    """Rows of the whole weeks, as a range predicate on the raw column so it reaches the scan."""
    origin = F.lit(WEEK_ORIGIN).cast("timestamp_ntz")
    return df.where((F.col(column) >= origin) & (F.col(column) < F.lit(_plus(n * 7)).cast("timestamp_ntz")))


def _plus(days: int) -> str:
    import datetime

    return str(datetime.date.fromisoformat(WEEK_ORIGIN) + datetime.timedelta(days))


def standin(spark: SparkSession, sf_dir: str, which: str) -> DataFrame:
    """S1 to S5 as (entity, tick, value)."""
    n = LENGTHS[which]
    if which in ("S1", "S2"):
        name, col = ("lineitem", "l_shipdate") if which == "S1" else ("orders", "o_orderdate")
        rows = _weeks(load(spark, sf_dir, name, [col]), col, n)
        return densify(series(rows, F.lit(which), C.tick_of(F.col(col), WEEK_ORIGIN), n), n)
    if which == "S5":
        s1 = standin(spark, sf_dir, "S1")
        wave = 1 + 0.8 * F.cos(2 * F.pi() * F.col("tick") / 52)
        return s1.select(F.lit("S5").alias("entity"), "tick", F.floor(F.col("value") * wave + 0.5).cast("double").alias("value"))
    rows = load(spark, sf_dir, "events", ["ts"])
    tick = C.hour_of(F.col("ts"), HOUR_ORIGIN) if which == "S3" else C.tick_of(F.col("ts"), HOUR_ORIGIN, 1)
    return densify(series(rows, F.lit(which), tick, n), n)


def panel(spark: SparkSession, sf_dir: str, which: str) -> DataFrame:
    """Per-entity panels: region_orders, event_type, flag_status, priority_status, user_daily."""
    if which == "region_orders":
        o = _weeks(load(spark, sf_dir, "orders", ["o_custkey", "o_orderdate"]), "o_orderdate", LENGTHS["S2"])
        return densify(series(with_dims(spark, sf_dir, o), F.col("r_name"), C.tick_of(F.col("o_orderdate"), WEEK_ORIGIN), LENGTHS["S2"]), LENGTHS["S2"])
    if which == "flag_status":
        li = _weeks(load(spark, sf_dir, "lineitem", ["l_shipdate", "l_returnflag", "l_linestatus"]), "l_shipdate", LENGTHS["S1"])
        return densify(series(li, F.concat_ws("/", "l_returnflag", "l_linestatus"), C.tick_of(F.col("l_shipdate"), WEEK_ORIGIN), LENGTHS["S1"]), LENGTHS["S1"])
    if which == "priority_status":
        o = _weeks(load(spark, sf_dir, "orders", ["o_orderpriority", "o_orderstatus", "o_orderdate"]), "o_orderdate", LENGTHS["S2"])
        return densify(series(o, F.concat_ws("/", "o_orderpriority", "o_orderstatus"), C.tick_of(F.col("o_orderdate"), WEEK_ORIGIN), LENGTHS["S2"]), LENGTHS["S2"])
    key = "event_type" if which == "event_type" else "user_id"
    e = load(spark, sf_dir, "events", ["ts", key])
    return densify(series(e, F.col(key).cast("string"), C.tick_of(F.col("ts"), HOUR_ORIGIN, 1), LENGTHS["S4"]), LENGTHS["S4"])


def with_dims(spark: SparkSession, sf_dir: str, orders: DataFrame) -> DataFrame:
    """Orders with nation and region.  Nation and region are fixed catalogues and are broadcast;
    customers grow with the data, so that join is left to the optimizer."""
    c = load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"])
    dims = load(spark, sf_dir, "nation", ["n_nationkey", "n_name", "n_regionkey"]).join(F.broadcast(load(spark, sf_dir, "region", ["r_regionkey", "r_name"])), F.col("n_regionkey") == F.col("r_regionkey"))
    return orders.join(c, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey"))


def tile_series(s: DataFrame, period: int, n: int) -> DataFrame:
    """value(tick mod period) for n ticks."""
    t = calendar(s.sparkSession, n).withColumn("at", F.col("tick") % period)
    return t.join(F.broadcast(s.where(F.col("tick") < period).withColumnRenamed("tick", "at")), "at").select("entity", "tick", "value")


def best_interval(sparse: DataFrame, length: int, n: int) -> DataFrame:
    """Per entity the first run of ``length`` ticks with the most known ticks."""
    axis = sparse.select("entity").distinct().crossJoin(F.broadcast(calendar(sparse.sparkSession, n))).join(sparse, ["entity", "tick"], "left")
    ahead = Window.partitionBy("entity").orderBy("tick").rowsBetween(0, length - 1)
    known = axis.select("entity", "tick", F.count("value").over(ahead).alias("known")).where(F.col("tick") <= n - length)
    best = F.max_by(F.struct("tick", "known"), F.struct("known", (-F.col("tick")).alias("x")))
    return known.groupBy("entity").agg(best.alias("b")).select("entity", F.col("b.tick").alias("start_tick"), (F.col("b.tick") + length).alias("end_tick"), F.col("b.known").alias("known"))


def between_ticks(s: DataFrame, a: int, b: int) -> DataFrame:
    return s.where((F.col("tick") >= a) & (F.col("tick") < b))


def filter_entities(s: DataFrame, names: list[str] | None = None, pattern: str | None = None) -> DataFrame:
    out = s.where(F.col("entity").isNotNull())
    out = out.where(F.col("entity").isin(names)) if names else out
    return out.where(F.col("entity").like(pattern)) if pattern else out


def hash_sample(df: DataFrame, key: str, fraction: float) -> DataFrame:
    """The same keys every time, on every engine."""
    return df.where(C.hash_fraction(F.col(key).cast("string")) < fraction)


def stored(s: DataFrame) -> DataFrame:
    """(tick, value) with values rounded, the common form of the series queries."""
    return s.select("entity", "tick", C.six(F.col("value")).alias("value"))
