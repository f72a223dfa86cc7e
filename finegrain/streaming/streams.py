"""Structured Streaming forms: reports and raw events that arrive over time."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import IntegerType, StructField, StructType

from finegrain.sources.checkpoint import exists, fresh

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream; ``ts`` becomes a zoned timestamp, which watermarks need."""
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events*.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def with_lateness(df: DataFrame, delay: str = "1 day") -> DataFrame:
    return df.withWatermark("ts", delay)


def stream_series(events: DataFrame, width: str = "1 day") -> DataFrame:
    """Tumbling counts."""
    return events.groupBy(F.window("ts", width).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def stream_reports(events: DataFrame, rd_days: int, shift_days: int, origin: str, n: int | None = None) -> DataFrame:
    """Sliding report sums; a layout with gaps is a tumbling window cut at the duration."""
    off = F.datediff("ts", F.lit(origin).cast("date"))
    if rd_days >= shift_days:
        w = events.groupBy(F.window("ts", f"{rd_days} days", f"{shift_days} days", _phase(origin, shift_days)).alias("w")).agg(F.count(F.lit(1)).alias("y"))
        start = F.datediff("w.start", F.lit(origin).cast("date"))
    else:
        w = events.where((off >= 0) & (off % shift_days < rd_days)).groupBy(F.window("ts", f"{shift_days} days", f"{shift_days} days", _phase(origin, shift_days)).alias("w")).agg(F.count(F.lit(1)).alias("y"))
        start = F.datediff("w.start", F.lit(origin).cast("date"))
    out = w.select(start.alias("start_tick"), (start + rd_days).alias("end_tick"), "y").where("start_tick >= 0")
    return out if n is None else out.where(F.col("end_tick") <= n)


def _phase(origin: str, days: int) -> str:
    import datetime

    return f"{(datetime.date.fromisoformat(origin) - datetime.date(1970, 1, 1)).days % days} days"


def stream_sessions(events: DataFrame, gap: str = "10 minutes") -> DataFrame:
    """Reports of variable duration: bursts of one user's events."""
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def dedupe_events(events: DataFrame, delay: str = "1 day") -> DataFrame:
    return with_lateness(events, delay).dropDuplicatesWithinWatermark(["event_id"])


def stream_with_layout(events: DataFrame, layout: DataFrame, origin: str, width: int = 16) -> DataFrame:
    """Each event with the static reports that cover its tick; both meet in bins of ``width`` ticks, so the join has a key."""
    e = events.withColumn("tick", F.datediff("ts", F.lit(origin).cast("date"))).withColumn("bin", F.floor(F.col("tick") / width))
    layout = layout.select("report_id", "start_tick", "end_tick", F.explode(F.expr(f"sequence(floor(start_tick / {width}), floor((end_tick - 1) / {width}))")).alias("bin"))
    return e.join(layout, (e["bin"] == layout["bin"]) & (F.col("tick") >= F.col("start_tick")) & (F.col("tick") < F.col("end_tick"))).groupBy("report_id").agg(F.count(F.lit(1)).alias("y"))


def match_report_truth(a: DataFrame, b: DataFrame, delay: str = "1 day", within: str = "1 hour") -> DataFrame:
    """Stream-stream join of two event streams on user and a time bound."""
    x = a.select(F.col("user_id"), F.col("ts").alias("ts_a"), F.col("event_id").alias("a")).withWatermark("ts_a", delay)
    y = b.select(F.col("user_id").alias("u"), F.col("ts").alias("ts_b"), F.col("event_id").alias("b")).withWatermark("ts_b", delay)
    return x.join(y, F.expr(f"user_id = u AND ts_b > ts_a AND ts_b <= ts_a + INTERVAL {within}")).select("a", "b")


def stream_report_state(reports: DataFrame) -> DataFrame:
    """(entity, reports, total): a running store of reports per entity."""

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0.0)
        for p in parts:
            n, total = n + len(p), total + float(p["y"].sum())
        state.update((n, total))
        yield pd.DataFrame({"entity": [key[0]], "reports": [n], "total": [total]})

    return reports.groupBy("entity").applyInPandasWithState(step, "entity string, reports long, total double", "n long, total double", "update", GroupStateTimeout.NoTimeout)


def stream_revisions(reports: DataFrame) -> DataFrame:
    """Last version of every run."""
    return reports.groupBy("entity", "start_tick", "end_tick").agg(F.max_by("y", "version").alias("y"), F.max("version").alias("version"))


def stream_disaggregate(reports: DataFrame, n: int, method: str = "bp_nns", max_iter: int = 300) -> DataFrame:
    """(entity, tick, x_hat) after each batch: the state holds an entity's reports and its last sequence.

    The new solve starts from the last sequence (time-domain copies kept, spectrum from a
    fresh transform), so few iterations are enough when few reports are new.
    """
    from finegrain.kernels.dct import dct
    from finegrain.kernels.splitting import constrained

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        s, e, y, last = (list(v) for v in state.get) if state.exists else ([], [], [], [])
        for p in parts:
            s, e, y = s + p["start_tick"].tolist(), e + p["end_tick"].tolist(), y + p["y"].tolist()
        order = np.lexsort((e, s))
        a, b, v = np.array(s)[order], np.array(e)[order], np.array(y)[order][:, None]
        init = None
        if len(last) == n:
            t = np.array(last)[:, None]
            init = {"s": dct(t), "r": np.maximum(t, 0), "t": t, "u1": np.zeros((len(v), 1)), "u2": np.zeros_like(t), "u3": np.zeros_like(t)}
        x = constrained(a, b, n, v, lam=0.0 if method == "bp_nn" else 1.0, max_iter=max_iter, init=init).x[:, 0]
        state.update((a.tolist(), b.tolist(), v[:, 0].tolist(), x.tolist()))
        yield pd.DataFrame({"entity": key[0], "tick": np.arange(n), "x_hat": x})

    return reports.groupBy("entity").applyInPandasWithState(step, "entity string, tick int, x_hat double", "s array<int>, e array<int>, y array<double>, x array<double>", "update", GroupStateTimeout.NoTimeout)


def foreach_upsert(path: str, buckets: int = 4, keys: tuple[str, ...] = ("entity", "tick")):
    """A foreachBatch function that writes a batch's rows over those of the same keys in a stored series; a batch that comes again changes nothing."""
    from finegrain.sources.io import write_series

    return lambda batch, _: write_series(batch, path, buckets, keys)


def run_available_now(df: DataFrame, name: str, checkpoint: str, mode: str = "complete") -> StreamingQuery:
    """Everything that is there, into an in-memory table; for tests and small results."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def collect_now(df: DataFrame, tag: str, mode: str = "complete", keys: tuple[str, ...] = ()) -> DataFrame:
    """A finite stream's result as a batch DataFrame, with its checkpoint and output in the shared folder.

    Every batch has a folder of its own, so one that is repeated after a failure is written once.
    append: all batches; complete: the last one; update: of each of ``keys`` the rows of the last batch that had it.
    """
    spark = df.sparkSession
    if mode == "update" and not keys:
        raise ValueError("update mode needs the keys that a later batch replaces")
    base = fresh(spark, "streams", tag)
    out, schema = f"{base}/out", df.schema

    def put(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch_number={i}")

    q = df.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(put).start()
    q.awaitTermination()
    if not exists(spark, out):
        return spark.createDataFrame([], schema)
    got = spark.read.schema(StructType([*schema.fields, StructField("batch_number", IntegerType())])).parquet(out)
    if mode == "append":
        return got.drop("batch_number")
    if mode == "complete":
        last = got.agg(F.max("batch_number").alias("last"))
        return got.join(F.broadcast(last), F.col("batch_number") == F.col("last")).drop("batch_number", "last")
    w = Window.partitionBy(*keys)
    return got.withColumn("last", F.max("batch_number").over(w)).where("batch_number = last").drop("batch_number", "last")
