"""Streaming queries, run to the end of what is there; their SQL is the batch answer."""

from __future__ import annotations

from pyspark.sql import functions as F

from finegrain.operators import layouts as L
from finegrain.operators import timeline as T
from finegrain.queries import sqltext as Q
from finegrain.queries.registry import LAYOUT, N, ORACLES, REPORTS, RD, SHIFT, daily_reports, register
from finegrain.queries.relational import scratch
from finegrain.streaming import streams as S

_DAY = "date_diff('day', DATE '2024-01-01', CAST(ts AS DATE))"


@register("stream_tumbling", "SELECT CAST(date_trunc('day', ts) AS DATE) AS day, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, d):
    out = S.collect_now(S.stream_series(S.with_lateness(S.event_stream(spark, d))), "tumbling")
    return out.select(F.col("start").cast("date").alias("day"), "n")


@register("stream_sliding", f"SELECT CAST(i AS INTEGER) AS start_tick, CAST(i + 7 AS INTEGER) AS end_tick, count(*) AS y FROM range(24) r(i) JOIN events ON {_DAY} >= i AND {_DAY} < i + 7 GROUP BY i")
def stream_sliding(spark, d):
    return S.collect_now(S.stream_reports(S.event_stream(spark, d), 7, 1, "2024-01-01", 30), "sliding")


@register("stream_gap_reports", f"SELECT CAST(i * 7 AS INTEGER) AS start_tick, CAST(i * 7 + 3 AS INTEGER) AS end_tick, count(*) AS y FROM range(4) r(i) JOIN events ON {_DAY} >= i * 7 AND {_DAY} < i * 7 + 3 GROUP BY i")
def stream_gap_reports(spark, d):
    return S.collect_now(S.stream_reports(S.event_stream(spark, d), 3, 7, "2024-01-01", 30), "gaps")


@register("stream_sessions", """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w >= INTERVAL 10 MINUTE OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
g AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM e) SELECT user_id, count(*) AS n FROM g GROUP BY user_id, s""")
def stream_sessions(spark, d):
    return S.collect_now(S.stream_sessions(S.event_stream(spark, d)), "sessions").select("user_id", "n")


@register("stream_dedupe", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def stream_dedupe(spark, d):
    e = S.event_stream(spark, d)
    return S.collect_now(S.dedupe_events(e.unionByName(S.event_stream(spark, d)), "60 days").select("event_id", "event_type"), "dedupe", "append").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@register("stream_with_layout", f"SELECT report_id, count(*) AS y FROM ({LAYOUT}) JOIN events ON {_DAY} >= start_tick AND {_DAY} < end_tick GROUP BY report_id")
def stream_with_layout(spark, d):
    return S.collect_now(S.stream_with_layout(S.event_stream(spark, d), L.regular_layout(spark, N, RD, SHIFT), "2024-01-01"), "layout")


@register("stream_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'click'")
def stream_join(spark, d):
    e = lambda k: S.event_stream(spark, d).where(F.col("event_type") == k)
    return S.collect_now(S.match_report_truth(e("view"), e("click")), "join", "append")


def _in_files(df, path: str, by, parts: int = 4):
    """df as files that arrive one after another; ``by`` numbers the file of each row."""
    for k in range(parts):
        df.where(by == k).coalesce(1).write.mode("append").parquet(path)
    return df.sparkSession.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def _report_files(spark, d):
    """Reports of every entity in each of four batches."""
    r = L.aggregate_reports(T.panel(spark, d, "event_type"), L.regular_layout(spark, N, RD, SHIFT)).select("entity", "report_id", "start_tick", "end_tick", "y")
    return _in_files(r, scratch(spark, "stream-reports"), F.col("report_id") % 4)


_TYPE_REPORTS = Q.reports(Q.TYPES, LAYOUT)


@register("stream_report_state", f"SELECT entity, count(*) AS reports, sum(y) AS total FROM ({_TYPE_REPORTS}) GROUP BY entity")
def stream_report_state(spark, d):
    return S.collect_now(S.stream_report_state(_report_files(spark, d)), "state", "update", ("entity",))


@register("stream_disaggregate", f"SELECT entity, CAST(count(*) AS BIGINT) AS ticks, true AS close FROM ({Q.TYPES}) GROUP BY entity")
def stream_disaggregate(spark, d):
    """Four batches of reports, each solve started from the one before; the last is held against a solve of all reports."""
    from finegrain.operators.solve import disaggregate

    x = S.collect_now(S.stream_disaggregate(_report_files(spark, d), N, max_iter=3000), "solve", "update", ("entity", "tick"))
    r = L.aggregate_reports(T.panel(spark, d, "event_type"), L.regular_layout(spark, N, RD, SHIFT))
    want = disaggregate(r, N).select("entity", "tick", F.col("x_hat").alias("w"))
    return x.join(want, ["entity", "tick"]).groupBy("entity").agg(F.count(F.lit(1)).alias("ticks"), (F.max(F.abs(F.col("x_hat") - F.col("w"))) < 1e-3).alias("close"))


@register("stream_late_rows", f"SELECT {_DAY} AS day, count(*) AS n FROM events WHERE {_DAY} < 10 OR {_DAY} BETWEEN 20 AND 27 GROUP BY 1")
def stream_late_rows(spark, d):
    """Days 0 to 9, then 20 to 29, then the first three days again: those are behind the watermark and change nothing; the last two days stay open."""
    e = T.load(spark, d, "events", ["event_id", "ts"]).withColumn("ts", F.col("ts").cast("timestamp"))
    day = F.datediff("ts", F.lit("2024-01-01").cast("date"))
    part = F.when(day < 10, 0).when(day >= 20, 1)
    again = e.where(day < 3).withColumn("part", F.lit(2))
    rows = e.withColumn("part", part).where("part IS NOT NULL").unionByName(again)
    src = _in_files(rows, scratch(spark, "late"), F.col("part"), 3)
    out = S.collect_now(S.stream_series(S.with_lateness(src)), "late", "append")
    return out.select(F.datediff(F.col("start").cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("day"), "n")


@register("stream_revisions", f"SELECT entity, start_tick, end_tick, y + 2 AS y, 2 AS version FROM ({REPORTS})")
def stream_revisions(spark, d):
    """Versions arrive in three batches, the last version in the first."""
    v = spark.range(3).select(F.col("id").cast("int").alias("version"))
    rows = daily_reports(spark, d).crossJoin(v).select("entity", "start_tick", "end_tick", (F.col("y") + F.col("version")).alias("y"), "version")
    return S.collect_now(S.stream_revisions(_in_files(rows, scratch(spark, "revisions"), 2 - F.col("version"), 3)), "revisions")


_USERS = ORACLES["panel_user_daily"]


@register("stream_upsert", f"SELECT entity, tick, CASE WHEN tick < 5 THEN value + 1 ELSE value END AS value FROM ({_USERS}) WHERE tick < 5 OR CAST(entity AS INTEGER) % 3 < 2")
def stream_upsert(spark, d):
    """Three batches over many entities a bucket: two thirds of the users, all users' first days, then those days once more with other values."""
    p, out = T.panel(spark, d, "user_daily"), scratch(spark, "upsert-out")
    user = F.col("entity").cast("int") % 3
    rows = p.where(user < 2).withColumn("part", F.lit(0)).unionByName(p.where("tick < 5").withColumn("part", F.lit(1))).unionByName(p.where("tick < 5").withColumns({"value": F.col("value") + 1, "part": F.lit(2)}))
    src = _in_files(rows, scratch(spark, "upsert-in"), F.col("part"), 3).drop("part")
    src.writeStream.foreachBatch(S.foreach_upsert(out)).option("checkpointLocation", scratch(spark, "upsert-state")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).select("entity", "tick", "value")


@register("stream_update_mode", f"SELECT CAST(date_trunc('day', ts) AS DATE) AS day, count(*) AS n FROM events GROUP BY ALL")
def stream_update_mode(spark, d):
    """Counts of every day change in each of three batches; update mode keeps the last of each day."""
    e = T.load(spark, d, "events", ["event_id", "ts"]).withColumn("ts", F.col("ts").cast("timestamp"))
    src = _in_files(e, scratch(spark, "update"), F.col("event_id") % 3, 3)
    out = S.collect_now(S.stream_series(src), "update", "update", ("start",))
    return out.select(F.col("start").cast("date").alias("day"), "n")
