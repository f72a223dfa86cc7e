"""Registered queries of the engine with their SQL, by name."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from finegrain.functions import columns as C
from finegrain.functions import vector as V
from finegrain.operators import consistency as K
from finegrain.operators import layouts as L
from finegrain.operators import metrics as M
from finegrain.operators import spectrum as S
from finegrain.operators import timeline as T
from finegrain.operators.solve import disaggregate, disaggregate_rows, estimate, pack_reports, segmented, solve_packed
from finegrain.plans import experiments as X
from finegrain.plans import planner, sqlsolve
from finegrain.queries import sqltext as Q

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

#: The small exact setting: N = 30 days, reports of 7 days every 3 days.
N, RD, SHIFT = 30, 7, 3
STARTS = np.arange(0, N - RD + 1, SHIFT)
ENDS = STARTS + RD
LAYOUT = Q.regular(N, RD, SHIFT)
REPORTS = Q.reports(Q.S4, LAYOUT)


def register(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


def daily(spark: SparkSession, d: str) -> DataFrame:
    return T.standin(spark, d, "S4")


def daily_reports(spark: SparkSession, d: str, rd: int = RD, shift: int = SHIFT) -> DataFrame:
    return L.aggregate_reports(daily(spark, d), L.regular_layout(spark, N, rd, shift))


#: Layouts that a table gives: an event reports its hour and the k % 25 after it, on the 720 hours of the axis.
HOURS, LONGEST = T.LENGTHS["S3"], 25


def event_layout(spark: SparkSession, d: str, by: str) -> DataFrame:
    """One layout per user or type of event, one report per event, only reports inside the axis."""
    e = T.load(spark, d, "events", ["event_id", "ts", "props", by])
    start = C.hour_of(F.col("ts"), T.HOUR_ORIGIN)
    length = 1 + F.from_json("props", "k int")["k"] % LONGEST
    runs = e.select(F.col(by).cast("string").alias("layout_id"), F.col("event_id").alias("report_id"), start.alias("start_tick"), (start + length).alias("end_tick"))
    return runs.where((F.col("start_tick") >= 0) & (F.col("end_tick") <= HOURS))


def _event_sql(by: str) -> str:
    hours = "SELECT *, date_diff('hour', TIMESTAMP '2024-01-01', date_trunc('hour', ts)) AS h, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events"
    runs = f"SELECT CAST({by} AS VARCHAR) AS layout_id, event_id AS report_id, CAST(h AS INTEGER) AS start_tick, CAST(h + 1 + k % {LONGEST} AS INTEGER) AS end_tick FROM ({hours})"
    return f"SELECT * FROM ({runs}) WHERE start_tick >= 0 AND end_tick <= {HOURS}"


USER_RUNS, TYPE_RUNS = _event_sql("user_id"), _event_sql("event_type")
#: Equal runs once, with their number.
TYPE_COUNTS = f"SELECT layout_id, start_tick, end_tick, count(*) AS n FROM ({TYPE_RUNS}) GROUP BY ALL"


# ---- series

for _name, _id, _sql in (("series_weekly_lineitem", "S1", Q.S1), ("series_weekly_orders", "S2", Q.S2), ("series_hourly_events", "S3", Q.S3), ("series_daily_events", "S4", Q.S4), ("series_seasonal", "S5", Q.S5)):
    register(_name, f"SELECT entity, tick, {Q.r('value')} AS value FROM ({_sql})")(lambda s, d, i=_id: T.stored(T.standin(s, d, i)))

_ORD = "date_diff('day', DATE '1995-01-02', CAST(o_orderdate AS DATE))"


def _panel_sql(entity: str, frm: str, day: str, n: int, per: float) -> str:
    base = f"SELECT {entity} AS entity, CAST(floor({day} / {per}) AS BIGINT) AS tick FROM {frm}"
    return f"WITH b AS ({base}), v AS (SELECT * FROM b WHERE tick BETWEEN 0 AND {n - 1}) SELECT e.entity, CAST(t.tick AS INTEGER) AS tick, CAST(coalesce(c.n, 0) AS DOUBLE) AS value FROM (SELECT DISTINCT entity FROM v) e CROSS JOIN range({n}) t(tick) LEFT JOIN (SELECT entity, tick, count(*) AS n FROM v GROUP BY ALL) c ON c.entity = e.entity AND c.tick = t.tick"


for _which, _sql in {
    "region_orders": _panel_sql("r_name", "orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey", _ORD, 343, 7.0),
    "event_type": _panel_sql("event_type", "events", "date_diff('day', DATE '2024-01-01', CAST(ts AS DATE))", 30, 1.0),
    "flag_status": _panel_sql("concat_ws('/', l_returnflag, l_linestatus)", "lineitem", "date_diff('day', DATE '1995-01-02', CAST(l_shipdate AS DATE))", 357, 7.0),
    "priority_status": _panel_sql("concat_ws('/', o_orderpriority, o_orderstatus)", "orders", _ORD, 343, 7.0),
    "user_daily": _panel_sql("CAST(user_id AS VARCHAR)", "events", "date_diff('day', DATE '2024-01-01', CAST(ts AS DATE))", 30, 1.0),
}.items():
    register(f"panel_{_which}", _sql)(lambda s, d, w=_which: T.stored(T.panel(s, d, w)))

register("tile_series", f"SELECT s.entity, CAST(t.tick AS INTEGER) AS tick, s.value FROM range(2000) t(tick) JOIN ({Q.S3}) s ON s.tick = t.tick % 720")(lambda s, d: T.tile_series(T.standin(s, d, "S3"), 720, 2000))


@register("best_interval", f"SELECT 'hours' AS entity, start_tick, CAST(start_tick + 100 AS INTEGER) AS end_tick, known FROM (SELECT CAST(a.tick AS INTEGER) AS start_tick, count(v.tick) AS known FROM range(621) a(tick) LEFT JOIN (SELECT tick FROM ({Q.S3}) WHERE value > 0) v ON v.tick >= a.tick AND v.tick < a.tick + 100 GROUP BY a.tick ORDER BY known DESC, start_tick LIMIT 1)")
def best_interval(spark, d):
    known = T.standin(spark, d, "S3").where("value > 0").withColumn("entity", F.lit("hours"))
    return T.best_interval(known, 100, 720)


# ---- layouts and reports

register("layout_regular", LAYOUT)(lambda s, d: L.regular_layout(s, N, RD, SHIFT))
register("layout_grid", Q.grid(357, L.G78[0], L.G78[1]))(lambda s, d: L.layout_grid(s, 357))
register("layout_grid_dense", Q.grid(357, L.G338[0], L.G338[1]))(lambda s, d: L.layout_grid(s, 357, *L.G338))
_H = "CAST(concat('0x', substr(md5(concat_ws('/', m, rep, i, '{}')), 1, 8)) AS BIGINT)"
RANDOM_SQL = f"""SELECT concat('m', m, '-r', rep) AS layout_id, m, rep, i AS report_id, start_tick, CAST(start_tick + rd AS INTEGER) AS end_tick FROM (
SELECT *, CAST({_H.format('start')} % (357 - rd + 1) AS INTEGER) AS start_tick FROM (
SELECT CAST(m AS INTEGER) AS m, CAST(rep AS INTEGER) AS rep, i, CAST(2 + {_H.format('rd')} % 25 AS INTEGER) AS rd FROM (VALUES (20), (50), (110)) a(m), range(3) b(rep), range(m) c(i)))"""
register("layout_random", RANDOM_SQL)(lambda s, d: L.random_layout(s, 357, [20, 50, 110], reps=3))

for _impl in ("prefix", "range", "nested", "array"):
    register(f"reports_{_impl}", f"SELECT entity, layout_id, report_id, start_tick, end_tick, {Q.r('y')} AS y FROM ({Q.reports(Q.S1, Q.regular(357, 22, 7))})")(
        lambda s, d, i=_impl: L.aggregate_reports(T.standin(s, d, "S1"), L.regular_layout(s, 357, 22, 7), i).withColumn("y", C.six(F.col("y"))))


for _impl in ("prefix", "range", "nested"):
    register(f"reports_sparse_{_impl}", f"SELECT entity, layout_id, report_id, start_tick, end_tick, {Q.r('y')} AS y FROM ({Q.reports(f'SELECT * FROM ({Q.S1}) WHERE tick % 3 <> 0 AND tick <> 7', Q.regular(357, 22, 7))})")(
        lambda s, d, i=_impl: L.aggregate_reports(T.standin(s, d, "S1").where("tick % 3 <> 0 AND tick <> 7"), L.regular_layout(s, 357, 22, 7), i).withColumn("y", C.six(F.col("y"))))


@register("reports_sliding_window", "SELECT CAST(i AS INTEGER) AS start_tick, CAST(i + 7 AS INTEGER) AS end_tick, CAST(count(*) AS DOUBLE) AS y FROM range(-30, 60) r(i) JOIN events ON date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) >= i AND date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) < i + 7 GROUP BY i")
def reports_sliding_window(spark, d):
    return L.window_reports(T.load(spark, d, "events", ["ts"]), 7, 1, "2024-01-01")


@register("reports_gap_window", "SELECT CAST(i * 5 AS INTEGER) AS start_tick, CAST(i * 5 + 2 AS INTEGER) AS end_tick, CAST(count(*) AS DOUBLE) AS y FROM range(40) r(i) JOIN events ON date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) >= i * 5 AND date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) < i * 5 + 2 GROUP BY i")
def reports_gap_window(spark, d):
    return L.window_reports(T.load(spark, d, "events", ["ts"]), 2, 5, "2024-01-01")


_RAND = lambda s: L.random_layout(s, 357, [20, 50, 110], reps=3)
register("report_geometry", f"SELECT layout_id, report_id, start_tick, end_tick, end_tick - start_tick AS rd, start_tick - lag(start_tick) OVER (PARTITION BY layout_id ORDER BY start_tick, report_id) AS shift FROM ({RANDOM_SQL})")(lambda s, d: L.report_geometry(_RAND(s)))
register("coverage", f"WITH r AS ({TYPE_COUNTS}) SELECT l.layout_id, CAST(t.tick AS INTEGER) AS tick, CAST(coalesce(sum(r.n), 0) AS BIGINT) AS cover FROM (SELECT DISTINCT layout_id FROM r) l CROSS JOIN range({HOURS}) t(tick) LEFT JOIN r ON r.layout_id = l.layout_id AND t.tick >= r.start_tick AND t.tick < r.end_tick GROUP BY ALL")(lambda s, d: L.coverage(event_layout(s, d, "event_type"), HOURS))
register("overlap_pairs", f"SELECT x.layout_id, x.report_id AS a, y.report_id AS b, CAST(least(x.end_tick, y.end_tick) - greatest(x.start_tick, y.start_tick) AS INTEGER) AS overlap FROM ({RANDOM_SQL}) x JOIN ({RANDOM_SQL}) y ON x.layout_id = y.layout_id AND x.report_id < y.report_id AND x.start_tick < y.end_tick AND y.start_tick < x.end_tick")(lambda s, d: L.overlap_pairs(_RAND(s)))
_GAPPED = Q.regular(357, 3, 7)
register("gap_ticks", f"SELECT entity, tick, value FROM ({Q.S1}) s WHERE NOT EXISTS (SELECT 1 FROM ({_GAPPED}) l WHERE s.tick >= l.start_tick AND s.tick < l.end_tick)")(lambda s, d: L.gap_ticks(T.standin(s, d, "S1"), L.regular_layout(s, 357, 3, 7)))
register("covered_ticks", f"SELECT entity, tick, value FROM ({Q.S1}) s WHERE EXISTS (SELECT 1 FROM ({_GAPPED}) l WHERE s.tick >= l.start_tick AND s.tick < l.end_tick)")(lambda s, d: L.covered_ticks(T.standin(s, d, "S1"), L.regular_layout(s, 357, 3, 7)))
register("gap_runs", f"""WITH r AS ({USER_RUNS}), c AS (SELECT DISTINCT layout_id, unnest(range(start_tick, end_tick)) AS tick FROM r),
u AS (SELECT l.layout_id, t.tick FROM (SELECT DISTINCT layout_id FROM r) l CROSS JOIN range({HOURS}) t(tick) LEFT JOIN c ON c.layout_id = l.layout_id AND c.tick = t.tick WHERE c.tick IS NULL)
SELECT layout_id, CAST(min(tick) AS INTEGER) AS gap_start, CAST(max(tick) + 1 AS INTEGER) AS gap_end FROM (SELECT *, tick - row_number() OVER (PARTITION BY layout_id ORDER BY tick) AS g FROM u) GROUP BY layout_id, g""")(lambda s, d: L.gap_runs(event_layout(s, d, "user_id"), HOURS))
GRAM_SQL = f"SELECT layout_id, CAST(i AS INTEGER) AS i, CAST(lag AS INTEGER) AS d, CAST(count(*) AS DOUBLE) AS v FROM ({LAYOUT}), range({N}) a(i), range({RD}) b(lag) WHERE i >= start_tick AND i + lag < end_tick GROUP BY layout_id, i, lag"
register("gram_band", f"SELECT layout_id, CAST(i AS INTEGER) AS i, CAST(j - i AS INTEGER) AS d, CAST(sum(n) AS DOUBLE) AS v FROM (SELECT layout_id, n, i, unnest(range(i, end_tick)) AS j FROM (SELECT *, unnest(range(start_tick, end_tick)) AS i FROM ({TYPE_COUNTS}))) GROUP BY ALL")(lambda s, d: L.gram_band(event_layout(s, d, "event_type"), LONGEST - 1))
register("normal_band", f"SELECT layout_id, i, d, sum(v) AS v FROM (SELECT * FROM ({GRAM_SQL}) UNION ALL SELECT 'rd7-s3', CAST(i AS INTEGER), 0, 2.0 + CASE WHEN i IN (0, {N - 1}) THEN 1.0 ELSE 2.0 END FROM range({N}) r(i) UNION ALL SELECT 'rd7-s3', CAST(i AS INTEGER), 1, -1.0 FROM range({N - 1}) r(i)) GROUP BY ALL")(lambda s, d: L.normal_band(L.regular_layout(s, N, RD, SHIFT), N))
register("perturb_reports", f"SELECT entity, layout_id, report_id, start_tick, end_tick, y + CASE WHEN report_id % 3 = 0 THEN 10 ELSE 0 END AS y FROM ({REPORTS})")(lambda s, d: L.perturb(daily_reports(s, d), 3, 10.0))
_MONTHS = "SELECT '{0}' AS source, date_diff('day', DATE '1995-01-02', CAST(date_trunc('{0}', o_orderdate) AS DATE)) AS start_tick, date_diff('day', DATE '1995-01-02', CAST(date_trunc('{0}', o_orderdate) + INTERVAL {1} MONTH AS DATE)) AS end_tick, CAST(count(*) AS DOUBLE) AS y FROM orders GROUP BY ALL"
_UNION = f"SELECT source, CAST(start_tick AS INTEGER) AS start_tick, CAST(end_tick AS INTEGER) AS end_tick, y FROM ({_MONTHS.format('month', 1)} UNION ALL {_MONTHS.format('quarter', 3)})"


def month_quarter(spark, d):
    o = T.load(spark, d, "orders", ["o_orderdate"])
    return L.union_sources([L.month_reports(o, "o_orderdate", u, "1995-01-02") for u in ("month", "quarter")])


register("multi_source_union", _UNION)(month_quarter)


@register("valid_reports", f"SELECT entity, report_id, y FROM ({REPORTS}) WHERE report_id % 4 <> 0")
def valid_reports(spark, d):
    r = daily_reports(spark, d).withColumn("y", F.when(F.col("report_id") % 4 == 0, -F.col("y")).otherwise(F.col("y")))
    return L.valid_reports(r)[0].select("entity", "report_id", "y")


@register("worked_example", "SELECT * FROM (VALUES ('eq', 0, 0, 4, 4, NULL), ('eq', 1, 1, 5, 4, 1), ('eq', 2, 3, 5, 2, 2)) t(layout_id, report_id, start_tick, end_tick, rd, shift)")
def worked_example(spark, d):
    rows = spark.createDataFrame([("eq", 0, 0, 4), ("eq", 1, 1, 5), ("eq", 2, 3, 5)], "layout_id string, report_id long, start_tick int, end_tick int")
    return L.report_geometry(rows)


# ---- consistency


def with_duplicates(spark, d):
    r = daily_reports(spark, d).select("entity", "report_id", "start_tick", "end_tick", "y")
    return r.unionByName(r.where("report_id = 0").withColumns({"report_id": F.lit(100).cast("long"), "y": F.col("y") + 70}))


_DUP = f"SELECT entity, report_id, start_tick, end_tick, y FROM ({REPORTS}) UNION ALL SELECT entity, 100, start_tick, end_tick, y + 70 FROM ({REPORTS}) WHERE report_id = 0"
register("conflict_duplicates", f"SELECT entity, start_tick, end_tick, count(*) AS copies, count(DISTINCT y) AS values, avg(y) AS y_mean FROM ({_DUP}) GROUP BY ALL HAVING count(DISTINCT y) > 1")(lambda s, d: K.detect_conflicts(with_duplicates(s, d)))
register("merge_duplicates", f"SELECT entity, start_tick, end_tick, avg(y) AS y, count(*) AS copies FROM ({_DUP}) GROUP BY ALL")(lambda s, d: K.merge_duplicates(with_duplicates(s, d)))
register("duplicate_reports", f"SELECT a.entity, a.report_id AS a, b.report_id AS b, b.y - a.y AS difference FROM ({_DUP}) a JOIN ({_DUP}) b USING (entity, start_tick, end_tick) WHERE a.report_id < b.report_id AND a.y <> b.y")(lambda s, d: K.duplicate_reports(with_duplicates(s, d)))
register("reconcile_duplicates", f"SELECT entity, report_id, start_tick, end_tick, {Q.r('avg(y) OVER (PARTITION BY entity, start_tick, end_tick)')} AS y, true AS was_conflict FROM ({_DUP})")(lambda s, d: K.reconcile(with_duplicates(s, d)).select("entity", "report_id", "start_tick", "end_tick", C.six(F.col("y")).alias("y"), "was_conflict"))


def hierarchy(spark, d, by: float = 30.0):
    r = L.aggregate_reports(daily(spark, d), L.regular_layout(spark, 14, 7, 7)).select("entity", "report_id", "start_tick", "end_tick", "y")
    return r.unionByName(r.groupBy("entity").agg(F.sum("y").alias("y")).select("entity", F.lit(2).cast("long").alias("report_id"), F.lit(0).alias("start_tick"), F.lit(14).alias("end_tick"), (F.col("y") + by).alias("y")))


_WEEKS = Q.reports(Q.S4, Q.regular(14, 7, 7))
register("reconcile_hierarchy", f"SELECT entity, report_id, {Q.r('y')} AS y FROM (SELECT entity, report_id, y + 10 AS y FROM ({_WEEKS}) UNION ALL SELECT entity, 2, sum(y) + 20 FROM ({_WEEKS}) GROUP BY entity)")(lambda s, d: K.reconcile(hierarchy(s, d)).select("entity", "report_id", C.six(F.col("y")).alias("y")))
register("reconcile_consistent", f"SELECT entity, report_id, y, false AS was_conflict FROM (SELECT entity, report_id, y FROM ({_WEEKS}) UNION ALL SELECT entity, 2, sum(y) FROM ({_WEEKS}) GROUP BY entity)")(lambda s, d: K.reconcile(hierarchy(s, d, 0.0)).select("entity", "report_id", "y", "was_conflict"))
register("conflict_candidates", f"SELECT 'S4' AS entity, 2 AS outer_id, i AS inner_id FROM range(2) r(i)")(lambda s, d: K.conflict_candidates(hierarchy(s, d, -100000.0)))


@register("rank_by_layout", f"""WITH RECURSIVE r AS ({RANDOM_SQL}), e AS (SELECT layout_id, start_tick AS a, end_tick AS b FROM r UNION SELECT layout_id, end_tick, start_tick FROM r),
reach AS (SELECT DISTINCT layout_id, a AS node, a AS to_node FROM e UNION SELECT reach.layout_id, reach.node, e.b FROM reach JOIN e ON e.layout_id = reach.layout_id AND e.a = reach.to_node),
c AS (SELECT layout_id, node, min(to_node) AS component FROM reach GROUP BY ALL), g AS (SELECT layout_id, count(*) AS nodes, count(DISTINCT component) AS parts FROM c GROUP BY ALL)
SELECT layout_id AS entity, m, nodes, parts, nodes - parts AS rank, nodes - parts = m AS full_rank FROM g JOIN (SELECT layout_id, count(*) AS m FROM r GROUP BY ALL) USING (layout_id)""")
def rank_by_layout(spark, d):
    return K.rank_of(_RAND(spark).select(F.col("layout_id").alias("entity"), "report_id", "start_tick", "end_tick", F.lit(0.0).alias("y")))


_VERS = f"SELECT entity, start_tick, end_tick, v AS version, y + 10 * v AS y FROM ({REPORTS}), range(1, 4) g(v)"


def versions(spark, d):
    v = spark.range(1, 4).select(F.col("id").alias("version"))
    return daily_reports(spark, d).crossJoin(F.broadcast(v)).select("entity", "start_tick", "end_tick", "version", (F.col("y") + 10 * F.col("version")).alias("y"))


register("latest_revision", f"SELECT * FROM ({_VERS}) WHERE version = 2")(lambda s, d: K.latest_revision(versions(s, d), 2))


@register("asof_revision", f"SELECT p.event_type AS entity, CAST(p.at AS BIGINT) AS at, r.y FROM (SELECT event_type, 7 * (i + 1) AS at FROM (SELECT DISTINCT event_type FROM events), range(4) g(i)) p ASOF LEFT JOIN (SELECT entity, CAST(tick AS BIGINT) AS at, value AS y FROM ({Q.TYPES}) WHERE tick % 5 = 0) r ON p.event_type = r.entity AND p.at >= r.at")
def asof_revision(spark, d):
    s = T.panel(spark, d, "event_type")
    revs = s.where("tick % 5 = 0").select("entity", F.col("tick").cast("long").alias("version"), F.col("value").alias("y"))
    probes = s.select("entity").distinct().crossJoin(F.broadcast(spark.range(4))).select("entity", ((F.col("id") + 1) * 7).alias("at"))
    return K.as_of(probes, revs)


# ---- spectra

_SPEC4 = Q.spectrum(Q.S4, N)
register("dct_daily", f"SELECT entity, k, {Q.r('coef')} AS coef FROM ({_SPEC4})")(lambda s, d: S.dct_long(daily(s, d), N).withColumn("coef", C.six(F.col("coef"))))
register("dct_udf_daily", f"SELECT entity, k, {Q.r('coef')} AS coef FROM ({_SPEC4})")(lambda s, d: S.spectrum(daily(s, d)).withColumn("coef", C.six(F.col("coef"))))
register("dct_agg_daily", f"SELECT entity, k, {Q.r('coef')} AS coef FROM ({_SPEC4})")(lambda s, d: daily(s, d).groupBy("entity").agg(V.spectrum_agg("tick", "value").alias("s")).select("entity", F.posexplode("s").alias("k", "coef")).withColumn("coef", C.six(F.col("coef"))))
register("dct_weekly", f"SELECT entity, k, {Q.r('coef')} AS coef FROM ({Q.spectrum(Q.S5, 357)})")(lambda s, d: S.spectrum(T.standin(s, d, "S5")).withColumn("coef", C.six(F.col("coef"))))
register("idct_roundtrip", f"SELECT entity, tick, {Q.r('value')} AS value FROM ({Q.S3})")(lambda s, d: V.unpack(V.pack(T.standin(s, d, "S3")).select("entity", V.idct(V.dct("values")).alias("values"))).withColumn("value", C.six(F.col("value"))))
#: The axis of a day: the hours of the day in which events fall.
DAY = 24
DAY_SQL = "SELECT DISTINCT hour(ts) AS h FROM events"


def hours_of_day(spark: SparkSession, d: str) -> DataFrame:
    return T.load(spark, d, "events", ["ts"]).select(F.hour("ts").alias("tick")).distinct()


register("dct_dictionary", f"SELECT CAST(k AS INTEGER) AS k, CAST(t AS INTEGER) AS tick, {Q.r(Q.basis('k', 't', DAY))} AS phi FROM ({DAY_SQL}) a(k), ({DAY_SQL}) b(t)")(lambda s, d: S.dictionary_over(hours_of_day(s, d), DAY).withColumn("phi", C.six(F.col("phi"))))


@register("dct_orthogonality", f"SELECT CAST(a AS INTEGER) AS a, CAST(b AS INTEGER) AS b, CASE WHEN a = b THEN 1.0 ELSE 0.0 END AS dot FROM ({DAY_SQL}) x(a), ({DAY_SQL}) y(b)")
def dct_orthogonality(spark, d):
    p = S.dictionary_over(hours_of_day(spark, d), DAY)
    x, y = p.alias("x"), p.alias("y")
    return x.join(y, F.col("x.tick") == F.col("y.tick")).groupBy(F.col("x.k").alias("a"), F.col("y.k").alias("b")).agg(F.sum(F.col("x.phi") * F.col("y.phi")).alias("v")).select("a", "b", C.six(F.col("v")).alias("dot"))


_EMB = "SELECT CAST(vec_id AS VARCHAR) AS entity, CAST(t AS INTEGER) AS tick, CAST(embedding[t + 1] AS DOUBLE) AS value FROM embeddings, range(64) g(t)"


@register("dct_embeddings", f"SELECT entity, k, {Q.r('coef')} AS coef FROM ({Q.spectrum(_EMB, 64)})")
def dct_embeddings(spark, d):
    e = T.load(spark, d, "embeddings", ["vec_id", "embedding"])
    s = e.select(F.col("vec_id").cast("string").alias("entity"), V.dct(F.col("embedding").cast("array<double>")).alias("s"))
    return s.select("entity", F.posexplode("s").alias("k", "coef")).withColumn("coef", C.six(F.col("coef")))


_TOP = "SELECT entity, k, coef FROM (SELECT *, row_number() OVER (PARTITION BY entity ORDER BY abs(coef) DESC, k) AS r FROM ({})) WHERE r <= ceil({} * 0.1 - 1e-9)"
_COMPACT = "SELECT entity, CAST(t AS INTEGER) AS tick, {} AS value FROM ({}), range({}) g(t) GROUP BY entity, t"
register("top_coefficients", f"SELECT entity, k, {Q.r('coef')} AS coef FROM ({_TOP.format(_SPEC4, N)})")(lambda s, d: S.top_coefficients(S.dct_long(daily(s, d), N), 0.1).withColumn("coef", C.six(F.col("coef"))))
register("compact_top10", _COMPACT.format(Q.r(f"sum(coef * {Q.basis('k', 't', N)})"), _TOP.format(_SPEC4, N), N))(lambda s, d: S.compact(daily(s, d), 0.1, N).select("entity", "tick", C.six(F.col("value")).alias("value")))
register("compact_udf", _COMPACT.format(Q.r(f"sum(coef * {Q.basis('k', 't', 357)})"), _TOP.format(Q.spectrum(Q.S5, 357), 357), 357))(lambda s, d: V.unpack(V.pack(T.standin(s, d, "S5")).select("entity", V.dct_compact("values", F.lit(0.1)).alias("values"))).withColumn("value", C.six(F.col("value"))))
_CURVE = "SELECT entity, row_number() OVER w AS rank, sum(coef * coef) OVER (w ROWS UNBOUNDED PRECEDING) / sum(coef * coef) OVER (PARTITION BY entity) AS share FROM ({}) WINDOW w AS (PARTITION BY entity ORDER BY abs(coef) DESC, k)"
register("energy_curve", f"SELECT entity, rank, {Q.r('share')} AS share FROM ({_CURVE.format(_SPEC4)})")(lambda s, d: S.energy_curve(S.dct_long(daily(s, d), N)).withColumn("share", C.six(F.col("share"))))
register("energy_fraction", f"SELECT entity, {Q.r('share')} AS energy FROM ({_CURVE.format(f'SELECT * FROM ({Q.spectrum(Q.S5, 357)}) WHERE k > 0')}) WHERE rank = 36")(lambda s, d: S.energy_fraction(S.spectrum(T.standin(s, d, "S5"))).withColumn("energy", C.six(F.col("energy"))))
register("dominant_periods", f"SELECT entity, rank, k, {Q.r('714.0 / k')} AS period FROM (SELECT *, row_number() OVER (PARTITION BY entity ORDER BY abs(coef) DESC, k) AS rank FROM ({Q.spectrum(Q.S5, 357)}) WHERE k > 0) WHERE rank <= 3")(lambda s, d: S.dominant_periods(S.spectrum(T.standin(s, d, "S5")), 357).withColumn("period", C.six(F.col("period"))))
_ROUGH = f"SELECT entity, sum(v * v) AS rough FROM (SELECT entity, value - lag(value) OVER (PARTITION BY entity ORDER BY tick) AS v FROM ({Q.S5})) GROUP BY entity"


@register("roughness_time_vs_freq", f"SELECT entity, {Q.r('rough', 3)} AS by_time, {Q.r('rough', 3)} AS by_frequency, {Q.r('rough', 3)} AS by_array FROM ({_ROUGH})")
def roughness_time_vs_freq(spark, d):
    s = T.standin(spark, d, "S5")
    a, b = S.roughness(s), S.roughness_by_frequency(S.spectrum(s), 357).withColumnRenamed("rough", "f")
    c = V.pack(s).select("entity", C.roughness(F.col("values")).alias("g"))
    return a.join(b, "entity").join(c, "entity").select("entity", C.rounded(F.col("rough"), 3).alias("by_time"), C.rounded(F.col("f"), 3).alias("by_frequency"), C.rounded(F.col("g"), 3).alias("by_array"))


register("lag1_corr", f"SELECT entity, {Q.r('corr(value, before)')} AS lag1 FROM (SELECT *, lag(value) OVER (PARTITION BY entity ORDER BY tick) AS before FROM ({Q.S5})) WHERE before IS NOT NULL GROUP BY entity")(lambda s, d: S.lag1_corr(T.standin(s, d, "S5")).withColumn("lag1", C.six(F.col("lag1"))))


@register("recommend_method", "SELECT * FROM (VALUES ('S4', 'bp_nn'), ('S5', 'bp_nns'), ('signed', 'bp')) t(entity, method)")
def recommend_method(spark, d):
    s4, s5 = daily(spark, d), T.standin(spark, d, "S5")
    signed = s4.select(F.lit("signed").alias("entity"), "tick", (F.col("value") - 1e6).alias("value"))
    return S.recommend(S.profile(s4.unionByName(signed), N)).unionByName(S.recommend(S.profile(s5, 357)))


# ---- solvers

register("bp_daily", Q.iterated(REPORTS, N, STARTS, ENDS, "bp"))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, "bp", impl="direct")))
register("bp_fast_daily", Q.iterated(REPORTS, N, STARTS, ENDS, "bp"))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, "bp")))
register("bp_nn_daily", Q.iterated(REPORTS, N, STARTS, ENDS, "bp_nn", lam=0.0))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, "bp_nn")))
register("bp_nn_direct_daily", Q.iterated(REPORTS, N, STARTS, ENDS, "bp_nn", lam=0.0))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, "bp_nn", impl="direct")))
register("bp_nn_rho2", Q.iterated(REPORTS, N, STARTS, ENDS, "bp_nn", lam=0.0, rho=2.0))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, "bp_nn", rho=2.0)))
register("bp_nns_daily", Q.iterated(REPORTS, N, STARTS, ENDS, "bp_nns"))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N)))
register("bp_nns_rows_daily", Q.iterated(REPORTS, N, STARTS, ENDS, "bp_nns"))(lambda s, d: estimate(disaggregate_rows(daily_reports(s, d), N)))
register("bp_nns_direct_daily", Q.iterated(REPORTS, N, STARTS, ENDS, "bp_nns"))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, impl="direct")))
register("bp_nns_lam_rho", Q.iterated(REPORTS, N, STARTS, ENDS, "bp_nns", lam=0.5, rho=2.0))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, lam=0.5, rho=2.0)))
register("bp_nns_core_daily", Q.iterated(REPORTS, N, STARTS, ENDS, "bp_nns"))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, kind="core")))
register("bp_nns_gradient_daily", Q.iterated(REPORTS, N, STARTS, ENDS, "bp_nns", steps=300))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, kind="gradient", max_iter=300)))
register("bp_nns_output_r", Q.iterated(REPORTS, N, STARTS, ENDS, "bp_nns", output="r"))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, output="r")))
_TYPE_REPORTS = Q.reports(Q.TYPES, LAYOUT)
register("panel_solve", Q.iterated(_TYPE_REPORTS, N, STARTS, ENDS, "bp_nns"))(lambda s, d: estimate(disaggregate(L.aggregate_reports(T.panel(s, d, "event_type"), L.regular_layout(s, N, RD, SHIFT)), N)))


_MAPS = Q.linear_maps(STARTS, ENDS, N)
register("ls_min_daily", Q.linear(REPORTS, _MAPS["ls_min"]))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, "ls_min")))
register("bp_l2_daily", Q.linear(REPORTS, _MAPS["ls_min"]))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, "bp_l2")))
register("ls_smooth_daily", Q.linear(REPORTS, _MAPS["ls_smooth"]))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, "ls_smooth")))
register("ls_periodic_daily", Q.linear(REPORTS, _MAPS["ls_periodic"]))(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, "ls_periodic", period=7)))
register("ls_min_disjoint", f"SELECT s.entity, s.tick, {Q.r('coalesce(r.y / 2, 0)', 3)} AS x_hat FROM ({Q.S4}) s LEFT JOIN ({Q.reports(Q.S4, Q.regular(N, 2, 7))}) r ON s.tick >= r.start_tick AND s.tick < r.end_tick")(lambda s, d: estimate(disaggregate(daily_reports(s, d, 2, 7), N, "ls_min")))
register("uniform_daily", f"SELECT s.entity, s.tick, {Q.r('coalesce(avg(r.y / 7), 0)', 3)} AS x_hat FROM ({Q.S4}) s LEFT JOIN ({REPORTS}) r ON s.tick >= r.start_tick AND s.tick < r.end_tick GROUP BY ALL")(lambda s, d: estimate(disaggregate(daily_reports(s, d), N, "uniform")))
for _meth in ("bp", "ls_min"):
    register(f"identity_{_meth}", f"SELECT entity, tick, {Q.r('value', 3)} AS x_hat FROM ({Q.S4})")(lambda s, d, m=_meth: estimate(disaggregate(daily_reports(s, d, 1, 1), N, m)))
register("bp_nns_segmented", None)(lambda s, d: estimate(segmented(L.aggregate_reports(T.standin(s, d, "S3"), L.regular_layout(s, 720, 12, 6)), 720, 240, 24, max_iter=300)))


def _sql(fn):
    return lambda s, d: estimate(fn(daily_reports(s, d), N, STARTS.tolist(), ENDS.tolist(), steps=1000))


register("sql_solve_bp", Q.iterated(REPORTS, N, STARTS, ENDS, "bp", steps=1000))(_sql(sqlsolve.bp_sql))
register("sql_solve_bp_nns", Q.iterated(REPORTS, N, STARTS, ENDS, "bp_nns", steps=1000))(_sql(sqlsolve.bp_nns_sql))


@register("udtf_solve", Q.iterated(_TYPE_REPORTS, N, STARTS, ENDS, "bp_nns"))
def udtf_solve(spark, d):
    V.register(spark)
    L.aggregate_reports(T.panel(spark, d, "event_type"), L.regular_layout(spark, N, RD, SHIFT)).select("entity", "start_tick", "end_tick", "y").createOrReplaceTempView("fg_reports")
    return estimate(spark.sql(f"SELECT * FROM disaggregate_tvf(TABLE(SELECT * FROM fg_reports) PARTITION BY entity ORDER BY (start_tick), 'bp_nns', {N})"))


@register("udtf_layout", f"SELECT report_id, start_tick, end_tick FROM ({LAYOUT})")
def udtf_layout(spark, d):
    V.register(spark)
    return spark.sql(f"SELECT * FROM regular_layout_tvf({N}, {RD}, {SHIFT})")


@register("datasource_layout", f"SELECT * FROM ({REPORTS}) WHERE start_tick >= 6")
def datasource_layout(spark, d):
    """Sums of the daily events over a layout that the data source makes."""
    from finegrain.sources import layout_source

    layout_source.register(spark)
    layout = spark.read.format("report_layout").options(n=N, rd=RD, shift=SHIFT, parts=3, pushdown=layout_source.can_push(spark)).load().where("start_tick >= 6")
    return L.aggregate_reports(daily(spark, d), layout)


# ---- certificates


@register("bp_feasibility_seasonal", "SELECT 'S5' AS entity, true AS reproduces, false AS was_conflict")
def bp_feasibility_seasonal(spark, d):
    r = L.aggregate_reports(T.standin(spark, d, "S5"), L.regular_layout(spark, 357, 22, 7))
    s = solve_packed(pack_reports(r, 357), 357, ["bp"])
    return s.select("entity", (F.col("res_reports") < 1e-6).alias("reproduces"), "was_conflict")


@register("bp_gap_flags", "SELECT 'S4' AS entity, true AS dual_feasible, true AS no_gap, 3000 AS iterations")
def bp_gap_flags(spark, d):
    s = solve_packed(pack_reports(daily_reports(spark, d), N), N, ["bp"], certify=True)
    c = F.col("certificate")
    return s.select("entity", (c["dual_bound"] <= 1 + 1e-6).alias("dual_feasible"), (c["gap"] < 1e-4).alias("no_gap"), "iterations")


_KKT = ("feasible", "dual_bound", "l1_gap", "sign", "complementary", "force")


def _kkt(packed, n, method):
    c = F.col("certificate")
    return solve_packed(packed, n, [method], certify=True).select("entity", "method", *[(c[k] <= (1 + 1e-6 if k == "dual_bound" else 1e-3)).alias(k) for k in _KKT])


_TRUE = ", ".join(f"true AS {k}" for k in _KKT)
register("nns_kkt_flags", f"SELECT 'S4' AS entity, 'bp_nns' AS method, {_TRUE}")(lambda s, d: _kkt(pack_reports(daily_reports(s, d), N), N, "bp_nns"))
register("nn_kkt_flags", f"SELECT 'S4' AS entity, 'bp_nn' AS method, {_TRUE}")(lambda s, d: _kkt(pack_reports(daily_reports(s, d), N), N, "bp_nn"))
register("panel_solve_flags", f"SELECT DISTINCT event_type AS entity, 'bp_nns' AS method, {_TRUE} FROM events")(lambda s, d: _kkt(pack_reports(L.aggregate_reports(T.panel(s, d, "event_type"), L.regular_layout(s, N, RD, SHIFT)), N), N, "bp_nns"))


@register("objective_order", "SELECT 'S4' AS entity, true AS below_truth, true AS below_ls_min")
def objective_order(spark, d):
    s = solve_packed(pack_reports(daily_reports(spark, d), N), N, ["bp", "ls_min"]).groupBy("entity").pivot("method", ["bp", "ls_min"]).agg(F.first("objective"))
    truth = S.dct_long(daily(spark, d), N).groupBy("entity").agg(C.l1(F.col("coef")).alias("truth"))
    return s.join(truth, "entity").select("entity", (F.col("bp") <= F.col("truth") + 1e-6).alias("below_truth"), (F.col("bp") <= F.col("ls_min") + 1e-6).alias("below_ls_min"))


@register("diagnostics", "SELECT 'S4' AS entity, m AS method, CASE WHEN m = 'ls_smooth' THEN 0 ELSE 3000 END AS iterations, false AS was_conflict FROM (VALUES ('bp'), ('bp_nn'), ('bp_nns'), ('ls_smooth')) t(m)")
def diagnostics(spark, d):
    from finegrain.operators.solve import diagnostics as diag

    return diag(solve_packed(pack_reports(daily_reports(spark, d), N), N, ["bp", "bp_nn", "bp_nns", "ls_smooth"])).select("entity", "method", "iterations", "was_conflict")


# ---- measures (on estimates that SQL can restate: means over covering reports)

_UNI = f"SELECT s.entity, 'uniform' AS method, s.tick, coalesce(avg(r.y / 7), 0) AS x_hat, s.value FROM ({Q.S4}) s LEFT JOIN ({REPORTS}) r ON s.tick >= r.start_tick AND s.tick < r.end_tick GROUP BY ALL"
_MIN = f"SELECT s.entity, 'ls_min' AS method, s.tick, coalesce(any_value(r.y) / 7, 0) AS x_hat, s.value FROM ({Q.S4}) s LEFT JOIN ({Q.reports(Q.S4, Q.regular(N, 7, 7))}) r ON s.tick >= r.start_tick AND s.tick < r.end_tick GROUP BY ALL"


def uniform(spark, d):
    return disaggregate(daily_reports(spark, d), N, "uniform")


register("rmse_daily", f"SELECT entity, method, {Q.r('sqrt(avg((x_hat - value) * (x_hat - value)))')} AS rmse FROM ({_UNI}) GROUP BY ALL")(lambda s, d: M.rmse(uniform(s, d), daily(s, d)).withColumn("rmse", C.six(F.col("rmse"))))
register("rmse_agg_daily", f"SELECT entity, {Q.r('sqrt(avg((x_hat - value) * (x_hat - value)))')} AS rmse FROM ({_UNI}) GROUP BY entity")(lambda s, d: uniform(s, d).join(daily(s, d), ["entity", "tick"]).groupBy("entity").agg(V.rmse_agg("value", "x_hat").alias("rmse")).withColumn("rmse", C.six(F.col("rmse"))))
register("rmse_cogroup_daily", f"SELECT entity, {Q.r('sqrt(avg((x_hat - value) * (x_hat - value)))')} AS rmse FROM ({_UNI}) GROUP BY entity")(lambda s, d: M.evaluate_cogroup(uniform(s, d), daily(s, d)).withColumn("rmse", C.six(F.col("rmse"))))
register("tick_error", f"SELECT entity, tick, {Q.r('x_hat - value')} AS error FROM ({_UNI})")(lambda s, d: M.tick_error(uniform(s, d), daily(s, d)).select("entity", "tick", C.six(F.col("error")).alias("error")))
register("worst_tick", f"SELECT entity, method, tick, {Q.r('abs(x_hat - value)')} AS error FROM ({_UNI}) ORDER BY abs(x_hat - value) DESC, tick LIMIT 1")(lambda s, d: M.worst_tick(M.tick_error(uniform(s, d), daily(s, d))).withColumn("error", C.six(F.col("error"))))
register("error_quantiles", f"SELECT entity, method, {Q.r('quantile_cont(abs(x_hat - value), 0.5)')} AS q50, {Q.r('quantile_cont(abs(x_hat - value), 0.9)')} AS q90 FROM ({_UNI}) GROUP BY ALL")(lambda s, d: M.error_quantiles(M.tick_error(uniform(s, d), daily(s, d))).select("entity", "method", C.six(F.col("q50")).alias("q50"), C.six(F.col("q90")).alias("q90")))

#: The cells that measures are computed on: baselines on the daily series, which SQL can solve from their definitions.
MEASURED = ((2, 4, 7), (2, 3, 7, 9))
_PUB = Q.baseline_cells(Q.S4, N, *MEASURED)
_RED = f"SELECT dataset, rd, shift, CASE WHEN greatest(least, smooth) = 0 THEN 0 ELSE (least - smooth) / greatest(least, smooth) END AS red FROM ({_PUB})"


def measured(spark, d) -> DataFrame:
    """The same cells by the engine's distributed solve and packed errors."""
    return X.cells(daily(spark, d), N, MEASURED, ("ls_smooth", "ls_min", "uniform"))


def reds(spark, d) -> DataFrame:
    return M.red_cells(measured(spark, d), "ls_min", "ls_smooth", "dataset", "rd", "shift")


register("red_cells", f"SELECT dataset, rd, shift, {Q.r('red')} AS red FROM ({_RED})")(lambda s, d: reds(s, d).select("dataset", "rd", "shift", C.six(F.col("red")).alias("red")))
register("red_summary", f"SELECT dataset, {Q.r('100 * max(red)')} AS max_red, {Q.r('100 * avg(red)')} AS mean_red FROM ({_RED}) GROUP BY dataset")(lambda s, d: X.exp_summary(reds(s, d)).select("dataset", C.six(F.col("max_red")).alias("max_red"), C.six(F.col("mean_red")).alias("mean_red")))
_SIGN = "CASE WHEN red > 0.015 THEN 1 WHEN red < -0.015 THEN -1 ELSE 0 END"
_REG = "CASE WHEN shift > rd THEN 'gap' WHEN shift = rd THEN 'touch' ELSE 'overlap' END"
register("red_sign_map", f"SELECT dataset, rd, shift, {_REG} AS regime, {_SIGN} AS outcome FROM ({_RED})")(lambda s, d: X.exp_sign_map(reds(s, d)))
register("win_tie_loss", f"SELECT dataset, count(*) FILTER (WHERE {_SIGN} = 1) AS wins, count(*) FILTER (WHERE {_SIGN} = 0) AS ties, count(*) FILTER (WHERE {_SIGN} = -1) AS losses FROM ({_RED}) GROUP BY dataset")(lambda s, d: M.win_tie_loss(reds(s, d), 0.015, "dataset"))
register("gap_regime", f"SELECT dataset, {_REG} AS regime, {Q.r('avg(abs(red))')} AS mean_abs_red, count(*) AS cells FROM ({_RED}) GROUP BY ALL")(lambda s, d: X.exp_gap_regime(reds(s, d)).withColumn("mean_abs_red", C.six(F.col("mean_abs_red"))))
register("improvement_by_reports", f"SELECT dataset, CAST(({N} - rd) // shift + 1 AS BIGINT) AS m, rd, shift, {Q.r('100 * red')} AS improvement FROM ({_RED})")(lambda s, d: X.exp_by_reports(reds(s, d), N).select("dataset", F.col("m").cast("long").alias("m"), "rd", "shift", C.six(F.col("improvement")).alias("improvement")))
register("rmse_table", f"SELECT dataset, rd, shift, {Q.r('smooth')} AS ls_smooth, {Q.r('least')} AS ls_min, {Q.r('even')} AS uniform FROM ({_PUB})")(lambda s, d: M.rmse_table(measured(s, d), ["ls_smooth", "ls_min", "uniform"]).select("dataset", "rd", "shift", *[C.six(F.col(m)).alias(m) for m in ("ls_smooth", "ls_min", "uniform")]))
_LONG = " UNION ALL ".join(f"SELECT dataset, rd, shift, '{m}' AS method, {Q.r(c)} AS rmse FROM p" for m, c in (("ls_smooth", "smooth"), ("ls_min", "least"), ("uniform", "even")))
register("rank_methods", f"WITH p AS ({_PUB}) SELECT dataset, rd, shift, method, rank() OVER w AS place, dense_rank() OVER w AS dense FROM ({_LONG}) WINDOW w AS (PARTITION BY dataset, rd, shift ORDER BY rmse, method)")(lambda s, d: M.rank_methods(measured(s, d).withColumn("rmse", C.six(F.col("rmse"))), "dataset", "rd", "shift").drop("rmse", "m"))
register("best_cells", f"SELECT rd, shift, {Q.r('red')} AS red FROM ({_RED}) ORDER BY red DESC, rd, shift LIMIT 5")(lambda s, d: M.best_cells(reds(s, d), 5).select("rd", "shift", C.six(F.col("red")).alias("red")))
register("page_cells", f"SELECT rd, shift, {Q.r('red')} AS red FROM ({_RED}) ORDER BY rd, shift LIMIT 4 OFFSET 3")(lambda s, d: M.page(reds(s, d), ["rd", "shift"], 3, 4).select("rd", "shift", C.six(F.col("red")).alias("red")))
register("repeat_mean", f"SELECT dataset, rd, 'ls_smooth' AS method, {Q.r('avg(smooth)')} AS rmse, count(*) AS repeats FROM ({_PUB}) GROUP BY ALL")(lambda s, d: M.repeat_mean(measured(s, d).where("method = 'ls_smooth'"), "dataset", "rd").withColumn("rmse", C.six(F.col("rmse"))))
register("cost_model", f"""SELECT layout_id, m, rd_max, nnz, 2 * rd_max - 1 AS bandwidth, (2 * rd_max - 1) * (2 * rd_max - 1) * {HOURS} AS factor_ops, round({HOURS} * log2({HOURS}.0), 3) AS transform_ops, (2 * rd_max - 1) * {HOURS} AS solve_ops,
{HOURS} * (m + {3 * HOURS}) AS direct_step_ops, round(3000 * ({2 * HOURS} * log2({HOURS}.0) + 2 * nnz + (2 * rd_max - 1) * {HOURS}) + (2 * rd_max - 1) * (2 * rd_max - 1) * {HOURS}, 3) AS total_ops
FROM (SELECT layout_id, count(*) AS m, max(end_tick - start_tick) AS rd_max, sum(end_tick - start_tick)::BIGINT AS nnz FROM ({USER_RUNS}) GROUP BY layout_id)""")(lambda s, d: planner.cost_model(event_layout(s, d, "user_id"), HOURS))


# ---- experiments on the stand-in series: who wins, as flags that hold on every scale

@register("exp_cells_flags", "SELECT 'S5' AS dataset, 15 AS cells, true AS beats_least_norm_mostly, true AS never_far_behind_smooth, true AS wins_at_shift_1")
def exp_cells_flags(spark, d):
    c = X.cells(T.standin(spark, d, "S5"), 357).groupBy("dataset", "rd", "shift").pivot("method", ["bp_nns", "ls_smooth", "ls_min"]).agg(F.first("rmse"))
    n = F.count(F.lit(1))
    return c.groupBy("dataset").agg(n.cast("int").alias("cells"), (F.count_if(F.col("bp_nns") < F.col("ls_min")) >= 14).alias("beats_least_norm_mostly"), (F.max(F.col("bp_nns") / F.col("ls_smooth")) < 1.05).alias("never_far_behind_smooth"), F.every((F.col("shift") > 1) | (F.col("bp_nns") < F.col("ls_smooth"))).alias("wins_at_shift_1"))


_CELLS = "SELECT 'S5' AS dataset, concat('rd', rd, '-s', shift) AS cell, {} FROM (VALUES (2), (22), (42)) a(rd), (VALUES (1), (7), (13), (19), (25)) b(shift)"


def _solved_cells(spark, d, methods, **opt):
    """(solved rows, largest report) of the 15 cells of the weekly series, 3000 steps each."""
    r = L.aggregate_reports(T.standin(spark, d, "S5"), L.layout_grid(spark, 357, *L.G15)).withColumnRenamed("layout_id", "cell")
    top = r.groupBy("cell").agg(F.max("y").alias("top"))
    return solve_packed(pack_reports(r, 357, "cell"), 357, methods, keys=("cell",), **opt).join(top, "cell")


@register("exp_cells_kkt", _CELLS.format("m AS method, true AS feasible, true AS dual_feasible, true AS l1_tight, true AS sign_right, true AS complementary, true AS stationary") + ", (VALUES ('bp_nn'), ('bp_nns')) c(m)")
def exp_cells_kkt(spark, d):
    """The optimality conditions of both constrained methods hold in every cell, to a thousandth of its largest report."""
    s, c = _solved_cells(spark, d, ["bp_nn", "bp_nns"], certify=True), F.col("certificate")
    small = lambda k: c[k] <= 1e-3 * F.col("top")
    return s.select(F.col("entity").alias("dataset"), "cell", "method", small("feasible").alias("feasible"), (c["dual_bound"] <= 1 + 1e-6).alias("dual_feasible"), small("l1_gap").alias("l1_tight"), small("sign").alias("sign_right"), small("complementary").alias("complementary"), small("force").alias("stationary"))


@register("exp_cells_basic", _CELLS.format("true AS repeats_reports, true AS shorter_than_least_norm"))
def exp_cells_basic(spark, d):
    """The basic method repeats every report and its spectrum is shorter in L1 than that of the least-norm answer."""
    p = _solved_cells(spark, d, ["bp", "ls_min"]).groupBy("entity", "cell").pivot("method", ["bp", "ls_min"]).agg(F.first("objective").alias("o"), F.first("res_reports").alias("r"), F.first("top").alias("t"))
    return p.select(F.col("entity").alias("dataset"), "cell", (F.col("bp_r") <= 1e-6 * F.col("bp_t")).alias("repeats_reports"), (F.col("bp_o") <= F.col("ls_min_o") * (1 + 1e-9)).alias("shorter_than_least_norm"))


#: Numbers of random reports and repeats of the random-layout workload.
RANDOM_MS, RANDOM_REPEATS = list(range(20, 381, 10)), 20

register("exp_rmse_table")(lambda s, d: X.exp_rmse_table(T.standin(s, d, "S5"), 357))
register("exp_rmse_table_variants")(lambda s, d: X.exp_rmse_table(T.standin(s, d, "S5"), 357, methods=("bp", "bp_nn", "bp_nns", "ls_smooth", "ls_min")))
register("exp_grid_basic")(lambda s, d: X.exp_grid(T.standin(s, d, "S5"), 357, "bp", ["ls_smooth"]))
register("exp_grid_nonneg")(lambda s, d: X.exp_grid(T.standin(s, d, "S5"), 357, "bp_nn", ["ls_smooth"]))
register("exp_grid_final")(lambda s, d: X.exp_grid(T.standin(s, d, "S5"), 357, "bp_nns", ["ls_smooth", "ls_min"]))
register("exp_grid_panels")(lambda s, d: X.exp_grid(T.panel(s, d, "region_orders").unionByName(T.standin(s, d, "S2")), 343, "bp_nns", ["ls_smooth"]))
#: Seven data sets: the two weekly series and the five panels of regions.
register("exp_summary")(lambda s, d: X.exp_summary(X.exp_grid(T.standin(s, d, "S1").unionByName(T.standin(s, d, "S5")), 357, "bp_nns", ["ls_smooth"]).unionByName(X.exp_grid(T.panel(s, d, "region_orders"), 343, "bp_nns", ["ls_smooth"]))))
register("exp_rmse_table_s1")(lambda s, d: X.exp_rmse_table(T.standin(s, d, "S1"), 357))
register("exp_grid_basic_s1")(lambda s, d: X.exp_grid(T.standin(s, d, "S1"), 357, "bp", ["ls_smooth"]))
register("exp_grid_nonneg_s1")(lambda s, d: X.exp_grid(T.standin(s, d, "S1"), 357, "bp_nn", ["ls_smooth"]))
register("exp_grid_final_s1")(lambda s, d: X.exp_grid(T.standin(s, d, "S1"), 357, "bp_nns", ["ls_smooth", "ls_min"]))
register("exp_by_reports")(lambda s, d: X.exp_by_reports(X.exp_grid(T.standin(s, d, "S5"), 357, "bp_nns", ["ls_smooth"]), 357))
register("exp_random")(lambda s, d: X.exp_random(T.standin(s, d, "S5"), 357, RANDOM_MS, RANDOM_REPEATS))
register("exp_sign_map")(lambda s, d: X.exp_sign_map(X.exp_grid(T.standin(s, d, "S5"), 357, "bp_nns", ["ls_smooth"], L.G338)))
register("exp_gap_regime")(lambda s, d: X.exp_gap_regime(X.exp_grid(T.standin(s, d, "S5"), 357, "bp_nns", ["ls_smooth"], L.G338)))
register("exp_ablation")(lambda s, d: X.exp_ablation(X.cells(T.standin(s, d, "S5"), 357, L.G78, ("bp", "bp_nn", "bp_nns"))))
register("exp_headline")(lambda s, d: X.exp_headline(T.standin(s, d, "S5"), 357))
register("exp_norms")(lambda s, d: X.exp_norms(T.standin(s, d, "S5"), 357))
register("exp_conflict")(lambda s, d: X.exp_conflict(T.standin(s, d, "S1"), 357))
_CB = _COMPACT.format(f"sum(coef * {Q.basis('k', 't', 30)})", _TOP.format(_SPEC4, N), N)
register("exp_compaction", f"SELECT entity, {Q.r('sqrt(avg((c.value - s.value) * (c.value - s.value)))', 4)} AS rmse, {Q.r('sqrt(avg((c.value - s.value) * (c.value - s.value))) / stddev_pop(s.value)', 4)} AS relative FROM ({_CB}) c JOIN ({Q.S4}) s USING (entity, tick) GROUP BY entity")(lambda s, d: X.exp_compaction(daily(s, d), N).select("entity", C.rounded(F.col("rmse"), 4).alias("rmse"), C.rounded(F.col("relative"), 4).alias("relative")))


@register("exp_compaction_flags", "SELECT true AS compact_series_recovers_better")
def exp_compaction_flags(spark, d):
    both = X.exp_compaction(T.standin(spark, d, "S5"), 357).unionByName(X.exp_compaction(T.standin(spark, d, "S1"), 357))
    return both.agg((F.min(F.when(F.col("entity") == "S5", F.col("relative"))) * 2 < F.min(F.when(F.col("entity") == "S1", F.col("relative")))).alias("compact_series_recovers_better"))


@register("exp_norms_flags", "SELECT 'S5' AS entity, true AS l1_is_smaller, true AS l2_is_longer_in_l1")
def exp_norms_flags(spark, d):
    s = X.exp_norms(T.standin(spark, d, "S5"), 357)
    return s.groupBy("entity").agg((C.l1(F.col("l1")) < C.l1(F.col("l2"))).alias("l1_is_smaller"), (C.l2(F.col("l1")) >= C.l2(F.col("l2")) - 1e-6).alias("l2_is_longer_in_l1"))


_CALENDAR = " UNION ALL ".join(_MONTHS.format(u, k) for u, k in (("month", 1), ("quarter", 3), ("year", 12)))
_CALENDAR = f"SELECT source, CAST(start_tick AS INTEGER) AS start_tick, CAST(end_tick AS INTEGER) AS end_tick, {{}} FROM ({_CALENDAR}) WHERE start_tick >= 0 AND end_tick <= 730"


@register("month_to_week", _CALENDAR.format(Q.r("y", 2) + " AS y"))
def month_to_week(spark, d):
    """Months, quarters and years to days: every report's sum over the days that were recovered."""
    r = X.calendar_reports(T.load(spark, d, "orders", ["o_orderdate"]), 730, "1995-01-02")
    x = disaggregate(r.select(F.lit("orders").alias("entity"), "start_tick", "end_tick", "y"), 730, "bp")
    back = x.join(F.broadcast(r), (F.col("tick") >= F.col("start_tick")) & (F.col("tick") < F.col("end_tick"))).groupBy("source", "start_tick", "end_tick").agg(F.sum("x_hat").alias("y"))
    return back.withColumn("y", C.rounded(F.col("y"), 2))


@register("month_to_week_conflict", "SELECT 'orders' AS entity, true AS was_conflict, true AS reconciled")
def month_to_week_conflict(spark, d):
    """Years that contradict their months by 500: flagged, and the answer meets the reconciled sums."""
    r = X.calendar_reports(T.load(spark, d, "orders", ["o_orderdate"]), 730, "1995-01-02").withColumn("y", F.col("y") + F.when(F.col("source") == "year", 500).otherwise(0))
    rows = r.select(F.lit("orders").alias("entity"), F.monotonically_increasing_id().alias("report_id"), "start_tick", "end_tick", "y")
    s = solve_packed(pack_reports(rows, 730), 730, ["bp"])
    return s.select("entity", "was_conflict", (F.col("res_reports") < 1e-6).alias("reconciled"))


@register("exp_random_flags", "SELECT 'S5' AS dataset, 6 AS numbers, true AS final_beats_least_norm, true AS final_never_behind_smooth")
def exp_random_flags(spark, d):
    c = X.exp_random(T.standin(spark, d, "S5"), 357, [20, 80, 140, 200, 260, 380], 5).groupBy("dataset", "m").pivot("method", ["bp_nns", "ls_smooth", "ls_min"]).agg(F.first("rmse"))
    return c.groupBy("dataset").agg(F.count(F.lit(1)).cast("int").alias("numbers"), F.every(F.col("bp_nns") < F.col("ls_min")).alias("final_beats_least_norm"), F.every(F.col("bp_nns") <= 1.02 * F.col("ls_smooth")).alias("final_never_behind_smooth"))


@register("spanning_forest", f"SELECT entity, count(DISTINCT (start_tick, end_tick)) AS reports FROM ({_DUP}) GROUP BY entity")
def spanning_forest(spark, d):
    return K.spanning_forest(with_duplicates(spark, d)).groupBy("entity").agg(F.count(F.lit(1)).alias("reports"))


@register("rejected_reports", f"SELECT entity, CAST(2 AS BIGINT) AS rejected, 30 AS ticks FROM ({REPORTS}) GROUP BY entity")
def rejected_reports(spark, d):
    r = daily_reports(spark, d).withColumn("y", F.when(F.col("report_id") % 5 > 0, F.col("y")))
    return solve_packed(pack_reports(r, N), N, ["ls_min"]).select("entity", "rejected", F.size("values").alias("ticks"))


register("exp_month_to_week")(lambda s, d: X.exp_month_to_week(T.load(s, d, "orders", ["o_orderdate"]), 730, "1995-01-02"))
