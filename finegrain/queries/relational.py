"""Queries for the relational rows of the inventory: filters, joins, aggregations, windows, sorts, sets, functions, sources."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from finegrain.functions import columns as C
from finegrain.functions import vector as V
from finegrain.operators import layouts as L
from finegrain.operators import spectrum as S
from finegrain.operators import timeline as T
from finegrain.queries import sqltext as Q
from finegrain.queries.registry import LAYOUT, N, ORACLES, RD, REPORTS, SHIFT, TYPE_RUNS, USER_RUNS, daily, daily_reports, event_layout, register
from finegrain.sources import io
from finegrain.sources.checkpoint import fresh

R6 = Q.r
_USERS = ORACLES["panel_user_daily"]


def six(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: C.six(F.col(n)) for n in names})


def scratch(spark: SparkSession, tag: str) -> str:
    return fresh(spark, "scratch", tag)


# ---- projections, filters, predicates

register("p_to_reports", f"SELECT entity, report_id, start_tick, end_tick, y, CAST(NULL AS VARCHAR) AS source FROM ({REPORTS})")(
    lambda s, d: L.to_reports(daily_reports(s, d).select(F.col("entity").alias("place"), F.col("report_id").alias("no"), F.col("start_tick").cast("long").alias("a"), F.col("end_tick").alias("b"), "y"), {"place": "entity", "no": "report_id", "a": "start_tick", "b": "end_tick"}))
register("p_tick_of", "SELECT o_orderkey, CAST(floor(date_diff('day', DATE '1995-01-02', CAST(o_orderdate AS DATE)) / 7.0) AS INTEGER) AS tick FROM orders")(lambda s, d: io.load(s, d, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", C.tick_of(F.col("o_orderdate"), "1995-01-02").alias("tick")))
register("p_between_ticks", f"SELECT * FROM ({Q.S1}) WHERE tick >= 100 AND tick < 150")(lambda s, d: T.between_ticks(T.standin(s, d, "S1"), 100, 150))
register("p_scan_filter", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1996-02-01' AND l_returnflag = 'R'")(
    lambda s, d: io.load(s, d, "lineitem").where("l_shipdate >= TIMESTAMP_NTZ '1996-01-01' AND l_shipdate < TIMESTAMP_NTZ '1996-02-01' AND l_returnflag = 'R'").select("l_orderkey", "l_quantity"))
register("p_filter_entities", f"SELECT entity, sum(value) AS total FROM ({Q.TYPES}) WHERE entity IN ('click', 'view', 'purchase', 'search', 'login') AND entity LIKE '%i%' GROUP BY entity")(lambda s, d: T.filter_entities(T.panel(s, d, "event_type"), ["click", "view", "purchase", "search", "login"], "%i%").groupBy("entity").agg(F.sum("value").alias("total")))
register("p_regime", "SELECT rd, shift, CASE WHEN shift > rd THEN 'gap' WHEN shift = rd THEN 'touch' ELSE 'overlap' END AS regime, shift > rd AS is_gap FROM (SELECT CAST(a AS INTEGER) AS rd, CAST(b AS INTEGER) AS shift FROM range(1, 9) x(a), range(1, 9) y(b))")(
    lambda s, d: s.range(1, 9).select(F.col("id").cast("int").alias("rd")).crossJoin(s.range(1, 9).select(F.col("id").cast("int").alias("shift"))).select("rd", "shift", C.regime(F.col("rd"), F.col("shift")).alias("regime"), C.is_gap(F.col("rd"), F.col("shift")).alias("is_gap")))
register("p_interval_predicates", f"SELECT a.report_id AS a, b.report_id AS b, a.start_tick < b.end_tick AND b.start_tick < a.end_tick AS overlaps, a.start_tick <= b.start_tick AND b.end_tick <= a.end_tick AS contains FROM ({LAYOUT}) a, ({LAYOUT}) b")(
    lambda s, d: (lambda a, b: a.crossJoin(b).select(F.col("a.report_id").alias("a"), F.col("b.report_id").alias("b"), C.overlaps(F.col("a.start_tick"), F.col("a.end_tick"), F.col("b.start_tick"), F.col("b.end_tick")).alias("overlaps"), C.contains(F.col("a.start_tick"), F.col("a.end_tick"), F.col("b.start_tick"), F.col("b.end_tick")).alias("contains")))(L.regular_layout(s, N, RD, SHIFT).alias("a"), L.regular_layout(s, N, RD, SHIFT).alias("b")))
register("p_hash_sample", "SELECT o_orderkey FROM orders WHERE CAST(concat('0x', substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 8)) AS BIGINT) / 4294967296.0 < 0.1")(lambda s, d: T.hash_sample(io.load(s, d, "orders", ["o_orderkey"]), "o_orderkey", 0.1))

# ---- joins

register("j_with_dims", "SELECT r_name, n_name, count(*) AS orders, round(sum(o_totalprice), 2) + 0.0 AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")(
    lambda s, d: T.with_dims(s, d, io.load(s, d, "orders", ["o_custkey", "o_totalprice"])).groupBy("r_name", "n_name").agg(F.count(F.lit(1)).alias("orders"), C.rounded(F.sum("o_totalprice"), 2).alias("total")))
register("j_series_by_layout", f"SELECT l.layout_id, s.entity, count(*) AS pairs, sum(s.value) AS total FROM ({LAYOUT}) l JOIN (SELECT *, 'rd7-s3' AS layout_id FROM ({Q.TYPES})) s USING (layout_id) GROUP BY ALL")(
    lambda s, d: T.panel(s, d, "event_type").withColumn("layout_id", F.lit("rd7-s3")).join(L.regular_layout(s, N, RD, SHIFT).hint("shuffle_hash"), "layout_id").groupBy("layout_id", "entity").agg(F.count(F.lit(1)).alias("pairs"), F.sum("value").alias("total")))
register("j_densify", f"SELECT entity, tick, value FROM ({Q.TYPES})")(lambda s, d: T.panel(s, d, "event_type"))
register("j_compare_sources", f"SELECT coalesce(a.tick, b.tick) AS tick, a.value AS first, b.value AS second FROM (SELECT * FROM ({Q.S4}) WHERE tick < 20) a FULL JOIN (SELECT * FROM ({Q.S4}) WHERE tick >= 10) b ON a.tick = b.tick")(
    lambda s, d: daily(s, d).where("tick < 20").select("tick", F.col("value").alias("first")).join(daily(s, d).where("tick >= 10").select("tick", F.col("value").alias("second")), "tick", "full"))
register("j_theta", f"SELECT a.report_id AS a, b.report_id AS b FROM ({REPORTS}) a JOIN ({REPORTS}) b ON a.y < b.y AND a.start_tick > b.end_tick")(
    lambda s, d: (lambda r: r.alias("a").join(r.alias("b"), F.expr("a.y < b.y AND a.start_tick > b.end_tick")).select(F.col("a.report_id").alias("a"), F.col("b.report_id").alias("b")))(daily_reports(s, d)))
register("j_customers_without_orders", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")(lambda s, d: io.load(s, d, "customer", ["c_custkey"]).join(io.load(s, d, "orders", ["o_custkey"]), F.col("c_custkey") == F.col("o_custkey"), "left_anti"))
register("j_orders_of_small_parts", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE EXISTS (SELECT 1 FROM part WHERE p_partkey = l_partkey AND p_size <= 3)")(lambda s, d: io.load(s, d, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey"]).join(io.load(s, d, "part", ["p_partkey", "p_size"]).where("p_size <= 3"), F.col("l_partkey") == F.col("p_partkey"), "left_semi").select("l_orderkey", "l_linenumber"))

# ---- aggregations

register("g_moments", f"SELECT entity, count(*) AS n, sum(value) AS total, {R6('avg(value)')} AS mean, min(value) AS least, max(value) AS most, {R6('stddev_samp(value)')} AS sd FROM ({Q.TYPES}) GROUP BY entity")(
    lambda s, d: six(T.panel(s, d, "event_type").groupBy("entity").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"), F.avg("value").alias("mean"), F.min("value").alias("least"), F.max("value").alias("most"), F.stddev("value").alias("sd")), "mean", "sd"))
register("g_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, true AS close FROM events GROUP BY event_type")(
    lambda s, d: io.load(s, d, "events", ["event_type", "user_id"]).groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.approx_count_distinct("user_id", 0.02).alias("a")).select("event_type", "users", (F.abs(F.col("a") - F.col("users")) <= 0.1 * F.col("users")).alias("close")))
register("g_pack", f"SELECT entity, list(value ORDER BY tick) AS values FROM ({Q.TYPES}) GROUP BY entity")(lambda s, d: V.pack(T.panel(s, d, "event_type")).select("entity", "values"))
_RU = "SELECT event_type, user_id % 3 AS part, count(*) AS n, grouping(event_type) * 2 + grouping(user_id % 3) AS gid FROM events GROUP BY {}(event_type, user_id % 3)"
for _kind in ("rollup", "cube"):
    register(f"g_{_kind}", _RU.format(_kind))(lambda s, d, k=_kind: getattr(io.load(s, d, "events", ["event_type", "user_id"]).withColumn("part", F.col("user_id") % 3), k)("event_type", "part").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("gid")))


@register("g_grouping_sets", "SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderpriority), (o_orderstatus), ())")
def grouping_sets(spark, d):
    io.load(spark, d, "orders", ["o_orderpriority", "o_orderstatus"]).createOrReplaceTempView("fg_orders")
    return spark.sql("SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM fg_orders GROUP BY GROUPING SETS ((o_orderpriority), (o_orderstatus), ())")


register("g_quantiles", f"SELECT entity, {R6('quantile_cont(value, 0.25)')} AS q1, {R6('quantile_cont(value, 0.5)')} AS q2 FROM ({Q.TYPES}) GROUP BY entity")(lambda s, d: six(T.panel(s, d, "event_type").groupBy("entity").agg(F.percentile("value", F.lit(0.25)).alias("q1"), F.percentile("value", F.lit(0.5)).alias("q2")), "q1", "q2"))
register("g_regression", f"SELECT entity, {R6('regr_slope(value, tick)')} AS slope, {R6('corr(value, tick)')} AS corr FROM ({Q.TYPES}) GROUP BY entity")(lambda s, d: six(T.panel(s, d, "event_type").groupBy("entity").agg(F.regr_slope("value", "tick").alias("slope"), F.corr("value", "tick").alias("corr")), "slope", "corr"))
register("g_every_some", f"SELECT entity, bool_and(value >= 0) AS nonneg, bool_or(value > 80) AS high FROM ({Q.TYPES}) GROUP BY entity")(lambda s, d: T.panel(s, d, "event_type").groupBy("entity").agg(F.every(F.col("value") >= 0).alias("nonneg"), F.bool_or(F.col("value") > 80).alias("high")))
register("g_norms", f"SELECT entity, {R6('sum(abs(value))')} AS l1, {R6('sqrt(sum(value * value))')} AS l2, max(abs(value)) AS linf FROM ({Q.TYPES}) GROUP BY entity")(lambda s, d: six(T.panel(s, d, "event_type").groupBy("entity").agg(C.l1(F.col("value")).alias("l1"), C.l2(F.col("value")).alias("l2"), C.linf(F.col("value")).alias("linf")), "l1", "l2"))
register("g_rd_histogram", f"SELECT end_tick - start_tick AS rd, count(*) AS n FROM ({TYPE_RUNS}) GROUP BY rd")(lambda s, d: event_layout(s, d, "event_type").groupBy((F.col("end_tick") - F.col("start_tick")).alias("rd")).agg(F.count(F.lit(1)).alias("n")))
register("g_pivot", f"SELECT tick, max(value) FILTER (WHERE entity = 'click') AS click, max(value) FILTER (WHERE entity = 'view') AS view FROM ({Q.TYPES}) GROUP BY tick")(lambda s, d: T.panel(s, d, "event_type").groupBy("tick").pivot("entity", ["click", "view"]).agg(F.max("value")))

# ---- windows


def _w(rows: tuple[int, int] | None = None):
    w = Window.partitionBy("entity").orderBy("tick")
    return w if rows is None else w.rowsBetween(*rows)


register("w_lag_lead", f"SELECT entity, tick, lag(value) OVER w AS before, lead(value) OVER w AS after FROM ({Q.TYPES}) WINDOW w AS (PARTITION BY entity ORDER BY tick)")(lambda s, d: T.panel(s, d, "event_type").select("entity", "tick", F.lag("value").over(_w()).alias("before"), F.lead("value").over(_w()).alias("after")))
register("w_prefix_sums", f"SELECT entity, CAST(tick + 1 AS INTEGER) AS tick, sum(value) OVER (PARTITION BY entity ORDER BY tick) AS p FROM ({Q.TYPES}) UNION ALL SELECT DISTINCT entity, 0, 0.0 FROM ({Q.TYPES})")(lambda s, d: L.prefix_sums(T.panel(s, d, "event_type")))
register("w_moving_reports", f"SELECT entity, tick, sum(value) OVER (PARTITION BY entity ORDER BY tick ROWS BETWEEN CURRENT ROW AND 6 FOLLOWING) AS y FROM ({Q.TYPES})")(lambda s, d: T.panel(s, d, "event_type").select("entity", "tick", F.sum("value").over(_w((0, 6))).alias("y")))
register("w_moving_sparse", f"SELECT entity, tick, sum(value) OVER (PARTITION BY entity ORDER BY tick RANGE BETWEEN CURRENT ROW AND 6 FOLLOWING) AS y FROM ({Q.TYPES}) WHERE tick % 3 <> 1")(lambda s, d: T.panel(s, d, "event_type").where("tick % 3 <> 1").select("entity", "tick", F.sum("value").over(Window.partitionBy("entity").orderBy("tick").rangeBetween(0, 6)).alias("y")))
register("w_distribution", f"SELECT entity, tick, {R6('percent_rank() OVER w')} AS pr, {R6('cume_dist() OVER w')} AS cd, ntile(4) OVER w2 AS quarter FROM ({Q.TYPES}) WINDOW w AS (PARTITION BY entity ORDER BY value), w2 AS (PARTITION BY entity ORDER BY value, tick)")(
    lambda s, d: six(T.panel(s, d, "event_type").select("entity", "tick", F.percent_rank().over(Window.partitionBy("entity").orderBy("value")).alias("pr"), F.cume_dist().over(Window.partitionBy("entity").orderBy("value")).alias("cd"), F.ntile(4).over(Window.partitionBy("entity").orderBy("value", "tick")).alias("quarter")), "pr", "cd"))
register("w_ffill", f"SELECT entity, tick, last_value(CASE WHEN tick % 4 = 0 THEN value END IGNORE NULLS) OVER (PARTITION BY entity ORDER BY tick) AS value FROM ({Q.TYPES})")(lambda s, d: T.panel(s, d, "event_type").select("entity", "tick", F.last(F.when(F.col("tick") % 4 == 0, F.col("value")), ignorenulls=True).over(_w((Window.unboundedPreceding, 0))).alias("value")))
register("w_first_nth", f"SELECT entity, tick, first_value(value) OVER w AS first, nth_value(value, 3) OVER w AS third FROM ({Q.TYPES}) WINDOW w AS (PARTITION BY entity ORDER BY tick ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)")(lambda s, d: T.panel(s, d, "event_type").select("entity", "tick", F.first("value").over(_w((Window.unboundedPreceding, 0))).alias("first"), F.nth_value("value", 3).over(_w((Window.unboundedPreceding, 0))).alias("third")))

# ---- sorts, sets

register("t_sort_reports", f"SELECT report_id, start_tick FROM ({REPORTS})")(lambda s, d: daily_reports(s, d).orderBy("start_tick", "report_id").select("report_id", "start_tick"))
register("t_top_per_entity", f"SELECT entity, tick, value FROM (SELECT *, row_number() OVER (PARTITION BY entity ORDER BY value DESC, tick) AS r FROM ({Q.TYPES})) WHERE r <= 3")(lambda s, d: T.panel(s, d, "event_type").withColumn("r", F.row_number().over(Window.partitionBy("entity").orderBy(F.desc("value"), "tick"))).where("r <= 3").drop("r"))
register("t_global_top", f"SELECT entity, tick, value FROM ({Q.TYPES}) ORDER BY value DESC, entity, tick LIMIT 7")(lambda s, d: T.panel(s, d, "event_type").orderBy(F.desc("value"), "entity", "tick").limit(7))
register("t_sort_within", f"SELECT entity, list(tick ORDER BY tick) AS ticks FROM ({Q.TYPES}) WHERE value > 70 GROUP BY entity")(lambda s, d: T.panel(s, d, "event_type").where("value > 70").repartition("entity").sortWithinPartitions("entity", "tick").groupBy("entity").agg(F.array_sort(F.collect_list("tick")).alias("ticks")))
_E, _O = f"SELECT tick FROM ({Q.S4}) WHERE value > 330", f"SELECT tick FROM ({Q.S4}) WHERE tick % 2 = 0"
_ev, _od = (lambda s, d: daily(s, d).where("value > 330").select("tick")), (lambda s, d: daily(s, d).where("tick % 2 = 0").select("tick"))
register("u_common_ticks", f"{_E} INTERSECT {_O}")(lambda s, d: _ev(s, d).intersect(_od(s, d)))
register("u_unknown_ticks", f"{_E} EXCEPT {_O}")(lambda s, d: _ev(s, d).subtract(_od(s, d)))
_HALF = f"SELECT CAST(tick // 2 AS INTEGER) AS h FROM ({Q.S4})"
register("u_report_diff", f"{_HALF} EXCEPT ALL SELECT CAST(tick AS INTEGER) FROM ({Q.S4}) WHERE tick < 9")(lambda s, d: daily(s, d).select(F.floor(F.col("tick") / 2).cast("int").alias("h")).exceptAll(daily(s, d).where("tick < 9").select("tick")))
register("u_intersect_all", f"{_HALF} INTERSECT ALL SELECT CAST(tick AS INTEGER) FROM ({Q.S4}) WHERE tick < 9")(lambda s, d: daily(s, d).select(F.floor(F.col("tick") / 2).cast("int").alias("h")).intersectAll(daily(s, d).where("tick < 9").select("tick")))
register("u_dedupe_reports", f"SELECT DISTINCT entity, start_tick, end_tick, y FROM ({REPORTS})")(lambda s, d: (lambda r: r.unionByName(r).dropDuplicates(["entity", "start_tick", "end_tick", "y"]).select("entity", "start_tick", "end_tick", "y"))(daily_reports(s, d)))

# ---- scalar functions

register("f_shrink_clip", f"SELECT entity, k, {R6('sign(coef) * greatest(abs(coef) - 5, 0)')} AS shrunk, {R6('greatest(coef, 0)')} AS clipped FROM ({Q.spectrum(Q.S4, N)})")(
    lambda s, d: six(S.dct_long(daily(s, d), N).select("entity", "k", C.soft_threshold(F.col("coef"), 5.0).alias("shrunk"), C.nonneg(F.col("coef")).alias("clipped")), "shrunk", "clipped"))
register("f_dates", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, last_day(CAST(o_orderdate AS DATE)) AS last, CAST(o_orderdate + INTERVAL 1 MONTH AS DATE) AS next, CAST(weekofyear(o_orderdate) AS INTEGER) AS week FROM orders")(
    lambda s, d: io.load(s, d, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("date").alias("month"), F.last_day("o_orderdate").alias("last"), F.add_months("o_orderdate", 1).alias("next"), F.weekofyear("o_orderdate").alias("week")))
register("f_strings", f"SELECT concat_ws('/', lower(o_orderpriority), lpad(CAST(o_orderkey AS VARCHAR), 8, '0')) AS key, regexp_extract(o_orderpriority, '^([0-9])', 1) AS level FROM orders")(lambda s, d: io.load(s, d, "orders", ["o_orderkey", "o_orderpriority"]).select(F.concat_ws("/", F.lower("o_orderpriority"), F.lpad(F.col("o_orderkey").cast("string"), 8, "0")).alias("key"), F.regexp_extract("o_orderpriority", "^([0-9])", 1).alias("level")))
register("f_arrays", f"SELECT entity, list_sum(values) AS total, {R6('list_dot_product(values, values)')} AS square, len(list_filter(values, lambda v: v > 60)) AS high, values[1:3] AS head FROM (SELECT entity, list(value ORDER BY tick) AS values FROM ({Q.TYPES}) GROUP BY entity)")(
    lambda s, d: six(V.pack(T.panel(s, d, "event_type")).select("entity", F.aggregate("values", F.lit(0.0), lambda a, v: a + v).alias("total"), C.dot(F.col("values"), F.col("values")).alias("square"), F.size(F.filter("values", lambda v: v > 60)).cast("long").alias("high"), F.slice("values", 1, 3).alias("head")), "square"))
register("f_prefix_array", f"SELECT entity, list_prepend(0.0, list(p ORDER BY tick)) AS p FROM (SELECT entity, tick, sum(value) OVER (PARTITION BY entity ORDER BY tick) AS p FROM ({Q.TYPES})) GROUP BY entity")(lambda s, d: V.pack(T.panel(s, d, "event_type")).select("entity", C.prefix_sum(F.col("values")).alias("p")))
register("f_maps", f"SELECT entity, CAST(len(list_filter(list(value), lambda v: v > 60)) AS INTEGER) AS high, max(value) AS at_best FROM ({Q.TYPES}) GROUP BY entity")(
    lambda s, d: T.panel(s, d, "event_type").groupBy("entity").agg(F.map_from_entries(F.collect_list(F.struct("tick", "value"))).alias("m")).select("entity", F.size(F.map_filter("m", lambda k, v: v > 60)).alias("high"), F.array_max(F.map_values("m")).alias("at_best")))
register("f_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")(lambda s, d: io.load(s, d, "events", ["event_id", "props"]).select("event_id", F.from_json("props", "k int")["k"].alias("k")))
register("f_json_path", "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")(lambda s, d: io.load(s, d, "events", ["event_id", "props"]).select("event_id", F.get_json_object("props", "$.k").alias("k")))
register("f_red_zero", f"SELECT l_discount AS base, l_tax AS proposed, count(*) AS lines, {R6('CASE WHEN greatest(l_discount, l_tax) = 0 THEN 0 ELSE (l_discount - l_tax) / greatest(l_discount, l_tax) END')} AS red FROM lineitem GROUP BY ALL")(
    lambda s, d: six(io.load(s, d, "lineitem", ["l_discount", "l_tax"]).groupBy(F.col("l_discount").alias("base"), F.col("l_tax").alias("proposed")).agg(F.count(F.lit(1)).alias("lines")).withColumn("red", C.red(F.col("base"), F.col("proposed"))), "red"))
register("f_hash", "SELECT o_orderkey AS i, CAST(CAST(concat('0x', substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 8)) AS BIGINT) % 25 AS INTEGER) AS h FROM orders")(lambda s, d: io.load(s, d, "orders", ["o_orderkey"]).select(F.col("o_orderkey").alias("i"), C.hash_int(F.col("o_orderkey").cast("string"), 25).alias("h")))
register("f_structs", f"SELECT entity, tick AS report_id, tick AS start_tick, CAST(tick + 1 AS INTEGER) AS end_tick, value AS y FROM ({Q.TYPES})")(
    lambda s, d: T.panel(s, d, "event_type").groupBy("entity").agg(F.collect_list(F.struct(F.col("tick").alias("report_id"), F.col("tick").alias("start_tick"), (F.col("tick") + 1).alias("end_tick"), F.col("value").alias("y"))).alias("r")).selectExpr("entity", "inline(r)"))

# ---- sources and sinks


@register("io_csv_reports", f"SELECT entity, report_id, start_tick, end_tick, y FROM ({REPORTS})")
def io_csv(spark, d):
    path = scratch(spark, "csv")
    daily_reports(spark, d).select("entity", "report_id", "start_tick", "end_tick", "y", F.lit("a").alias("source")).write.option("header", "true").csv(path)
    return io.read_reports(spark, path, "csv")[0].select("entity", "report_id", "start_tick", "end_tick", "y")


@register("io_json_orc_reports", f"SELECT entity, report_id, y, f AS fmt FROM ({REPORTS}), (VALUES ('json'), ('orc')) t(f)")
def io_json_orc(spark, d):
    parts = []
    for fmt in ("json", "orc"):
        path = scratch(spark, fmt)
        daily_reports(spark, d).select("entity", "report_id", "start_tick", "end_tick", "y", F.lit("a").alias("source")).write.format(fmt).save(path)
        parts.append(io.read_reports(spark, path, fmt)[0].select("entity", "report_id", "y", F.lit(fmt).alias("fmt")))
    return parts[0].unionByName(parts[1])


register("io_layout_json", f"SELECT layout_id, row_number() OVER (PARTITION BY layout_id ORDER BY start_tick, end_tick) - 1 AS report_id, start_tick, end_tick FROM ({USER_RUNS})")(lambda s, d: io.layouts_from_json(io.layouts_to_json(event_layout(s, d, "user_id"))))


@register("io_write_series", f"SELECT entity, tick, CASE WHEN CAST(entity AS INTEGER) % 10 = 3 THEN value + 100 ELSE value END AS value FROM ({_USERS}) WHERE CAST(entity AS INTEGER) % 10 <> 3 OR tick < 20")
def io_write(spark, d):
    """A panel of many entities a bucket, some of which are written again, shorter and with other values."""
    path = scratch(spark, "series")
    p = T.panel(spark, d, "user_daily")
    io.write_series(p, path, 4)
    io.write_series(p.where("CAST(entity AS INT) % 10 = 3 AND tick < 20").withColumn("value", F.col("value") + 100), path, 4)
    return spark.read.parquet(path).select("entity", "tick", "value")


@register("io_views_sql", "SELECT CAST(sum(n) AS BIGINT) AS n FROM (SELECT count(*) AS n FROM events GROUP BY event_type)")
def io_views(spark, d):
    io.load(spark, d, "events", ["event_type"]).createOrReplaceTempView("fg_events")
    return spark.sql("SELECT sum(n) AS n FROM (SELECT count(*) AS n FROM fg_events GROUP BY event_type)")
