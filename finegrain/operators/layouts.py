"""Report layouts, report sums in several physical forms, and the geometry of reports."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from finegrain.functions import columns as C
from finegrain.functions.vector import pack
from finegrain.operators.timeline import calendar

#: Grids of report durations and shifts.
G78 = (range(2, 53, 10), range(1, 26, 2))
G15 = ((2, 22, 42), (1, 7, 13, 19, 25))
G338 = (range(2, 53, 2), range(1, 26, 2))


def regular_layout(spark: SparkSession, n: int, rd: int, shift: int) -> DataFrame:
    """Whole reports of rd ticks starting every shift ticks."""
    m = max((n - rd) // shift + 1, 0)
    return spark.range(m).select(F.lit(f"rd{rd}-s{shift}").alias("layout_id"), F.col("id").alias("report_id"), (F.col("id") * shift).cast("int").alias("start_tick"), (F.col("id") * shift + rd).cast("int").alias("end_tick"))


def layout_grid(spark: SparkSession, n: int, rds=G78[0], shifts=G78[1]) -> DataFrame:
    """(layout_id, rd, shift, report_id, start_tick, end_tick) of all combinations, without a driver loop."""
    one = spark.range(1)
    cells = one.select(F.explode(F.array(*map(F.lit, rds))).alias("rd")).crossJoin(one.select(F.explode(F.array(*map(F.lit, shifts))).alias("shift")))
    starts = F.posexplode(F.sequence(F.lit(0), F.lit(n) - F.col("rd"), F.col("shift")))
    out = cells.where(F.col("rd") <= n).select("rd", "shift", starts.alias("report_id", "start_tick"))
    return out.select(F.concat(F.lit("rd"), "rd", F.lit("-s"), "shift").alias("layout_id"), "rd", "shift", F.col("report_id").cast("long").alias("report_id"), "start_tick", (F.col("start_tick") + F.col("rd")).alias("end_tick"))


def random_layout(spark: SparkSession, n: int, ms: list[int], rd_lo: int = 2, rd_hi: int = 26, reps: int = 1) -> DataFrame:
    """M reports with uniform duration and start for each M and repeat; md5 arithmetic, equal on every engine."""
    rows = spark.range(1).select(F.explode(F.array(*map(F.lit, ms))).alias("m")).withColumn("rep", F.explode(F.sequence(F.lit(0), F.lit(reps - 1)))).withColumn("i", F.explode(F.expr("sequence(0, m - 1)")))
    key = lambda what: F.concat_ws("/", "m", "rep", "i", F.lit(what))
    rd = rd_lo + C.hash_int(key("rd"), rd_hi - rd_lo + 1)
    out = rows.withColumn("rd", rd).withColumn("start_tick", C.hash_int(key("start"), F.lit(n) - F.col("rd") + 1))
    return out.select(F.concat(F.lit("m"), "m", F.lit("-r"), "rep").alias("layout_id"), "m", "rep", F.col("i").cast("long").alias("report_id"), "start_tick", (F.col("start_tick") + F.col("rd")).alias("end_tick"))


def aggregate_reports(series: DataFrame, layout: DataFrame, impl: str = "prefix") -> DataFrame:
    """(entity, layout_id, report_id, start_tick, end_tick, y).

    prefix: one window sum over ticks and report bounds and two equi-joins, O(N + M), ticks that a
    series does not have count as zero and a report without any as 0; range: ticks and reports meet in
    bins; nested: the plain condition, the reference; array: slices of packed sequences.
    """
    keys = ["entity", "layout_id", "report_id", "start_tick", "end_tick"]
    lay = layout.select("layout_id", "report_id", "start_tick", "end_tick")
    if impl == "prefix":
        want = series.select("entity").distinct().crossJoin(lay)
        p = sums_before(series, lay)
        lo, hi = p.select("entity", F.col("tick").alias("start_tick"), F.col("p").alias("lo")), p.select("entity", F.col("tick").alias("end_tick"), F.col("p").alias("hi"))
        got = want.join(hi, ["entity", "end_tick"], "left").join(lo, ["entity", "start_tick"], "left")
        return got.select(*keys, (F.col("hi") - F.col("lo")).alias("y"))
    if impl == "array":
        packed = pack(series).crossJoin(lay.groupBy("layout_id").agg(F.array_sort(F.collect_list(F.struct("report_id", "start_tick", "end_tick"))).alias("r")))
        sums = C.report_sums(F.col("values"), F.transform("r", lambda x: x["start_tick"]), F.transform("r", lambda x: x["end_tick"]))
        return packed.select("entity", "layout_id", F.explode(F.arrays_zip(F.col("r"), sums.alias("y"))).alias("z")).select("entity", "layout_id", "z.r.report_id", "z.r.start_tick", "z.r.end_tick", "z.y")
    if impl == "nested":
        hit = F.broadcast(lay).join(series, (F.col("tick") >= F.col("start_tick")) & (F.col("tick") < F.col("end_tick")))
    else:
        width = bin_width(lay)
        hit = series.withColumn("bin", F.floor(F.col("tick") / width)).join(in_bins(lay, width), "bin").where((F.col("tick") >= F.col("start_tick")) & (F.col("tick") < F.col("end_tick")))
    return hit.groupBy(*keys).agg(F.sum("value").alias("y"))


def bin_width(layout: DataFrame, least: int = 16) -> int:
    """A width near the mean duration, so that a report is in few bins whatever its length."""
    mean = layout.agg(F.avg(F.col("end_tick") - F.col("start_tick"))).first()[0]
    return max(least, int(mean or 0))


def in_bins(layout: DataFrame, width: int) -> DataFrame:
    """Each report once for every bin of ``width`` ticks that it touches; empty runs in none."""
    spans = F.sequence(F.floor(F.col("start_tick") / width), F.floor((F.col("end_tick") - 1) / width))
    return layout.where("end_tick > start_tick").withColumn("bin", F.explode(spans))


def sums_before(series: DataFrame, layout: DataFrame) -> DataFrame:
    """(entity, tick, p): the sum of all ticks before ``tick``, for the bounds of the layout's reports, holes or not."""
    bounds = layout.select(F.col("start_tick").alias("tick")).union(layout.select("end_tick")).distinct()
    asked = series.select("entity").distinct().crossJoin(bounds).select("entity", "tick", F.lit(1).alias("asked"), F.lit(None).cast("double").alias("value"))
    known = series.select("entity", (F.col("tick") + 1).cast("int").alias("tick"), F.lit(0).alias("asked"), F.col("value").cast("double").alias("value"))
    run = Window.partitionBy("entity").orderBy("tick", "asked").rowsBetween(Window.unboundedPreceding, 0)
    p = known.unionByName(asked).withColumn("p", F.coalesce(F.sum("value").over(run), F.lit(0.0)))
    return p.where("asked = 1").select("entity", "tick", "p")


def prefix_sums(series: DataFrame) -> DataFrame:
    """(entity, tick, p): the sum of all ticks before ``tick``, for ticks 0..n."""
    run = Window.partitionBy("entity").orderBy("tick").rowsBetween(Window.unboundedPreceding, 0)
    p = series.select("entity", (F.col("tick") + 1).alias("tick"), F.sum("value").over(run).alias("p"))
    return p.unionByName(series.where("tick = 0").select("entity", "tick", F.lit(0.0).alias("p")))


def window_reports(events: DataFrame, rd_days: int, shift_days: int, origin: str) -> DataFrame:
    """Reports straight from raw events.  Overlapping ones are sliding windows; layouts with
    gaps are tumbling windows of the shift with the offset cut at the duration."""
    ts = F.col("ts").cast("timestamp")
    if rd_days >= shift_days:
        w = events.groupBy(F.window(ts, f"{rd_days} days", f"{shift_days} days", "0 days").alias("w")).agg(F.count(F.lit(1)).alias("y"))
        start = F.datediff(F.col("w.start"), F.lit(origin).cast("date"))
        return w.select(start.alias("start_tick"), (start + rd_days).alias("end_tick"), F.col("y").cast("double").alias("y"))
    off = F.datediff(ts, F.lit(origin).cast("date"))
    cut = events.where((off >= 0) & (off % shift_days < rd_days))
    return cut.groupBy((F.floor(off / shift_days) * shift_days).cast("int").alias("start_tick")).agg(F.count(F.lit(1)).cast("double").alias("y")).select("start_tick", (F.col("start_tick") + rd_days).alias("end_tick"), "y")


def report_geometry(reports: DataFrame) -> DataFrame:
    """Duration of each report and shift from the one before, in order of start."""
    w = Window.partitionBy("layout_id").orderBy("start_tick", "report_id")
    return reports.select("layout_id", "report_id", "start_tick", "end_tick", (F.col("end_tick") - F.col("start_tick")).alias("rd"), (F.col("start_tick") - F.lag("start_tick").over(w)).alias("shift"))


def coverage(layout: DataFrame, n: int) -> DataFrame:
    """(layout_id, tick, cover): how many reports cover each tick, from boundary steps."""
    steps = layout.select("layout_id", F.col("start_tick").alias("tick"), F.lit(1).alias("d")).unionByName(layout.select("layout_id", F.col("end_tick").alias("tick"), F.lit(-1).alias("d")))
    axis = layout.select("layout_id").distinct().crossJoin(F.broadcast(calendar(layout.sparkSession, n))).withColumn("d", F.lit(0))
    per = axis.select("layout_id", "tick", "d").unionByName(steps).groupBy("layout_id", "tick").agg(F.sum("d").alias("d"))
    run = Window.partitionBy("layout_id").orderBy("tick").rowsBetween(Window.unboundedPreceding, 0)
    return per.select("layout_id", "tick", F.sum("d").over(run).alias("cover")).where(F.col("tick") < n)


def _by_cover(series: DataFrame, layout: DataFrame, how: str) -> DataFrame:
    """Ticks and reports meet in bins, so the join has a key to be dealt by."""
    width = bin_width(layout)
    lay = in_bins(layout.select("start_tick", "end_tick").distinct(), width)
    on = (F.floor(series["tick"] / width) == lay["bin"]) & (series["tick"] >= lay["start_tick"]) & (series["tick"] < lay["end_tick"])
    return series.join(lay, on, how)


def covered_ticks(series: DataFrame, layout: DataFrame) -> DataFrame:
    return _by_cover(series, layout, "left_semi")


def gap_ticks(series: DataFrame, layout: DataFrame) -> DataFrame:
    return _by_cover(series, layout, "left_anti")


def gap_runs(layout: DataFrame, n: int) -> DataFrame:
    """Maximal runs of uncovered ticks, from the running furthest end."""
    w = Window.partitionBy("layout_id").orderBy("start_tick", "end_tick", "report_id")
    ends = layout.select("layout_id", "report_id", "start_tick", "end_tick").unionByName(layout.select("layout_id").distinct().select("layout_id", F.lit(9223372036854775807).alias("report_id"), F.lit(n).alias("start_tick"), F.lit(n).alias("end_tick")))
    far = F.coalesce(F.max("end_tick").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return ends.select("layout_id", far.alias("gap_start"), F.col("start_tick").alias("gap_end")).where("gap_end > gap_start")


def overlap_pairs(layout: DataFrame, width: int | None = None) -> DataFrame:
    """(layout_id, a, b, overlap) for overlapping report pairs, met in bins; the lowest common bin keeps a pair once."""
    width = width or bin_width(layout)
    b = in_bins(layout.select("layout_id", "report_id", "start_tick", "end_tick"), width)
    x, y = b.alias("x"), b.alias("y")
    on = (F.col("x.layout_id") == F.col("y.layout_id")) & (F.col("x.bin") == F.col("y.bin")) & (F.col("x.report_id") < F.col("y.report_id"))
    met = x.join(y, on).where(C.overlaps(F.col("x.start_tick"), F.col("x.end_tick"), F.col("y.start_tick"), F.col("y.end_tick")))
    met = met.where(F.col("x.bin") == F.greatest(F.floor(F.col("x.start_tick") / width), F.floor(F.col("y.start_tick") / width)))
    length = C.interval_overlap(F.col("x.start_tick"), F.col("x.end_tick"), F.col("y.start_tick"), F.col("y.end_tick"))
    return met.select(F.col("x.layout_id").alias("layout_id"), F.col("x.report_id").alias("a"), F.col("y.report_id").alias("b"), length.alias("overlap"))


def gram_band(layout: DataFrame, half: int) -> DataFrame:
    """(layout_id, i, d, v): number of reports that cover i and i + d, for lags 0..half.

    Equal runs are counted first.  Two bounds for each run and lag, a running sum over the bounds of
    a (layout, lag), and the runs between them spread out: the work is the output's size.
    """
    t = layout.where("end_tick > start_tick").groupBy("layout_id", "start_tick", "end_tick").agg(F.count(F.lit(1)).alias("n"))
    t = t.select("layout_id", "start_tick", "end_tick", "n", F.explode(F.sequence(F.lit(0), F.lit(half))).alias("d"))
    t = t.where(F.col("start_tick") + F.col("d") < F.col("end_tick"))
    bounds = t.select("layout_id", "d", F.col("start_tick").alias("i"), F.col("n").alias("v")).unionByName(t.select("layout_id", "d", (F.col("end_tick") - F.col("d")).alias("i"), (-F.col("n")).alias("v")))
    bounds = bounds.groupBy("layout_id", "d", "i").agg(F.sum("v").alias("v"))
    w = Window.partitionBy("layout_id", "d").orderBy("i")
    runs = bounds.select("layout_id", "d", "i", F.sum("v").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("v"), F.lead("i").over(w).alias("next")).where("v > 0")
    return runs.select("layout_id", F.explode(F.expr("sequence(i, next - 1)")).alias("i"), "d", F.col("v").cast("double").alias("v"))


def normal_band(layout: DataFrame, n: int, lam: float = 1.0, rho: float = 1.0) -> DataFrame:
    """(layout_id, i, d, v): rows of  O'O + 2I + (lam / rho) H'H  on and above the diagonal."""
    w = lam / rho
    half = max((layout.select(F.max(F.col("end_tick") - F.col("start_tick"))).first()[0] or 1) - 1, 0)
    axis = layout.select("layout_id").distinct().crossJoin(F.broadcast(calendar(layout.sparkSession, n)).withColumnRenamed("tick", "i"))
    ends = F.when((F.col("i") == 0) | (F.col("i") == n - 1), 1.0).otherwise(2.0)
    main = axis.select("layout_id", "i", F.lit(0).alias("d"), (2.0 + w * ends).alias("v"))
    side = axis.where(F.col("i") < n - 1).select("layout_id", "i", F.lit(1).alias("d"), F.lit(-w).alias("v"))
    return gram_band(layout, half).unionByName(main).unionByName(side).groupBy("layout_id", "i", "d").agg(F.sum("v").alias("v"))


def union_sources(parts: list[DataFrame]) -> DataFrame:
    """Reports of several sources, columns by name."""
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p, allowMissingColumns=True)
    return out


def perturb(reports: DataFrame, every: int, by: float) -> DataFrame:
    """Shift y of every k-th report, to make conflicts."""
    return reports.withColumn("y", F.when(F.col("report_id") % every == 0, F.col("y") + by).otherwise(F.col("y")))


def valid_reports(reports: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(usable reports, rejected rows): y must be known and not negative, the run not empty."""
    ok = F.col("y").isNotNull() & (F.col("y") >= 0) & (F.col("end_tick") > F.col("start_tick"))
    return reports.where(ok), reports.where(~F.coalesce(ok, F.lit(False)))


def to_reports(df: DataFrame, mapping: dict[str, str]) -> DataFrame:
    """Rename and cast any table to the report schema; ``source`` is optional."""
    from finegrain.schemas import REPORTS, conform

    out = df.withColumnsRenamed(mapping)
    return conform(out if "source" in out.columns else out.withColumn("source", F.lit(None).cast("string")), REPORTS)


def month_reports(df: DataFrame, ts: str, unit: str, origin: str) -> DataFrame:
    """Counts per calendar month, quarter or year as reports of variable duration on a day axis."""
    first = F.date_trunc(unit, F.col(ts))
    g = df.groupBy(first.cast("date").alias("first")).agg(F.count(F.lit(1)).cast("double").alias("y"))
    last = F.add_months("first", {"month": 1, "quarter": 3, "year": 12}[unit])
    o = F.lit(origin).cast("date")
    return g.select(F.lit(unit).alias("source"), F.datediff("first", o).alias("start_tick"), F.datediff(last, o).alias("end_tick"), "y")
