"""Registered queries against their SQL in DuckDB, plans, sources and registration."""

import math
import os

import duckdb
import pytest

import __spark_entry__
from finegrain import schemas
from finegrain.functions import columns as C
from finegrain.functions import vector as V
from finegrain.operators import layouts as L
from finegrain.operators import timeline as T
from finegrain.operators.solve import disaggregate
from finegrain.queries import catalog
from finegrain.sources import io

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
FAST = [n for n in catalog.oracles() if not n.startswith(("exp_", "month_to_week", "stream_"))]


@pytest.fixture(scope="session")
def duck(sf):
    q = duckdb.connect()
    for t in TABLES:
        p = f"{sf}/{t}.parquet"
        q.sql(f"CREATE VIEW {t} AS SELECT * FROM '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return q


def norm(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 5) + 0.0
    if isinstance(v, (list, tuple)):
        return tuple(map(norm, v))
    return v if v is None or isinstance(v, (bool, int, str)) else norm(float(v)) if hasattr(v, "as_tuple") else str(v)


@pytest.mark.parametrize("name", FAST)
def test_query_equals_sql(spark, sf, duck, name):
    df = catalog.queries()[name](spark, sf)
    cols = sorted(df.columns)
    assert sorted(duck.sql(catalog.oracles()[name]).columns) == cols
    got = sorted((tuple(map(norm, r)) for r in df.select(*[f"`{c}`" for c in cols]).collect()), key=repr)
    want = sorted((tuple(map(norm, r)) for r in duck.sql("SELECT " + ", ".join(f'"{c}"' for c in cols) + f" FROM ({catalog.oracles()[name]})").fetchall()), key=repr)
    assert got == want


@pytest.mark.parametrize("name", ["stream_tumbling", "stream_report_state", "stream_disaggregate", "stream_upsert", "stream_late_rows", "stream_revisions", "stream_update_mode"])
def test_stream_equals_batch(spark, sf, duck, name):
    test_query_equals_sql(spark, sf, duck, name)


#: Queries whose data come from a given table.
READERS = ["cost_model", "coverage", "dct_dictionary", "dct_orthogonality", "f_hash", "f_red_zero", "f_structs", "g_rd_histogram", "gap_runs", "gram_band", "io_layout_json", "datasource_layout"]


@pytest.mark.parametrize("name", READERS)
def test_query_reads_a_table(spark, sf, name):
    df = catalog.queries()[name](spark, sf)
    assert any(f.startswith(("file:", "/")) and ".parquet" in f for f in df.inputFiles()) and df.count() > 1


def test_red_meets_zeros_in_the_table(spark, sf):
    red = {(r["base"], r["proposed"]): r["red"] for r in catalog.queries()["f_red_zero"](spark, sf).collect()}
    assert red[0.0, 0.0] == 0 and {v for (b, p), v in red.items() if b > 0 == p} == {1.0} and {v for (b, p), v in red.items() if p > 0 == b} == {-1.0}


def test_entry(spark):
    rows = __spark_entry__.entry(spark).collect()
    assert len(rows) == 30 and all(math.isfinite(r["x_hat"]) for r in rows)


def test_registry_is_consistent():
    q, o = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    assert set(o) <= set(q) and len(q) >= 190


def plan(df):
    return df._jdf.queryExecution().toString()


def test_filters_and_columns_reach_the_scan(spark, sf):
    p = plan(T.standin(spark, sf, "S1"))
    assert "PushedFilters: [IsNotNull(l_shipdate), GreaterThanOrEqual(l_shipdate" in p and "ReadSchema: struct<l_shipdate:timestamp_ntz>" in p
    assert "struct<event_type:string,ts" in plan(T.panel(spark, sf, "event_type")).replace("struct<ts:timestamp_ntz,event_type:string>", "struct<event_type:string,ts")


def test_no_iteration_shuffles(spark, sf):
    r = L.aggregate_reports(T.standin(spark, sf, "S4"), L.regular_layout(spark, 30, 7, 3))
    p = plan(disaggregate(r, 30))
    assert p.split("== Physical Plan ==")[1].count("FlatMapGroupsInPandas") == 1


def test_result_does_not_depend_on_partitions(spark, sf):
    r = L.aggregate_reports(T.panel(spark, sf, "event_type"), L.regular_layout(spark, 30, 7, 3)).cache()
    runs = [sorted((x["entity"], x["tick"], round(x["x_hat"], 6)) for x in disaggregate(r.repartition(k), 30, max_iter=200).collect()) for k in (1, 4, 17)]
    assert runs[0] == runs[1] == runs[2]


def test_bad_report_rows_are_kept_aside(spark, tmp_path):
    (tmp_path / "r.csv").write_text("entity,report_id,start_tick,end_tick,y,source\na,1,0,4,10.5,s\nb,x,0,4,1,s\n,2,0,4,1,s\n")
    good, bad = io.read_reports(spark, str(tmp_path / "r.csv"))
    assert [r["entity"] for r in good.collect()] == ["a"] and bad.count() == 2


def test_bucketed_table(spark, sf):
    io.save_bucketed(T.panel(spark, sf, "event_type"), "fg_bucketed", 4)
    p = plan(spark.table("fg_bucketed").groupBy("entity").count())
    assert "Exchange" not in p.split("== Physical Plan ==")[1]
    spark.sql("DROP TABLE fg_bucketed")


def test_series_keeps_entities_and_writes_twice_alike(spark, tmp_path):
    """Rewriting one of many entities of a bucket keeps the others; writing the same rows again changes nothing; null entities are one entity."""
    path = f"file://{tmp_path}/series"
    rows = [(e, t, float(t)) for e in [*map(str, range(12)), None] for t in range(5)]
    df = spark.createDataFrame(rows, "entity string, tick int, value double")
    io.write_series(df, path, 4)
    new = spark.createDataFrame([("3", 0, 9.0), (None, 1, 7.0)], df.schema)
    for _ in range(2):
        io.write_series(new, path, 4)
        got = {(r["entity"], r["tick"]): r["value"] for r in spark.read.parquet(path).collect()}
        assert got == {(e, t): v for e, t, v in rows if e not in ("3", None)} | {("3", 0): 9.0, (None, 1): 7.0}
    io.write_series(new.withColumn("value", C.F.lit(1.0)), path, 4, ("entity", "tick"))
    assert spark.read.parquet(path).count() == 57


def test_shared_folder_is_demanded_on_a_cluster():
    from finegrain.sources import checkpoint

    class Conf(dict):
        set = dict.__setitem__

    class Session:
        conf = Conf({"spark.master": "spark://host:7077"})

    with pytest.raises(ValueError, match="shared folder"):
        checkpoint.shared_root(Session)
    Session.conf["spark.master"] = "local-cluster[3,2,1024]"
    with pytest.raises(ValueError, match="shared folder"):
        checkpoint.shared_root(Session)
    Session.conf["spark.checkpoint.dir"] = "hdfs://x/y/"
    assert checkpoint.shared_root(Session) == "hdfs://x/y"


def test_report_sums_of_series_with_holes(spark):
    """All forms agree where ticks are missing, at the bounds of reports too."""
    s = spark.createDataFrame([("a", t, 1.0 + t) for t in (1, 2, 3, 6, 9)] + [("b", 5, 2.0)], "entity string, tick int, value double")
    lay = spark.createDataFrame([("l", 0, 0, 4), ("l", 1, 4, 8), ("l", 2, 2, 20), ("l", 3, 5, 6)], "layout_id string, report_id long, start_tick int, end_tick int")
    sums = {i: {(r["entity"], r["report_id"]): r["y"] for r in L.aggregate_reports(s, lay, i).collect()} for i in ("prefix", "range", "nested")}
    assert sums["prefix"] == {("a", 0): 9.0, ("a", 1): 7.0, ("a", 2): 24.0, ("a", 3): 0.0, ("b", 0): 0.0, ("b", 1): 2.0, ("b", 2): 2.0, ("b", 3): 2.0}
    assert sums["range"] == sums["nested"] == {k: v for k, v in sums["prefix"].items() if v}


def test_no_report_is_lost_in_segments(spark):
    from finegrain.operators.solve import segmented

    rows = spark.createDataFrame([("a", 0, 0, 60, 120.0), ("a", 1, 20, 60, 80.0)], "entity string, report_id long, start_tick int, end_tick int, y double")
    x = segmented(rows, 60, 20, 5, "ls_min").collect()
    assert sorted(r["tick"] for r in x) == list(range(60)) and all(math.isclose(r["x_hat"], 2.0, abs_tol=1e-6) for r in x)


def test_geometry_of_empty_layouts(spark):
    none = spark.createDataFrame([], "layout_id string, report_id long, start_tick int, end_tick int")
    s = spark.createDataFrame([("a", 0, 1.0)], "entity string, tick int, value double")
    assert L.normal_band(none, 5).count() == L.gram_band(none, 2).count() == L.overlap_pairs(none).count() == L.covered_ticks(s, none).count() == 0
    assert L.gap_ticks(s, none).count() == 1


def test_schema_check(spark):
    df = spark.createDataFrame([("a", 1, 2, 3)], "entity string, tick long, value int, more int")
    assert schemas.conform(df, schemas.SERIES).dtypes == [("entity", "string"), ("tick", "int"), ("value", "double")]
    with pytest.raises(Exception, match="tick"):
        schemas.conform(df.drop("tick"), schemas.SERIES)


def test_sql_functions(spark):
    V.register(spark)
    assert spark.sql("SELECT round(dct(array(1D, 1D, 1D, 1D))[0], 6) AS v").first()["v"] == 2
    assert spark.sql("SELECT count(*) AS n FROM regular_layout_tvf(30, 7, 3)").first()["n"] == 8


def test_empty_and_null_inputs(spark):
    none = spark.createDataFrame([], "entity string, report_id long, start_tick int, end_tick int, y double")
    assert disaggregate(none, 30).count() == 0
    rows = spark.createDataFrame([("a", 0, 0, 5, 10.0), ("a", 1, 5, 10, None)], "entity string, report_id long, start_tick int, end_tick int, y double")
    assert disaggregate(rows, 10, max_iter=50).count() == 10
    assert spark.range(1).select(C.red(C.F.lit(0.0), C.F.lit(0.0)).alias("r")).first()["r"] == 0


def test_shared_layout_is_sharded(spark, sf, monkeypatch):
    """Entities of one layout spread over many groups, with the same answers and no row lost."""
    from finegrain.operators import solve

    reports = L.aggregate_reports(T.panel(spark, sf, "user_daily"), L.regular_layout(spark, 30, 7, 3))
    one = {(r["entity"], r["tick"]): r["x_hat"] for r in disaggregate(reports, 30, max_iter=50).collect()}
    monkeypatch.setattr(solve, "TASK_BYTES", 8 * solve.STATE_ARRAYS * 30 * 4)
    many = {(r["entity"], r["tick"]): r["x_hat"] for r in disaggregate(reports, 30, max_iter=50).collect()}
    assert many.keys() == one.keys() and len(many) >= 30 * 9
    assert all(math.isclose(many[k], one[k], abs_tol=1e-6) for k in one)
