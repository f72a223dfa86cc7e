"""Scans and sinks.  Every reader has declared columns; nothing is inferred from large inputs."""

from __future__ import annotations

import json
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from finegrain import schemas
from finegrain.sources.checkpoint import exists, stash


def load(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def read_reports(spark: SparkSession, path: str, fmt: str = "csv") -> tuple[DataFrame, DataFrame]:
    """(good reports, bad rows) of a CSV, JSON, ORC or Parquet file of reports."""
    if fmt in ("orc", "parquet"):
        return schemas.conform(spark.read.format(fmt).load(path), schemas.REPORTS), spark.createDataFrame([], "_corrupt string")
    raw = spark.read.format(fmt).schema(schemas.REPORTS + ", _corrupt string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt").option("header", "true").load(path)
    # Readers parse only the columns that a query needs; the condition names all of them, so a bad value anywhere marks its row.
    whole = F.to_json(F.struct(*[c for c in raw.columns if c != "_corrupt"])).isNull()
    marked = raw.withColumn("bad", F.col("_corrupt").isNotNull() | F.col("entity").isNull() | F.col("start_tick").isNull() | F.col("end_tick").isNull() | whole)
    return marked.where(~F.col("bad")).drop("bad", "_corrupt"), marked.where("bad").drop("bad")


def layout_from_json(spark: SparkSession, text: str) -> DataFrame:
    """Layout rows from a JSON list of {start, end} objects."""
    return layouts_from_json(spark.range(1).select(F.lit("json").alias("layout_id"), F.lit(text).alias("json")))


def layouts_from_json(texts: DataFrame) -> DataFrame:
    """Layout rows from (layout_id, json), a JSON list of {start, end} objects each; a report's id is its place."""
    lists = texts.select("layout_id", F.from_json("json", "array<struct<start:int,end:int>>").alias("x"))
    return lists.select("layout_id", F.posexplode("x").alias("report_id", "r")).select("layout_id", F.col("report_id").cast("long").alias("report_id"), F.col("r.start").alias("start_tick"), F.col("r.end").alias("end_tick"))


def layouts_to_json(layout: DataFrame) -> DataFrame:
    """(layout_id, json): the runs of each layout in order, as ``layouts_from_json`` reads them."""
    runs = F.array_sort(F.collect_list(F.struct(F.col("start_tick").alias("start"), F.col("end_tick").alias("end"))))
    return layout.groupBy("layout_id").agg(F.to_json(runs).alias("json"))


def layout_to_json(rows: list[tuple[int, int]]) -> str:
    return json.dumps([{"start": a, "end": b} for a, b in rows])


def write_series(df: DataFrame, path: str, buckets: int = 16, keys: tuple[str, ...] = ("entity",)) -> None:
    """Parquet partitioned by a hash bucket of the entity; a rewrite replaces the stored rows of its keys and keeps all others.

    Stored rows of the buckets that it touches are read, those with a key of ``df`` left out, and the
    buckets written anew; other buckets are not read.  Writing the same rows twice changes nothing.
    """
    spark = df.sparkSession
    out = df.withColumn("bucket", F.pmod(F.xxhash64("entity"), F.lit(buckets)).cast("int"))
    if exists(spark, path):
        out = stash(out, "series-new")
        old = spark.read.schema(out.schema).parquet(path)
        touched = F.broadcast(out.select("bucket").distinct())  # at most ``buckets`` rows
        names = {k: f"new_{k}" for k in keys}
        new = out.select(*[F.col(k).alias(v) for k, v in names.items()]).distinct()
        same = reduce(lambda a, b: a & b, [F.col(k).eqNullSafe(F.col(v)) for k, v in names.items()])
        # Written before the overwrite, which must not delete what it reads.
        out = stash(old.join(touched, "bucket", "left_semi").join(new, same, "left_anti").select(*out.columns).unionByName(out), "series-merged")
    out.repartition("bucket").sortWithinPartitions("entity", "tick").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("bucket").parquet(path)


def save_bucketed(df: DataFrame, name: str, buckets: int = 8) -> None:
    """A table bucketed by entity and sorted by tick: later joins and solves on entity need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, "entity").sortBy("tick").saveAsTable(name)
