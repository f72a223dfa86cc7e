"""Conflicts between reports: detection, rank, and projection to sums that some sequence can have."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from finegrain.kernels import consistency as kernel
from finegrain.operators.layouts import bin_width, in_bins
from finegrain.sources.checkpoint import stash


def detect_conflicts(reports: DataFrame) -> DataFrame:
    """Runs that are reported more than once with different sums."""
    return reports.groupBy("entity", "start_tick", "end_tick").agg(F.count(F.lit(1)).alias("copies"), F.count_distinct("y").alias("values"), F.avg("y").alias("y_mean")).where("values > 1")


def merge_duplicates(reports: DataFrame) -> DataFrame:
    """One report per run, the mean of its copies."""
    return reports.groupBy("entity", "start_tick", "end_tick").agg(F.avg("y").alias("y"), F.count(F.lit(1)).alias("copies"))


def conflict_candidates(reports: DataFrame) -> DataFrame:
    """Pairs of nested reports whose sums contradict x >= 0: the inner sum is larger than the outer."""
    width = bin_width(reports)
    # The outer report is in every bin that it touches, the inner one in that of its start: a pair meets once.
    a = in_bins(reports, width).alias("a")
    b = reports.where("end_tick > start_tick").withColumn("bin", F.floor(F.col("start_tick") / width)).alias("b")
    inside = (F.col("a.start_tick") <= F.col("b.start_tick")) & (F.col("b.end_tick") <= F.col("a.end_tick")) & (F.col("a.report_id") != F.col("b.report_id"))
    return a.join(b, (F.col("a.entity") == F.col("b.entity")) & (F.col("a.bin") == F.col("b.bin")) & inside & (F.col("b.y") > F.col("a.y"))).select(F.col("a.entity").alias("entity"), F.col("a.report_id").alias("outer_id"), F.col("b.report_id").alias("inner_id"))


def boundary_graph(reports: DataFrame) -> DataFrame:
    """(entity, a, b, y): prefix sums as nodes, reports as edges."""
    return reports.select("entity", F.col("start_tick").alias("a"), F.col("end_tick").alias("b"), "y")


def components(reports: DataFrame) -> DataFrame:
    """(entity, node, component): smallest boundary reachable, by label propagation with pointer jumping.

    For entities too large for one task; ``reconcile`` does small ones inside a task.
    """
    e = boundary_graph(reports).select("entity", "a", "b")
    e = stash(e.unionByName(e.select("entity", F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "boundary-edges")
    lab = stash(e.groupBy("entity", F.col("a").alias("node")).agg(F.least(F.min("b"), F.col("node")).alias("component")), "boundary-labels")
    while True:
        near = e.join(lab.select("entity", F.col("node").alias("b"), F.col("component").alias("c")), ["entity", "b"]).groupBy("entity", F.col("a").alias("node")).agg(F.min("c").alias("c"))
        step = lab.join(near, ["entity", "node"]).select("entity", "node", F.col("component").alias("old"), F.least("component", "c").alias("component"))
        jump = step.select("entity", F.col("node").alias("component"), F.col("component").alias("far"))
        new = stash(step.join(jump, ["entity", "component"], "left").select("entity", "node", "old", F.least("component", F.coalesce("far", "component")).alias("component")), "boundary-labels")
        lab = new.select("entity", "node", "component")
        if not new.where("old <> component").limit(1).count():
            return lab


def rank_of(reports: DataFrame) -> DataFrame:
    """(entity, m, nodes, parts, rank, full_rank): rank is nodes minus components."""
    c = components(reports).groupBy("entity").agg(F.count(F.lit(1)).alias("nodes"), F.count_distinct("component").alias("parts"))
    m = reports.groupBy("entity").agg(F.count(F.lit(1)).alias("m"))
    rank = F.col("nodes") - F.col("parts")
    return m.join(c, "entity").select("entity", "m", "nodes", "parts", rank.alias("rank"), (rank == F.col("m")).alias("full_rank"))


def reconcile(reports: DataFrame, impl: str = "graph", tol: float = 1e-9) -> DataFrame:
    """Reports with ``y`` replaced by its projection, the old value as ``y_raw``, and flags.

    One group per entity; an entity's reports are its own boundary graph.
    """
    schema = "entity string, report_id long, start_tick int, end_tick int, y double, y_raw double, was_conflict boolean, in_forest boolean"

    def one(g: pd.DataFrame) -> pd.DataFrame:
        g = g.sort_values(["start_tick", "end_tick", "report_id"])
        s, e, y = g["start_tick"].to_numpy(), g["end_tick"].to_numpy(), g["y"].to_numpy(dtype=float)
        flag, _ = kernel.spanning(s, e)
        new = kernel.project(s, e, y[:, None])[:, 0] if impl == "graph" else kernel.project_dense(s, e, int(e.max()), y[:, None])[:, 0]
        bad = bool(np.abs(new - y).max() > tol * (1 + np.abs(y).max()))
        return pd.DataFrame({"entity": g["entity"], "report_id": g["report_id"], "start_tick": s, "end_tick": e, "y": new if bad else y, "y_raw": y, "was_conflict": bad, "in_forest": flag})

    return reports.select("entity", "report_id", "start_tick", "end_tick", "y").groupBy("entity").applyInPandas(one, schema)


def spanning_forest(reports: DataFrame) -> DataFrame:
    """An equivalent system of full row rank."""
    return reconcile(reports).where("in_forest").drop("in_forest")


def duplicate_reports(reports: DataFrame) -> DataFrame:
    """Pairs of rows with the same run and different sums."""
    a, b = reports.alias("a"), reports.alias("b")
    same = (F.col("a.entity") == F.col("b.entity")) & (F.col("a.start_tick") == F.col("b.start_tick")) & (F.col("a.end_tick") == F.col("b.end_tick")) & (F.col("a.report_id") < F.col("b.report_id"))
    return a.join(b, same).where(F.col("a.y") != F.col("b.y")).select(F.col("a.entity").alias("entity"), F.col("a.report_id").alias("a"), F.col("b.report_id").alias("b"), (F.col("b.y") - F.col("a.y")).alias("difference"))


def latest_revision(reports: DataFrame, at: int) -> DataFrame:
    """For each run the last version known at ``at`` (columns version, y)."""
    w = Window.partitionBy("entity", "start_tick", "end_tick").orderBy(F.desc("version"))
    return reports.where(F.col("version") <= at).withColumn("r", F.row_number().over(w)).where("r = 1").drop("r")


def as_of(probes: DataFrame, revisions: DataFrame) -> DataFrame:
    """Each probe (entity, at) with the last revision at or before it: union, then last known value."""
    both = revisions.select("entity", F.col("version").alias("at"), F.lit(0).alias("kind"), "y").unionByName(probes.select("entity", "at", F.lit(1).alias("kind"), F.lit(None).cast("double").alias("y")))
    w = Window.partitionBy("entity").orderBy("at", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("y", F.last("y", ignorenulls=True).over(w)).where("kind = 1").select("entity", "at", "y")
