"""Declared schemas, as DDL strings."""

from __future__ import annotations

from pyspark.sql import DataFrame

SERIES = "entity string, tick int, value double"
PACKED_SERIES = "entity string, n int, values array<double>"
LAYOUT = "layout_id string, report_id long, start_tick int, end_tick int"
REPORTS = "entity string, report_id long, start_tick int, end_tick int, y double, source string"
PACKED_REPORTS = "entity string, layout_id string, n int, starts array<int>, ends array<int>, y array<double>"
ESTIMATE = "entity string, method string, tick int, x_hat double"
DIAGNOSTICS = "iterations int, res_reports double, res_nonneg double, res_split double, objective double, was_conflict boolean, options map<string,double>"
CELLS = "dataset string, rd int, shift int, m int, method string, rmse double"
SPECTRUM = "entity string, k int, coef double"


def conform(df: DataFrame, ddl: str) -> DataFrame:
    """Select and cast exactly the columns of a declared schema; a missing one is an analysis error."""
    return df.selectExpr(*[f"CAST(`{c.split()[0]}` AS {c.split(None, 1)[1]}) AS `{c.split()[0]}`" for c in _columns(ddl)])


def _columns(ddl: str) -> list[str]:
    out, depth = [""], 0
    for ch in ddl:
        depth += (ch == "<") - (ch == ">")
        if ch == "," and not depth:
            out.append("")
        else:
            out[-1] += ch
    return [x.strip() for x in out]
