"""Session defaults for stand-alone use; a session that is already running is taken as it is."""

from __future__ import annotations

from pyspark.sql import SparkSession

DEFAULTS = {
    "spark.sql.adaptive.enabled": "true", "spark.sql.adaptive.skewJoin.enabled": "true", "spark.sql.session.timeZone": "Etc/UTC",
    "spark.sql.execution.arrow.pyspark.enabled": "true", "spark.sql.sources.partitionOverwriteMode": "dynamic", "spark.sql.parquet.filterPushdown": "true",
}


def build_session(master: str | None = None, **conf: str) -> SparkSession:
    b = SparkSession.builder.config(map={**DEFAULTS, **conf})
    return (b.master(master) if master else b).getOrCreate()
