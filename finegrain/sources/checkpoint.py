"""The folder that driver and executors share, and cutting lineage through it."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where a local session has none, a temporary folder that goes with the process.

    On a cluster a folder of one machine would lose data without a word, so there it must be set.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        master = spark.conf.get("spark.master", "")
        if not (master == "local" or master.startswith("local[")):
            raise ValueError(f"spark.checkpoint.dir must name a shared folder on {master}")
        folder = tempfile.mkdtemp(prefix="finegrain-")
        atexit.register(shutil.rmtree, folder, ignore_errors=True)
        root = "file://" + folder
        spark.conf.set("spark.checkpoint.dir", root)
    return root.rstrip("/")


def fresh(spark: SparkSession, kind: str, tag: str) -> str:
    """A path in the shared folder that nothing else uses."""
    return f"{shared_root(spark)}/{kind}/{tag}-{uuid.uuid4().hex}"


def exists(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a stash that no later job reads."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def stash(df: DataFrame, tag: str) -> DataFrame:
    """Write to the shared folder and read back."""
    spark = df.sparkSession
    path = fresh(spark, "stash", tag)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
