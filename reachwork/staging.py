"""Shared-folder staging: cut lineage by writing Parquet where every executor can read it.

The folder is the session's ``spark.checkpoint.dir``.  Where that is unset (unit
tests, a laptop) a temporary folder is made and kept for the process.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_LOCAL: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share, without a trailing slash."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return _LOCAL.setdefault("dir", "file://" + tempfile.mkdtemp(prefix="reachwork-"))


def fresh_path(spark: SparkSession, name: str) -> str:
    """A new path below the shared folder."""
    return f"{shared_dir(spark)}/stage-{name}-{uuid.uuid4().hex}"


def write_stage(df: DataFrame, name: str) -> str:
    """Write ``df`` once and return its path."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    return path


def stage(df: DataFrame, name: str) -> DataFrame:
    """``df`` written to the shared folder and read again: one evaluation, no lineage."""
    spark = df.sparkSession
    schema = df.schema
    return spark.read.schema(schema).parquet(write_stage(df, name))


def drop_path(spark: SparkSession, path: str) -> None:
    """Delete a staged path that no plan needs any more."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def clear_stages(spark: SparkSession) -> None:
    """Delete all staged folders of the shared folder.  DataFrames that read them are void then."""
    jvm = spark.sparkContext._jvm
    root = jvm.org.apache.hadoop.fs.Path(shared_dir(spark))
    fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    for status in fs.globStatus(jvm.org.apache.hadoop.fs.Path(root, "stage-*")) or []:
        fs.delete(status.getPath(), True)
