"""Durable intermediate tables: they cut a plan's lineage and outlive lost executors."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir.

    Where it is unset a temporary folder of this machine stands in, which only a local master may use.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="interplay-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def _folder(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/tables-{spark.sparkContext.applicationId}"


def settled(df: DataFrame, hint: str) -> DataFrame:
    """df, written to the shared folder and read again: later plans start there.  What is not dropped() stays until cleared()."""
    path = f"{_folder(df.sparkSession)}/{hint}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._settled_at = path
    return out


def dropped(*tables: DataFrame) -> None:
    """Removes tables that settled() made and that no plan, not even a later task's retry, reads any more."""
    for df in tables:
        path = df.__dict__.pop("_settled_at", None)
        if path is not None:
            _delete(df.sparkSession, path)


def cleared(spark: SparkSession) -> None:
    """Removes all tables that settled() has made in this application; for its end, or when no result of it is read any more."""
    _delete(spark, _folder(spark))


def _delete(spark: SparkSession, path: str) -> None:
    sc = spark.sparkContext
    at = sc._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(sc._jsc.hadoopConfiguration()).delete(at, True)
