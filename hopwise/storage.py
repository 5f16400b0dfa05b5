"""Cutting lineage with tables in the shared folder that the cluster names."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a local session that names none (tests) gets a local folder, a cluster
    an error, since its executors would each write to a disk of their own."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named:
        return named
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    local = tempfile.mkdtemp(prefix="hopwise-checkpoints-")
    atexit.register(shutil.rmtree, local, ignore_errors=True)
    spark.sparkContext.setCheckpointDir(local)
    return spark.sparkContext.getCheckpointDir()


def _hadoop_path(spark: SparkSession, path: str) -> tuple:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), p


def new_path(spark: SparkSession, label: str) -> str:
    """A place of its own in the shared folder; what is written there goes when the application ends."""
    path = f"{shared_dir(spark)}/hopwise-{label}-{uuid.uuid4().hex}"
    fs, p = _hadoop_path(spark, path)
    # A folder is deleted at the end only if it is there when that is asked for.
    fs.mkdirs(p)
    fs.deleteOnExit(p)
    return f"{path}/rows"


def discard(spark: SparkSession, path: str) -> None:
    """Delete what new_path() named before the application ends."""
    fs, p = _hadoop_path(spark, path)
    fs.delete(p, True)


def stored(df: DataFrame, label: str, **options: str) -> DataFrame:
    """df written to the shared folder and read back; executors may be lost afterwards."""
    path = new_path(df.sparkSession, label)
    df.write.options(**options).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
