"""Scratch tables in the shared folder that ``spark.checkpoint.dir`` names (a local one only where it is unset)."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def scratch_dir(spark: SparkSession) -> str:
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        folder = "file://" + tempfile.mkdtemp(prefix="solenoid-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new path with its file system's name, deleted when the driver ends."""
    jpath = spark._jvm.org.apache.hadoop.fs.Path(f"{scratch_dir(spark).rstrip('/')}/solenoid-{name}-{uuid.uuid4().hex}")
    fs = jpath.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf())
    fs.deleteOnExit(jpath)
    return re.sub("^file:/(?!/)", "file:///", fs.makeQualified(jpath).toString())


def durable(df: DataFrame, name: str) -> DataFrame:
    """``df`` written once and read back: the lineage ends there, and it survives lost executors."""
    path = scratch_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def forget(*tables: DataFrame) -> None:
    """Deletes what ``durable`` wrote for these tables; other tables are left alone. Nothing may read them any more."""
    for df in tables:
        if path := getattr(df, "_scratch", None):
            jpath = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            jpath.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(jpath, True)
