"""Frames in the shared folder of a session."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; one of our own only where none is set and every task runs on this machine."""
    known = spark.conf.get("spark.checkpoint.dir", None)
    if known:
        return known
    set_dir = spark.sparkContext._jsc.sc().getCheckpointDir()
    if set_dir.isDefined():
        return set_dir.get()
    master = spark.sparkContext.master
    if master != "local" and not master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    made = "file://" + tempfile.mkdtemp(prefix="listrank-")
    spark.sparkContext.setCheckpointDir(made)
    return made


def stored(df: DataFrame) -> DataFrame:
    """``df`` written to the shared folder and read back: later plans start from files, not from its lineage."""
    path = f"{shared_dir(df.sparkSession)}/listrank-core/{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._listrank_path = path
    return out


def forget(df: DataFrame) -> None:
    """Delete a frame made by ``stored`` that no later plan reads."""
    path = getattr(df, "_listrank_path", None)
    if path:
        spark = df.sparkSession
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
