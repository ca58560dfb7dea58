"""Shared working storage and lineage cuts."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_STAGED: list[str] = []


def scratch_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir or setCheckpointDir; a temporary one only where all runs on this machine."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not folder:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        if not current.isDefined() and not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        folder = current.get() if current.isDefined() else tempfile.mkdtemp(prefix="blockloom_")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Run df once and return it without its lineage, on reliable storage."""
    scratch_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write df as Parquet in the shared folder and read it back; for large frames. clear() deletes what was staged."""
    path = f"{scratch_dir(df.sparkSession)}/{name}_{uuid.uuid4().hex}"
    df.write.parquet(path)
    _STAGED.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder through Spark's own file systems."""
    jvm, hadoop = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(hadoop).delete(where, True)


def clear(spark: SparkSession) -> None:
    """Delete all that stage() wrote in this process; for the end of a job, when no result is read any more."""
    while _STAGED:
        remove(spark, _STAGED.pop())
