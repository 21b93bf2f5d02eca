"""Tables that a run keeps in the folder that driver and executors share."""

from __future__ import annotations

import re
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new path below spark.checkpoint.dir; unset, below a folder of our own in local mode only."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        if found.isDefined():
            root = found.get()
        elif re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            root = "file://" + tempfile.mkdtemp(prefix="revidx-")
            spark.sparkContext.setCheckpointDir(root)
        else:
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return f"{root.rstrip('/')}/revidx/{name}-{uuid.uuid4().hex}"


#: Spark deletes the shuffle files of a run when it is over, not when the driver's memory is cleaned.
CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_passing: list[list[str]] = []


def stash(df: DataFrame, name: str) -> DataFrame:
    """Write a frame and read it again: what follows starts from there, and has sizes to plan with."""
    spark = df.sparkSession
    path, before = scratch_path(spark, name), spark.conf.get(CLEAN, "false")
    spark.conf.set(CLEAN, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(CLEAN, before)
    if _passing:
        _passing[-1].append(path)
    return spark.read.schema(df.schema).parquet(path)


@contextmanager
def passing(spark: SparkSession):
    """Frames stashed within it are deleted at its end: nothing that is read later may start from them."""
    _passing.append([])
    try:
        yield
    finally:
        for at in _passing.pop():
            path = spark._jvm.org.apache.hadoop.fs.Path(at)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
