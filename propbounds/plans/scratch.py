"""Shared scratch space of a job: reliable checkpoints and intermediate tables.

Everything that must survive the loss of an executor goes below the folder that the
session names in ``spark.checkpoint.dir``. Only where that is unset and the
session runs on one machine (tests, notebooks) is a folder of our own used; on a cluster that is an error.
"""

from __future__ import annotations

import atexit
import os
import shutil
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Only where no shared folder is named: a folder of this process, gone when it ends.
LOCAL_FALLBACK = f"/tmp/checkpoints/propbounds-{os.getpid()}"
_WRITTEN: list[str] = []


def checkpoint_dir(spark: SparkSession) -> str:
    """The folder for checkpoints, set on the context if nothing has set it yet."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = LOCAL_FALLBACK
        atexit.register(shutil.rmtree, LOCAL_FALLBACK, ignore_errors=True)
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(named)
    return named


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it back."""
    spark = df.sparkSession
    path = f"{checkpoint_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    _WRITTEN.append(path)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_scratch(spark: SparkSession) -> None:
    """Remove every table that this process has written; results that still need one are lost."""
    while _WRITTEN:
        remove(spark, _WRITTEN.pop())


class Rounds:
    """State of an iteration: each round is a table, and only the last two are kept.

    A written table instead of ``checkpoint()``: a checkpointed plan carries the estimated
    size of the plan it came from, which multiplies with every join of a loop, whereas a
    table has the size of its files.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.base, self.n = spark, f"{checkpoint_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}", 0
        _WRITTEN.append(self.base)

    def keep(self, df: DataFrame) -> DataFrame:
        self.n += 1
        path = f"{self.base}/{self.n}"
        df.write.parquet(path)
        if self.n > 2:
            remove(self.spark, f"{self.base}/{self.n - 2}")
        return self.spark.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, path: str) -> None:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)
