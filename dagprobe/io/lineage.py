"""Cutting lineage with files that every executor can read."""

from __future__ import annotations

import sys
import tempfile
import uuid

from pyspark import cloudpickle
from pyspark.sql import DataFrame


def ship_by_value() -> None:
    """Functions of this package travel inside tasks: executors need no copy of the repository."""
    cloudpickle.register_pickle_by_value(sys.modules["dagprobe"])


def shared_folder(spark) -> str:
    """The folder named in spark.checkpoint.dir; only where that is unset and the driver is the only machine, a new local one is set."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        named = "file://" + tempfile.mkdtemp(prefix="dagprobe-")
        spark.sparkContext.setCheckpointDir(named)
    return named


def cut(df: DataFrame, tag: str = "step") -> DataFrame:
    """Write to the folder in spark.checkpoint.dir and read back; the files go when the driver's JVM ends."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/dagprobe/{spark.sparkContext.applicationId}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    return spark.read.schema(df.schema).parquet(path)


def apart(df: DataFrame) -> DataFrame:
    """A side of a join that is shuffled. The planner takes the files of `cut` for as large as they are on disk, where columns of
    equal values take nothing, and would broadcast millions of rows through the driver."""
    return df.hint("merge")
