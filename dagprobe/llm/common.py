"""Shared plumbing of the training-data operators: tables, materialisation, worker caches."""

from __future__ import annotations

import sys
import tempfile
import types
import uuid
from collections.abc import Callable

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Code points that separate words: space and U+0009 to U+000D.
BLANKS = " \t\n\x0b\x0c\r"
WORD = r"[^\x20\x09-\x0D]+"
BLANK_RUN = r"[\x20\x09-\x0D]+"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def ship_by_value() -> None:
    """Python functions of this package travel inside the task, so executors need no copy of the repository."""
    cloudpickle.register_pickle_by_value(sys.modules["dagprobe"])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir; only where that is unset and the driver is the only machine, a new local one is set."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not named:
        named = spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        named = "file://" + tempfile.mkdtemp(prefix="dagprobe-")
        spark.sparkContext.setCheckpointDir(named)
    return named


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write a table to the shared folder and read it back: the lineage ends there and a lost executor costs nothing.

    The files go when the driver's JVM ends.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/dagprobe/{spark.sparkContext.applicationId}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    return spark.read.schema(df.schema).parquet(path)


def small_or_none(df: DataFrame, rows: int) -> DataFrame | None:
    """The table under a broadcast hint if it is checked to hold at most `rows` rows, else None. `df` should be materialised."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else None


def text_of(name: str = "text") -> Column:
    """A null text counts as empty."""
    return F.coalesce(F.col(name), F.lit(""))


def row_key() -> Column:
    """A key of the row by id and text: it tells rows apart whose doc_id is null or shared, and is the same for repeated rows."""
    return F.xxhash64(F.col("doc_id").isNull(), F.col("doc_id"), F.col("text").isNull(), F.col("text"))


def ascii_lower(c: Column) -> Column:
    return F.translate(c, UPPER, UPPER.lower())


def uniform(*parts: Column) -> Column:
    """A repeatable number in [0, 1) from the hash of the given columns."""
    return F.shiftrightunsigned(F.xxhash64(*parts), 11).cast("double") / F.lit(float(1 << 53))


def process_cache(name: str, make: Callable):
    """An object kept for the life of a Python worker, across its tasks."""
    home = sys.modules.setdefault("_dagprobe_worker_cache", types.ModuleType("_dagprobe_worker_cache"))
    if not hasattr(home, name):
        setattr(home, name, make())
    return getattr(home, name)

