"""Edge lists and tables in and out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dagprobe.model.graph import DagFrame

EDGE = "graph_id string, src long, dst long"


def read_edges(spark: SparkSession, path: str, form: str = "parquet", graph_id: str | None = None, **options) -> DagFrame:
    """Edges from parquet, orc, json, csv (src, dst, graph_id optional) or text (two ids a line)."""
    if form == "text":
        df = spark.read.text(path).select(F.split(F.trim("value"), r"[\s,]+").alias("p")).where(F.size("p") >= 2).select(F.get("p", 0).cast("long").alias("src"), F.get("p", 1).cast("long").alias("dst"))
    elif form == "csv":
        df = spark.read.options(header=True, **options).csv(path)
    else:
        df = spark.read.format(form).options(**options).load(path)
    if "graph_id" not in df.columns:
        df = df.withColumn("graph_id", F.lit(graph_id or "given"))
    return DagFrame(df.select(F.col("graph_id").cast("string").alias("graph_id"), F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).where("src <> dst").distinct())


def read_jdbc_edges(spark: SparkSession, url: str, table: str, **options) -> DagFrame:
    df = spark.read.format("jdbc").options(url=url, dbtable=table, **options).load()
    return DagFrame(df.select(F.lit(table).alias("graph_id"), F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")))


def write_edges(g: DagFrame, path: str, form: str = "parquet") -> None:
    """One folder for each graph."""
    g.edges.write.partitionBy("graph_id").format(form).mode("overwrite").save(path)


def save_bucketed(df: DataFrame, name: str, by: str = "src", buckets: int = 64) -> None:
    """A table bucketed and sorted by a column, so that later joins on it move only the other side."""
    df.write.bucketBy(buckets, by).sortBy(by).mode("overwrite").saveAsTable(name)


def write_metrics(metrics: DataFrame, path: str) -> None:
    metrics.write.partitionBy("graph_id").mode("overwrite").json(path)


def read_stream(spark: SparkSession, folder: str, schema: str, files: int = 1) -> DataFrame:
    """Parquet files of a folder as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder)


def to_memory(stream: DataFrame, name: str, mode: str = "append"):
    """Everything there is now, into an in-memory table."""
    return stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
