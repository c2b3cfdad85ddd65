"""Joins Spark lacks: ranges by buckets, as-of by a window over both sides, and a guarded broadcast."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def range_join(points: DataFrame, spans: DataFrame, key: str, at: str, start: str, end: str, width: int = 1024) -> DataFrame:
    """Rows with start <= at < end under one key. Spans are laid into buckets of a width; those that cover many buckets
    go into coarser ones (each level 64 times as wide), so a span takes at most 64 + 2 rows and a point one per level."""
    levels = [width * 64**i for i in range(6)]
    length = F.col(end) - F.col(start)
    level = F.lit(len(levels) - 1)
    for i in range(len(levels) - 2, -1, -1):
        level = F.when(length <= levels[i] * 64, i).otherwise(level)
    sizes = F.array(*[F.lit(x).cast("long") for x in levels])
    laid = spans.where(length > 0).withColumn("r_level", level).withColumn("r_width", F.get(sizes, F.col("r_level")))
    laid = laid.withColumn("r_bucket", F.explode(F.sequence(F.floor(F.col(start) / F.col("r_width")), F.floor((F.col(end) - 1) / F.col("r_width"))))).drop("r_width")
    each = points.withColumn("r_at", F.explode(F.array(*[F.struct(F.lit(i).alias("r_level"), F.floor(F.col(at) / x).alias("r_bucket")) for i, x in enumerate(levels)]))).select("*", "r_at.*").drop("r_at")
    return each.join(laid, [key, "r_level", "r_bucket"]).where((F.col(start) <= F.col(at)) & (F.col(at) < F.col(end))).drop("r_level", "r_bucket")


def asof_join(left: DataFrame, right: DataFrame, by: str, left_ts: str, right_ts: str, value: str) -> DataFrame:
    """For each left row the value of the latest right row of its key at or before it: one shuffle of both, no pairing."""
    a = left.withColumn("j_ts", F.col(left_ts)).withColumn("j_side", F.lit(1)).withColumn("j_value", F.lit(None).cast(right.schema[value].dataType))
    b = right.select(F.col(by), F.col(right_ts).alias("j_ts"), F.lit(0).alias("j_side"), F.col(value).alias("j_value"))
    both = a.unionByName(b, allowMissingColumns=True)
    last = F.last("j_value", ignorenulls=True).over(Window.partitionBy(by).orderBy("j_ts", "j_side").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn(f"asof_{value}", last).where("j_side = 1").drop("j_ts", "j_side", "j_value")


def join_small(left: DataFrame, right: DataFrame, on, how: str = "inner", most: int = 100_000) -> DataFrame:
    """Broadcasts the right side if it is counted to be small; else the planner shuffles."""
    return left.join(F.broadcast(right) if right.limit(most + 1).count() <= most else right, on, how)


def salted_join(left: DataFrame, right: DataFrame, on: str, salts: int = 16, how: str = "inner") -> DataFrame:
    """An equi-join whose hot keys are dealt to several tasks; the right side, unique by key, is repeated for each salt."""
    a = left.withColumn("j_salt", F.pmod(F.monotonically_increasing_id(), F.lit(salts)).cast("int"))
    b = right.withColumn("j_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [on, "j_salt"], how).drop("j_salt")


def first_of_each(df: DataFrame, by: list[str], order: list, k: int = 1) -> DataFrame:
    """The k first rows of each group."""
    return df.withColumn("j_rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("j_rank") <= k).drop("j_rank")
