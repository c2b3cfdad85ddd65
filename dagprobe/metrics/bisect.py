"""The cost of isolating the first yes by halving, as a column, a pandas UDF, a table function and a table."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dagprobe.metrics.cost import bisect_cost


def bisect_column(length: Column, rank: Column, known: bool, rounds: int = 32) -> Column:
    """As metrics.cost.bisect_cost, by an expression that halves at most `rounds` times (enough for any array)."""
    start = F.struct(length.cast("int").alias("n"), rank.cast("int").alias("r"), F.lit(known).alias("known"), F.lit(0).alias("asked"))

    def step(s: Column, _: Column) -> Column:
        half = F.floor(s["n"] / 2).cast("int")
        left = s["r"] <= half
        more = s["n"] > 1
        return F.struct(F.when(~more, s["n"]).when(left, half).otherwise(s["n"] - half).alias("n"), F.when(more & ~left, s["r"] - half).otherwise(s["r"]).alias("r"), (s["known"] | (more & left)).alias("known"), (s["asked"] + more.cast("int")).alias("asked"))

    return F.aggregate(F.sequence(F.lit(1), F.greatest(F.lit(1), F.ceil(F.log2(F.greatest(length, F.lit(2)))).cast("int"))), start, step, lambda s: s["asked"] + F.when(s["known"], 0).otherwise(1))


def bisect_udf():
    """bisect_cost(len, rank, known) for SQL, batch by batch."""

    @F.pandas_udf("int")
    def cost(length: pd.Series, rank: pd.Series, known: pd.Series) -> pd.Series:
        return pd.Series([bisect_cost(int(n), int(r), bool(k)) for n, r, k in zip(length, rank, known, strict=True)])

    return cost


def bisect_table(spark: SparkSession, most: int) -> DataFrame:
    """length, rank, known, asked for all lengths up to `most`."""
    grid = spark.range(1, most + 1).select(F.col("id").cast("int").alias("length")).select("length", F.explode(F.sequence(F.lit(1), F.col("length"))).alias("rank")).select("length", "rank", F.explode(F.array(F.lit(False), F.lit(True))).alias("known"))
    return grid.withColumn("asked", F.when(F.col("known"), bisect_column(F.col("length"), F.col("rank"), True)).otherwise(bisect_column(F.col("length"), F.col("rank"), False)))


def bisect_of_orders(orders: DataFrame) -> DataFrame:
    """o_orderkey, length, rank, known, asked: what it costs to isolate every order among its customer's orders by key."""
    of = Window.partitionBy("o_custkey")
    grid = orders.select("o_orderkey", F.count("*").over(of).cast("int").alias("length"), F.row_number().over(of.orderBy("o_orderkey")).alias("rank")).withColumn("known", F.explode(F.array(F.lit(False), F.lit(True))))
    return grid.withColumn("asked", F.when(F.col("known"), bisect_column(F.col("length"), F.col("rank"), True)).otherwise(bisect_column(F.col("length"), F.col("rank"), False)))


#: The same by a recursive query.
BISECT_SQL = """
WITH RECURSIVE s AS (SELECT o_orderkey, CAST(count(*) OVER (PARTITION BY o_custkey) AS INT) AS length, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS INT) AS rank FROM orders),
g AS (SELECT DISTINCT length, rank, k AS known FROM s, (VALUES (FALSE), (TRUE)) c(k)),
w AS (SELECT length, rank, known, length AS n, rank AS r, known AS kn, 0 AS asked FROM g
  UNION ALL SELECT length, rank, known, CASE WHEN r <= n // 2 THEN n // 2 ELSE n - n // 2 END, CASE WHEN r <= n // 2 THEN r ELSE r - n // 2 END, kn OR r <= n // 2, asked + 1 FROM w WHERE n > 1)
SELECT s.o_orderkey, s.length, s.rank, w.known, CAST(w.asked + CASE WHEN w.kn THEN 0 ELSE 1 END AS INT) AS asked FROM s JOIN w ON w.length = s.length AND w.rank = s.rank WHERE w.n = 1
"""


def expand_bisect_udtf():
    """Table function: the halves asked while the first yes of a sequence is isolated: step, asked, answer."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="step: int, asked: array<bigint>, answer: boolean")
    class ExpandBisect:
        def eval(self, seq: list, rank: int, known: bool):
            step = 0
            while len(seq) > 1:
                half = len(seq) // 2
                step += 1
                hit = rank <= half
                yield step, seq[:half], hit
                seq, rank, known = (seq[:half], rank, True) if hit else (seq[half:], rank - half, known)
            if not known:
                yield step + 1, seq, True

    return ExpandBisect
