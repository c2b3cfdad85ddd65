"""Averages, maxima and trends of search metrics, and the bounds they are held against."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

METHODS = {"first_yes": "first_yes_queries", "any_yes": "any_yes_queries", "baseline": "baseline_queries", "multi_bit_clicks": "multi_bit_clicks", "naive_clicks": "multi_bit_tests", "tests": "first_yes_tests"}


def tall(metrics: DataFrame) -> DataFrame:
    """graph_id, k, target, method, cost: one row for each method."""
    have = {m: c for m, c in METHODS.items() if c in metrics.columns}
    pairs = ", ".join(f"'{m}', cast({c} as long)" for m, c in have.items())
    return metrics.select("graph_id", "k", "target", F.expr(f"stack({len(have)}, {pairs}) as (method, cost)"))


def totals(metrics: DataFrame, *by: str) -> DataFrame:
    """by, method, n, total, most: counts, sums and maxima of every method's column, one row for each method only after that."""
    have = {m: c for m, c in METHODS.items() if c in metrics.columns}
    aggs = [x for m, c in have.items() for x in (F.sum(F.col(c).cast("long")).alias(f"{m}_total"), F.max(F.col(c).cast("long")).alias(f"{m}_most"))]
    rows = ", ".join(f"'{m}', {m}_total, {m}_most" for m in have)
    return metrics.groupBy(*by).agg(F.count("*").alias("n"), *aggs).select(*by, "n", F.expr(f"stack({len(have)}, {rows}) as (method, total, most)"))


def by_width(metrics: DataFrame) -> DataFrame:
    """graph_id, k, method, avg_cost, max_cost; null k: over the sweep."""
    return totals(metrics, "graph_id", "k").groupingSets([["graph_id", "k", "method"], ["graph_id", "method"]], "graph_id", "k", "method").agg((F.sum("total") / F.sum("n")).alias("avg_cost"), F.max("most").alias("max_cost"))


def by_level(metrics: DataFrame, levels: DataFrame) -> DataFrame:
    """The same by the target's level."""
    at = levels.select("graph_id", F.col("v").alias("target"), "level")
    return totals(metrics.join(at, ["graph_id", "target"]), "graph_id", "k", "level").select("graph_id", "k", "level", "method", (F.col("total") / F.col("n")).alias("avg_cost"), F.col("most").alias("max_cost"), F.col("n").alias("targets"))


def improvement(summary: DataFrame, better: str, worse: str) -> DataFrame:
    """graph_id, k, saving: share of the worse method's average that the better one saves."""
    wide = summary.where(F.col("method").isin(better, worse)).groupBy("graph_id", "k").pivot("method", [better, worse]).agg(F.first("avg_cost"))
    return wide.select("graph_id", "k", ((F.col(worse) - F.col(better)) / F.col(worse)).alias("saving"))


def without_outlier(metrics: DataFrame, cost: str = "first_yes_tests") -> DataFrame:
    """Averages without the target of the highest cost in each graph and k."""
    worst = metrics.groupBy("graph_id", "k").agg(F.max_by("target", F.struct(cost, "target")).alias("worst"))
    return metrics.join(worst, ["graph_id", "k"]).where("target <> worst").groupBy("graph_id", "k").agg(F.avg(cost).alias("avg_cost"))


def growth(summary: DataFrame, x: str = "k") -> DataFrame:
    """graph_id, method, slope of the average over the sweep, correlation of the maximum with 1/x."""
    return summary.where(F.col(x).isNotNull()).groupBy("graph_id", "method").agg(F.regr_slope("avg_cost", F.col(x)).alias("slope"), F.corr("max_cost", 1 / F.col(x)).alias("corr_inverse"))


def fanout_residual(summary: DataFrame, stats: DataFrame) -> DataFrame:
    """max_cost - ceil(max_out / k): what the largest fan-out doesn't explain."""
    return summary.where("k is not null").join(stats.select("graph_id", "max_out"), "graph_id").select("graph_id", "k", "method", (F.col("max_cost") - F.ceil(F.col("max_out") / F.col("k"))).alias("residual"))


def query_bound(n: int, d: int, k: int, oracle: str) -> float:
    """The lower bound's formula without its constant: log_k n + (d/k) log_d n, or log n for one-bit answers; the upper bounds are of the same order."""
    base = math.log2(n) if oracle == "any_yes" or k < 2 else math.log(n) / math.log(k)
    return base + d / k * (math.log(n) / math.log(max(d, 2)))


def prior_bound(n: int, d: int, k: int) -> float:
    """The earlier one-bit method's: log n log k + (d/k) log_d n."""
    return math.log2(n) * math.log2(max(k, 2)) + d / k * (math.log(n) / math.log(max(d, 2)))


def within_bound(metrics: DataFrame, n: int, d: int, factor: float = 4.0) -> DataFrame:
    """Rows whose cost is over factor times the formula: none are expected."""
    cases = tall(metrics).where(F.col("method").isin("first_yes", "any_yes"))
    ks = sorted(r[0] for r in cases.select("k").distinct().collect())
    limit = F.lit(None).cast("double")
    for k in ks:
        for o in ("first_yes", "any_yes"):
            limit = F.when((F.col("k") == k) & (F.col("method") == o), factor * query_bound(n, d, k, o) + 2).otherwise(limit)
    return cases.where(F.col("cost") > limit)
