"""The SQL surface: views of graphs, trees and metrics, and the functions that go with them."""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

from dagprobe.metrics.bisect import bisect_udf, expand_bisect_udtf


def register(spark: SparkSession, edges: DataFrame | None = None, tree: DataFrame | None = None, metrics: DataFrame | None = None) -> None:
    """Views dag_edge, dag_tree, dag_search_metric; functions bisect_cost, expand_bisect, is_ancestor, click_cost."""
    for df, name in ((edges, "dag_edge"), (tree, "dag_tree"), (metrics, "dag_search_metric")):
        if df is not None:
            df.createOrReplaceTempView(name)
    spark.udf.register("bisect_cost", bisect_udf())
    spark.udtf.register("expand_bisect", expand_bisect_udtf())
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION is_ancestor(a_pre BIGINT, a_size BIGINT, d_pre BIGINT) RETURNS BOOLEAN RETURN a_pre <= d_pre AND d_pre < a_pre + a_size")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION click_cost(asked INT, yes INT) RETURNS INT RETURN least(asked, yes + 1)")


@contextmanager
def recursion_of_any_size(spark: SparkSession):
    """While it is open, recursive queries return as many rows as they have: by default Spark refuses more than a million."""
    name = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "-1")
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)


#: Levels by a recursive query over dag_edge.
LEVELS_SQL = """
WITH RECURSIVE walk(v, level) AS (
  SELECT src, 0 FROM dag_edge WHERE src NOT IN (SELECT dst FROM dag_edge) GROUP BY src
  UNION ALL SELECT e.dst, w.level + 1 FROM walk w JOIN dag_edge e ON e.src = w.v
) SELECT v, min(level) AS level FROM walk GROUP BY v
"""
