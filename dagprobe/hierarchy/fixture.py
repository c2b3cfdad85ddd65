"""The 23-vertex running example and a three-label one, as literal graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from dagprobe.model.graph import DagFrame

#: Out-neighbours of the example's vertices (tree edges first, then the four others).
EXAMPLE = {
    1: [2, 14, 23], 2: [3, 10, 12, 13], 3: [4, 7, 9], 4: [5, 6], 7: [8, 6], 10: [11], 14: [15, 19],
    15: [16, 18], 16: [17], 18: [17], 19: [20, 22], 20: [21], 22: [11], 23: [21],
}


def example_edges() -> list[tuple[int, int]]:
    return [(u, v) for u, vs in EXAMPLE.items() for v in vs]


def example(spark: SparkSession) -> DagFrame:
    rows = ", ".join(f"({u}L, {v}L)" for u, v in example_edges())
    return DagFrame(spark.sql(f"SELECT 'example' AS graph_id, src, dst FROM VALUES {rows} AS t(src, dst)"))


def from_pairs(spark: SparkSession, pairs: list[tuple[int, int]], graph_id: str = "given") -> DagFrame:
    return DagFrame(spark.createDataFrame([(graph_id, u, v) for u, v in pairs], "graph_id string, src long, dst long"))


def labels(spark: SparkSession) -> DataFrame:
    """The three-label example: a root over vehicle and mammal, tiger below mammal."""
    return spark.sql("SELECT 'labels' AS graph_id, src, dst FROM VALUES (0L, 1L), (0L, 2L), (2L, 3L) AS t(src, dst)")
