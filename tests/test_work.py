"""Timings dealt to tasks."""

import numpy as np
from pyspark.sql import functions as F

from dagprobe.hierarchy import fixture
from dagprobe.model.graph import DagFrame
from dagprobe.order import heavy_dfs as H
from dagprobe.search import kernel


def test_work_counts_and_searches(spark):
    g = fixture.example(spark)
    rows = {r.method: r for r in H.work(g, searches=4).collect()}
    dag = kernel.LocalDag.of(fixture.example_edges(), 1)
    assert set(rows) == {"recompute", "base", "bridge"}
    for m, r in rows.items():
        w = kernel.heavy_dfs(dag, m).work
        assert (r.edges, r.updates, r.aggregates) == (w["edges"], w["updates"], w["aggregates"]) and r.search_seconds > r.seconds > 0
    assert [r.search_seconds for r in H.work(g, ("base",)).collect()] == [None]


def test_methods_and_searches_run_in_tasks_of_their_own(spark):
    plan = H.work(fixture.example(spark), searches=4)._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapGroupsInPandas [graph_id" in plan and "method" in plan.split("FlatMapGroupsInPandas")[1].split("]")[0]


def test_edges_are_not_copied_for_every_task(spark):
    plan = H.work(fixture.example(spark), searches=4)._jdf.queryExecution().optimizedPlan().toString()
    assert "src#" not in plan and "dst#" not in plan


def test_graphs_of_one_table_and_arrays_as_pairs(spark):
    g = fixture.example(spark)
    pairs = fixture.example_edges()
    two = DagFrame(g.edges.unionByName(g.edges.select(F.lit("other").alias("graph_id"), (F.col("src") + 100).alias("src"), (F.col("dst") + 100).alias("dst"))))
    rows = H.work(two, ("base",), searches=3).collect()
    assert {r.graph_id for r in rows} == {"other", g.edges.first().graph_id} and len({(r.edges, r.updates) for r in rows}) == 1
    ends = np.array(pairs[::-1])
    assert kernel.LocalDag.of_arrays(ends[:, 0], ends[:, 1], 1) == kernel.LocalDag.of(pairs, 1)
