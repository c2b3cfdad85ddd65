"""Size statistics: what lies behind bridges as a tree is counted by degrees alone."""

import random

from pyspark.sql import functions as F

from dagprobe.hierarchy import fixture
from dagprobe.hierarchy import tables as T
from dagprobe.model.graph import DagFrame
from dagprobe.structure import bridges as B
from dagprobe.structure import levels as L
from tests.test_lockstep_sizes import with_lone_leaves


def parts(pairs) -> dict[int, int]:
    """Vertex -> a name of its component, directions ignored."""
    name = {v: v for p in pairs for v in p}

    def top(v):
        while name[v] != v:
            v = name[v]
        return v

    for u, v in pairs:
        name[top(u)] = top(v)
    return {v: top(v) for v in name}


def stats(pairs) -> tuple[int, ...]:
    """n, m, bridges, delta, max_out by the definitions."""
    cycles = [p for p in pairs if (x := parts([q for q in pairs if q != p])).get(p[0], -1) == x.get(p[1], -2)]
    where, srcs = parts(cycles), [u for u, _ in pairs]
    inside = [where[u] for u, _ in cycles]
    return len({v for p in pairs for v in p}), len(pairs), len(pairs) - len(cycles), max(map(inside.count, inside), default=0), max(map(srcs.count, srcs))


def test_many_graphs_at_once(spark):
    rng = random.Random(5)
    graphs = {f"seed {s}": with_lone_leaves(s)[0] for s in range(4)} | {"tree": [(rng.randrange(v), v) for v in range(1, 40)], "two": [(0, 1), (0, 2), (1, 3), (2, 3), (3, 4), (4, 5), (4, 6), (5, 7), (6, 7), (5, 8)]}
    rows = [(name, u, v) for name, pairs in graphs.items() for u, v in pairs]
    got = B.graph_stats(DagFrame(spark.createDataFrame(rows, "graph_id string, src long, dst long"))).collect()
    assert {r.graph_id: tuple(r)[1:] for r in got} == {name: stats(pairs) for name, pairs in graphs.items()}


def test_trees_are_not_walked(spark, monkeypatch):
    chain = DagFrame(spark.range(40).select(F.lit("chain").alias("graph_id"), F.col("id").alias("src"), (F.col("id") + 1).alias("dst")))
    steps = []
    for m in (B, L):
        monkeypatch.setattr(m, "cut", lambda df, tag="step", f=m.cut: steps.append(tag) or f(df, tag))
    assert tuple(B.graph_stats(chain).first()) == ("chain", 41, 40, 40, 0, 1) and len(steps) < 5


def test_trees_below_cycles_stay_out(spark):
    """Of the example with a chain below one vertex, only what reaches the vertices with several in-edges is looked at."""
    pairs = fixture.example_edges() + [(2, 100)] + [(v, v + 1) for v in range(100, 130)]
    g = fixture.from_pairs(spark, pairs)
    core = {(r.src, r.dst) for r in B.knots(g, spark.createDataFrame([("given", v) for v in (6, 11, 17, 21)], "graph_id string, v long")).edges.collect()}
    assert core == {p for p in fixture.example_edges() if p[1] not in (5, 8, 9, 12, 13)}
    assert tuple(B.graph_stats(g).first())[1:] == stats(pairs)


def test_events_are_not_broadcast(spark, small):
    """The first join keeps event types alone, so the planner took the events for the smaller side, at any number of them."""
    plan = T.time_tree(spark, small).edges._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "BuildLeft" not in plan
