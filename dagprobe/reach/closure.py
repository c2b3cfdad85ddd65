"""Who reaches whom: closure by joins, restricted to the targets at hand, and an index that replaces it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagprobe.io.lineage import apart, cut
from dagprobe.model.graph import DagFrame


def ancestors_of(g: DagFrame, targets: DataFrame) -> DataFrame:
    """targets(graph_id, target) -> graph_id, u, target: every u that reaches the target, itself included; as many rows as
    the targets have ancestors, never n squared."""
    frontier = cut(targets.select("graph_id", F.col("target").alias("u"), "target").distinct(), "frontier")
    seen = frontier
    while True:
        up = g.edges.join(apart(frontier.withColumnRenamed("u", "dst")), ["graph_id", "dst"]).select("graph_id", F.col("src").alias("u"), "target").distinct()
        frontier = cut(up.join(apart(seen), ["graph_id", "u", "target"], "left_anti"), "frontier")
        if not frontier.limit(1).count():
            return seen
        seen = seen.unionByName(frontier)


def closure(g: DagFrame) -> DataFrame:
    """graph_id, u, target for all vertices: for small graphs."""
    return ancestors_of(g, g.vertices.withColumnRenamed("v", "target"))


def reach_index(g: DagFrame) -> tuple[DataFrame, DataFrame]:
    """Two tables that answer any reach question without the closure of the whole graph: chain(graph_id, v, comp, at) has, for
    each component on v's way up the tree of components, the vertex at which that way leaves it (v itself in its own);
    inner(graph_id, comp, u, x) is the closure inside components. u reaches v iff (u, at) is inner in u's component."""
    from dagprobe.structure.bridges import bridges, components

    bridge = cut(bridges(g), "bridges")
    comp = cut(components(g, bridge), "components")
    up = cut(bridge.select("graph_id", F.col("dst").alias("comp"), F.col("src").alias("at")).join(comp.select("graph_id", F.col("v").alias("at"), F.col("comp").alias("up")), ["graph_id", "at"]), "up")
    level = comp.select("graph_id", "v", "comp", F.col("v").alias("at"))
    chain = level
    while True:
        level = cut(level.select("graph_id", "v", "comp").join(up, ["graph_id", "comp"]).select("graph_id", "v", F.col("up").alias("comp"), "at"), "chain")
        if not level.limit(1).count():
            break
        chain = chain.unionByName(level)
    inside = g.edges.join(bridge, ["graph_id", "src", "dst"], "left_anti")
    inner = ancestors_of(DagFrame(inside), comp.select("graph_id", F.col("v").alias("target"))).withColumnRenamed("target", "x")
    return chain, inner.join(comp.select("graph_id", F.col("v").alias("u"), "comp"), ["graph_id", "u"])


def reaches(pairs: DataFrame, index: tuple[DataFrame, DataFrame]) -> DataFrame:
    """pairs(graph_id, u, v) -> those in which u reaches v."""
    chain, inner = index
    own = inner.select("graph_id", "u", "comp").distinct()
    way = pairs.join(own, ["graph_id", "u"]).join(chain, ["graph_id", "v", "comp"])
    return way.join(inner.withColumnRenamed("x", "at"), ["graph_id", "u", "comp", "at"], "left_semi").select("graph_id", "u", "v")
