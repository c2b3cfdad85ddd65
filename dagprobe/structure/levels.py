"""Levels, degrees, spanning trees and subtree sizes of edge tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dagprobe.io.lineage import cut
from dagprobe.model.graph import DagFrame


def levels(g: DagFrame) -> DataFrame:
    """graph_id, v, level: shortest path length from the root. Only the frontier moves; the edges stay."""
    frontier = cut(g.roots().withColumn("level", F.lit(0)), "frontier")
    seen = frontier
    while True:
        reached = g.edges.join(frontier.select("graph_id", F.col("v").alias("src"), "level"), ["graph_id", "src"]).select("graph_id", F.col("dst").alias("v"), (F.col("level") + 1).alias("level")).distinct()
        frontier = cut(reached.join(seen, ["graph_id", "v"], "left_anti"), "frontier")
        if not frontier.limit(1).count():
            return seen
        seen = seen.unionByName(frontier)


def degree_by_level(g: DagFrame) -> DataFrame:
    """graph_id, level, n, avg_out, max_out."""
    out = g.edges.groupBy("graph_id", F.col("src").alias("v")).agg(F.count("*").alias("d"))
    each = levels(g).join(out, ["graph_id", "v"], "left").withColumn("d", F.coalesce("d", F.lit(0)))
    return each.groupBy("graph_id", "level").agg(F.count("*").alias("n"), F.avg("d").alias("avg_out"), F.max("d").alias("max_out"))


def spanning_tree(g: DagFrame, level: DataFrame | None = None) -> DataFrame:
    """graph_id, v, parent: of each vertex the in-neighbour of the lowest level, then id."""
    level = levels(g) if level is None else level
    up = g.edges.join(level.select("graph_id", F.col("v").alias("src"), "level"), ["graph_id", "src"])
    return up.groupBy("graph_id", F.col("dst").alias("v")).agg(F.min_by("src", F.struct("level", "src")).alias("parent"))


def depths(parents: DataFrame, roots: DataFrame) -> DataFrame:
    """graph_id, v, parent, depth in a tree given by its parents, by pointer doubling: rounds grow with the logarithm of the depth."""
    hop = cut(parents.select("graph_id", "v", F.col("parent").alias("up"), F.lit(1).alias("depth")).unionByName(roots.select("graph_id", "v", F.lit(None).cast("long").alias("up"), F.lit(0).alias("depth"))), "hop")
    while hop.where("up is not null").limit(1).count():
        far = hop.select("graph_id", F.col("v").alias("up"), F.col("up").alias("far"), F.col("depth").alias("more"))
        hop = cut(hop.join(far, ["graph_id", "up"], "left").select("graph_id", "v", F.col("far").alias("up"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth")), "hop")
    return hop.select("graph_id", "v", "depth").join(parents, ["graph_id", "v"], "left")


def tree_sizes(parents: DataFrame, roots: DataFrame, depth: DataFrame | None = None) -> DataFrame:
    """graph_id, v, size of the subtree, from the deepest level up."""
    depth = cut(depths(parents, roots), "depth") if depth is None else depth
    deepest = depth.agg(F.max("depth")).first()[0] or 0
    done = None
    below = None  # sums for the parents, from the level underneath
    for d in range(deepest, -1, -1):
        here = depth.where(F.col("depth") == d).select("graph_id", "v", "parent")
        here = here.withColumn("size", F.lit(1).cast("long")) if below is None else here.join(below, ["graph_id", "v"], "left").withColumn("size", 1 + F.coalesce("add", F.lit(0))).drop("add")
        here = cut(here, "sizes")
        below = here.groupBy("graph_id", F.col("parent").alias("v")).agg(F.sum("size").alias("add"))
        done = here if done is None else done.unionByName(here)
    return done.select("graph_id", "v", "size")


def preorder(parents: DataFrame, roots: DataFrame) -> DataFrame:
    """graph_id, v, parent, pre, size, depth of a tree, siblings in order of id."""
    from dagprobe.order.heavy_dfs import numbered

    sizes = cut(tree_sizes(parents, roots), "sizes")
    children = parents.join(sizes, ["graph_id", "v"]).withColumn("child_rank", F.row_number().over(Window.partitionBy("graph_id", "parent").orderBy("v")))
    return numbered(children, roots.join(sizes, ["graph_id", "v"]))
