"""Separators, flanks, stars and child probes as DataFrame operations on tree rows (graph_id, v, parent, child_rank, pre, post, size, depth)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dagprobe.io.lineage import cut


def is_ancestor(a_pre: Column, a_size: Column, d_pre: Column) -> Column:
    """Whether the first vertex is above the second or is it, by preorder intervals."""
    return (a_pre <= d_pre) & (d_pre < a_pre + a_size)


def k_separator(tree: DataFrame, k: int) -> DataFrame:
    """graph_id, v: the root, and from the deepest level up each vertex of whose subtree more than n/k vertices are left
    without the members below it."""
    n = tree.groupBy("graph_id").agg(F.count("*").alias("n"))
    limits = cut(tree.join(n, "graph_id").withColumn("most", F.floor(F.col("n") / k)), "limits")
    deepest = limits.agg(F.max("depth")).first()[0] or 0
    below, out = None, None
    for d in range(deepest, -1, -1):
        here = limits.where(F.col("depth") == d).select("graph_id", "v", "parent", "most")
        here = here.withColumn("rest", F.lit(1).cast("long")) if below is None else here.join(below, ["graph_id", "v"], "left").withColumn("rest", 1 + F.coalesce("add", F.lit(0))).drop("add")
        here = cut(here.withColumn("chosen", (F.col("rest") > F.col("most")) | F.col("parent").isNull()), "separator")
        below = here.where("not chosen").groupBy("graph_id", F.col("parent").alias("v")).agg(F.sum("rest").alias("add"))
        took = here.where("chosen").select("graph_id", "v")
        out = took if out is None else out.unionByName(took)
    return out


def left_flank(tree: DataFrame, of: DataFrame) -> DataFrame:
    """of(graph_id, u) -> graph_id, u, w: what lies wholly left of u and has a parent above u. Climbs to the ancestors and
    takes their earlier siblings, so no range join is needed: as many rows as there are answers."""
    up = cut(of.join(tree.select("graph_id", F.col("v").alias("u"), F.col("parent"), F.col("child_rank").alias("r")), ["graph_id", "u"]), "climb")
    way = up
    above = tree.select("graph_id", F.col("v").alias("parent"), F.col("parent").alias("next"), F.col("child_rank").alias("next_r"))
    while True:
        up = cut(up.where("parent is not null").join(above, ["graph_id", "parent"]).select("graph_id", "u", F.col("next").alias("parent"), F.col("next_r").alias("r")), "climb")
        if not up.limit(1).count():
            break
        way = way.unionByName(up)
    siblings = tree.select("graph_id", "parent", F.col("v").alias("w"), F.col("child_rank").alias("w_r"))
    return way.where("parent is not null and r > 1").join(siblings, ["graph_id", "parent"]).where("w_r < r").select("graph_id", "u", "w")


def left_flank_by_range(tree: DataFrame, of: DataFrame, width: int = 1024) -> DataFrame:
    """The same from the definition by intervals, through the bucketed range join: the parent's interval holds u, w ends before it."""
    from dagprobe.relational.joins import range_join

    me = of.join(tree.select("graph_id", F.col("v").alias("u"), F.col("pre").alias("u_pre")), ["graph_id", "u"])
    up = tree.select("graph_id", F.col("v").alias("p"), F.col("pre").alias("start"), (F.col("pre") + F.col("size")).alias("end"))
    held = range_join(me, up, "graph_id", "u_pre", "start", "end", width).where("p <> u")
    kids = tree.select("graph_id", F.col("parent").alias("p"), F.col("v").alias("w"), F.col("pre").alias("w_pre"), F.col("size").alias("w_size"))
    return held.select("graph_id", "u", "u_pre", "p").join(kids, ["graph_id", "p"]).where("w_pre + w_size <= u_pre").select("graph_id", "u", "w")


def star_by_post(members: DataFrame, reach: DataFrame, tree: DataFrame) -> DataFrame:
    """members(graph_id, query_id, v), reach(graph_id, u, target) -> graph_id, query_id, target, star: the reaching member of lowest post."""
    hit = members.join(reach.withColumnRenamed("u", "v"), ["graph_id", "v"]).join(tree.select("graph_id", "v", "post"), ["graph_id", "v"])
    return hit.groupBy("graph_id", "query_id", "target").agg(F.min_by("v", "post").alias("star"))


def star_by_definition(members: DataFrame, reach: DataFrame, tree: DataFrame) -> DataFrame:
    """The same from the definition: of the reaching members without a reaching member below them, the first in discovery.

    A member has one below it iff the next reaching member in discovery lies in its interval."""
    hit = members.join(reach.withColumnRenamed("u", "v"), ["graph_id", "v"]).join(tree.select("graph_id", "v", "pre", "size"), ["graph_id", "v"])
    following = F.lead("pre").over(Window.partitionBy("graph_id", "query_id", "target").orderBy("pre"))
    low = hit.withColumn("following", following).where("following is null or following >= pre + size")
    return low.groupBy("graph_id", "query_id", "target").agg(F.min_by("v", "pre").alias("star"))


def recurse_vertices(tree: DataFrame, separator: DataFrame, s: DataFrame) -> DataFrame:
    """s(graph_id, s) -> graph_id, s, v: the subtree of s without those of separator members below s."""
    sep = separator.withColumn("in_sep", F.lit(True))
    marked = tree.join(sep, ["graph_id", "v"], "left")
    level = cut(s.select("graph_id", "s", F.col("s").alias("v")), "recurse")
    out = level
    kids = marked.where("in_sep is null").select("graph_id", F.col("parent").alias("p"), "v")
    while True:
        level = cut(level.withColumnRenamed("v", "p").join(kids, ["graph_id", "p"]).select("graph_id", "s", "v"), "recurse")
        if not level.limit(1).count():
            return out
        out = out.unionByName(level)


def child_probe(tree: DataFrame, reach: DataFrame, of: DataFrame, k: int) -> DataFrame:
    """of(graph_id, p, target) -> graph_id, p, target, child (null: none reaches), x, groups: the first reaching child, its
    place, and the groups of k that are asked until it shows."""
    kids = tree.where("parent is not null").select("graph_id", F.col("parent").alias("p"), F.col("v").alias("u"), "child_rank")
    # What reaches a target first, then which of it are children: never all children for every target.
    hit = of.join(reach, ["graph_id", "target"]).join(kids, ["graph_id", "p", "u"]).groupBy("graph_id", "p", "target").agg(F.min_by("u", "child_rank").alias("child"), F.min("child_rank").alias("x"))
    count = kids.groupBy("graph_id", "p").agg(F.count("*").alias("y"))
    return of.join(hit, ["graph_id", "p", "target"], "left").join(count, ["graph_id", "p"], "left").select("graph_id", "p", "target", "child", "x", F.ceil(F.coalesce("x", "y", F.lit(0)) / k).alias("groups"))


def dfs_violations(tree: DataFrame, reach: DataFrame) -> DataFrame:
    """Pairs a before b, b not below a, with a reaching b: an order of discovery has none.

    For each target, a's that reach it and are not above it come from the reach rows alone."""
    place = tree.select("graph_id", "v", "pre", "size")
    a = reach.join(place.select("graph_id", F.col("v").alias("u"), F.col("pre").alias("a_pre"), F.col("size").alias("a_size")), ["graph_id", "u"])
    b = a.join(place.select("graph_id", F.col("v").alias("target"), F.col("pre").alias("b_pre")), ["graph_id", "target"])
    return b.where("a_pre < b_pre and b_pre >= a_pre + a_size").select("graph_id", F.col("u").alias("a"), F.col("target").alias("b"))
