"""Bridges, bridge-free components, the tree of components, and reach counts by components."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagprobe.io.lineage import apart, cut
from dagprobe.model.graph import DagFrame
from dagprobe.structure.levels import depths, preorder, spanning_tree


def bridges(g: DagFrame, method: str = "interval", spanning: DataFrame | None = None) -> DataFrame:
    """graph_id, src, dst of the edges on no cycle of the underlying undirected graph.

    'interval': a tree edge is one iff no other edge leaves the preorder interval of its lower end. 'xor': each other
    edge gets a random word, and a tree edge is one iff the words below it cancel out (wrong once in 2^64).
    """
    tree = cut(preorder(spanning_tree(g) if spanning is None else spanning, g.roots()), "preorder")
    place = tree.select("graph_id", F.col("v").alias("src"), F.col("pre").alias("a")), tree.select("graph_id", F.col("v").alias("dst"), F.col("pre").alias("b"))
    extra = g.edges.join(tree.select("graph_id", F.col("parent").alias("src"), F.col("v").alias("dst")), ["graph_id", "src", "dst"], "left_anti")
    if method == "xor":
        word = F.xxhash64("src", "dst")
        touch = extra.select("graph_id", F.explode(F.array("src", "dst")).alias("v"), word.alias("w")).groupBy("graph_id", "v").agg(F.bit_xor("w").alias("w"))
        merge, start = (lambda c: F.bit_xor(c)), {"w": F.lit(0).cast("long")}
    else:
        ends = extra.join(place[0], ["graph_id", "src"]).join(place[1], ["graph_id", "dst"])
        touch = ends.select("graph_id", F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("b").alias("o")), F.struct(F.col("dst").alias("v"), F.col("a").alias("o")))).alias("x")).select("graph_id", "x.v", "x.o").groupBy("graph_id", "v").agg(F.min("o").alias("low"), F.max("o").alias("high"))
    each = cut(tree.join(touch, ["graph_id", "v"], "left"), "touch")
    deepest = each.agg(F.max("depth")).first()[0] or 0
    found, below = [], None
    for d in range(deepest, 0, -1):
        here = each.where(F.col("depth") == d)
        if method == "xor":
            here = here.withColumn("w", F.coalesce("w", start["w"]))
            if below is not None:
                here = here.join(below.withColumnRenamed("w", "w2"), ["graph_id", "v"], "left").withColumn("w", F.col("w").bitwiseXOR(F.coalesce("w2", start["w"]))).drop("w2")
            here = cut(here, "up")
            below = here.groupBy("graph_id", F.col("parent").alias("v")).agg(merge("w").alias("w"))
            found.append(here.where("w = 0"))
        else:
            if below is not None:
                here = here.join(below, ["graph_id", "v"], "left").withColumn("low", F.least("low", "low2")).withColumn("high", F.greatest("high", "high2")).drop("low2", "high2")
            here = cut(here, "up")
            below = here.groupBy("graph_id", F.col("parent").alias("v")).agg(F.min("low").alias("low2"), F.max("high").alias("high2"))
            found.append(here.where("coalesce(low >= pre, true) and coalesce(high < pre + size, true)"))
    rows = [x.select("graph_id", F.col("parent").alias("src"), F.col("v").alias("dst")) for x in found]
    out = rows[0]
    for x in rows[1:]:
        out = out.unionByName(x)
    return out


def components(g: DagFrame, bridge: DataFrame | None = None, spanning: DataFrame | None = None) -> DataFrame:
    """graph_id, v, comp: each component is named by its entry vertex, the root or a bridge's lower end; pointers double upwards."""
    bridge = cut(bridges(g), "bridges") if bridge is None else bridge
    tree = spanning_tree(g) if spanning is None else spanning
    entry = bridge.select("graph_id", F.col("dst").alias("v"), F.lit(True).alias("entry"))
    hop = tree.join(entry, ["graph_id", "v"], "left").select("graph_id", "v", F.when(F.col("entry"), F.col("v")).otherwise(F.col("parent")).alias("up"))
    hop = cut(hop.unionByName(g.roots().select("graph_id", "v", F.col("v").alias("up"))), "hop")
    while True:
        far = hop.select("graph_id", F.col("v").alias("up"), F.col("up").alias("far"))
        step = cut(hop.join(far, ["graph_id", "up"]).select("graph_id", "v", F.col("far").alias("up"), (F.col("far") != F.col("up")).alias("moved")), "hop")
        if not step.where("moved").limit(1).count():
            return step.select("graph_id", "v", F.col("up").alias("comp"))
        hop = step.drop("moved")


def super_tree(g: DagFrame, bridge: DataFrame | None = None, comp: DataFrame | None = None) -> DataFrame:
    """graph_id, comp_id, parent_comp, exit_v, entry_v, super_depth: the tree of components; descending depth is a reverse topological order."""
    bridge = cut(bridges(g), "bridges") if bridge is None else bridge
    comp = cut(components(g, bridge), "components") if comp is None else comp
    up = bridge.join(comp.select("graph_id", F.col("v").alias("src"), F.col("comp").alias("parent_comp")), ["graph_id", "src"])
    parents = up.select("graph_id", F.col("dst").alias("v"), F.col("parent_comp").alias("parent"))
    deep = depths(parents, g.roots()).select("graph_id", F.col("v").alias("comp_id"), F.col("depth").alias("super_depth"))
    return up.select("graph_id", F.col("dst").alias("comp_id"), "parent_comp", F.col("src").alias("exit_v"), F.col("dst").alias("entry_v")).join(deep, ["graph_id", "comp_id"])


def knots(g: DagFrame, many: DataFrame) -> DagFrame:
    """The edges into vertices with several in-edges (`many`: graph_id, v) and into all that reach these. Whatever else a vertex
    reaches is a tree behind bridges, so cycles and the components of more than one vertex lie in here whole."""
    seen = frontier = cut(many, "frontier")
    known = cut(g.edges.join(frontier.select("graph_id").distinct(), "graph_id", "left_semi"), "known")
    parts = []
    while frontier.limit(1).count():
        parts.append(cut(known.join(apart(frontier.withColumnRenamed("v", "dst")), ["graph_id", "dst"], "left_semi"), "knots"))
        above = parts[-1].select("graph_id", F.col("src").alias("v")).distinct()
        frontier = cut(above.join(apart(seen), ["graph_id", "v"], "left_anti"), "frontier")
        seen = seen.unionByName(frontier)
    return DagFrame(reduce(DataFrame.unionByName, parts, g.edges.limit(0)))


def graph_stats(g: DagFrame) -> DataFrame:
    """graph_id, n, m, bridges, delta (edges of the largest component), max_out. All that is no bridge lies in `knots`; graphs
    without any, such as trees, are counted by degrees alone."""
    ends = F.array(F.struct(F.col("dst").alias("v"), F.lit(1).alias("into"), F.lit(0).alias("out")), F.struct(F.col("src").alias("v"), F.lit(0).alias("into"), F.lit(1).alias("out")))
    degree = g.edges.select("graph_id", F.explode(ends).alias("x")).groupBy("graph_id", "x.v").agg(F.sum("x.into").alias("into"), F.sum("x.out").alias("out"))
    degree = cut(degree, "degree")
    each = degree.groupBy("graph_id").agg(F.count("*").alias("n"), F.sum("into").alias("m"), F.max("out").alias("max_out"))
    core = knots(g, degree.where("into > 1").select("graph_id", "v"))
    if not core.edges.limit(1).count():
        return each.select("graph_id", "n", "m", F.col("m").alias("bridges"), F.lit(0).cast("long").alias("delta"), "max_out")
    spanning = cut(spanning_tree(core), "spanning")
    bridge = cut(bridges(core, spanning=spanning), "bridges")
    comp = cut(components(core, bridge, spanning), "components")
    inner = core.edges.join(apart(bridge), ["graph_id", "src", "dst"], "left_anti").join(apart(comp.select("graph_id", F.col("v").alias("src"), "comp")), ["graph_id", "src"])
    found = inner.groupBy("graph_id", "comp").agg(F.count("*").alias("k")).groupBy("graph_id").agg(F.sum("k").alias("inner"), F.max("k").alias("delta"))
    return each.join(found, "graph_id", "left").select("graph_id", "n", "m", (F.col("m") - F.coalesce("inner", F.lit(0))).alias("bridges"), F.coalesce("delta", F.lit(0)).alias("delta"), "max_out")


def entry_counts(g: DagFrame, spanning: DataFrame | None = None) -> DataFrame:
    """graph_id, v, size: of every vertex its subtree in the spanning tree. An entry vertex reaches its whole component and
    all behind it, which is just that subtree; so the counts of entries need no pass over the tree of components."""
    from dagprobe.structure.levels import tree_sizes

    return tree_sizes(spanning_tree(g) if spanning is None else spanning, g.roots())


def beta(g: DagFrame, bridge: DataFrame | None = None) -> DataFrame:
    """graph_id, u, beta: what a vertex reaches over the bridges that leave it."""
    bridge = cut(bridges(g), "bridges") if bridge is None else bridge
    return bridge.join(entry_counts(g).withColumnRenamed("v", "dst"), ["graph_id", "dst"]).groupBy("graph_id", F.col("src").alias("u")).agg(F.sum("size").alias("beta"))


def bridge_parts(g: DagFrame) -> DataFrame:
    """Edges with comp (of src), is_bridge, and reach: of a bridge's lower end, else null."""
    spanning = cut(spanning_tree(g), "spanning")  # one for all three
    bridge = cut(bridges(g, spanning=spanning), "bridges")
    comp = cut(components(g, bridge, spanning), "components")
    behind = bridge.join(entry_counts(g, spanning).withColumnRenamed("v", "dst"), ["graph_id", "dst"]).select("graph_id", "src", "dst", F.col("size").alias("reach"))
    each = g.edges.join(comp.select("graph_id", F.col("v").alias("src"), "comp"), ["graph_id", "src"]).join(behind, ["graph_id", "src", "dst"], "left")
    return each.withColumn("is_bridge", F.col("reach").isNotNull())


def reach_counts(g: DagFrame, method: str = "bridge") -> DataFrame:
    """graph_id, v, reach_cnt: how many vertices each reaches, itself included. 'bridge': by components, in one shuffle;
    'closure': by the joins of reach.closure, for small graphs."""
    if method == "closure":
        from dagprobe.reach.closure import ancestors_of

        return ancestors_of(g, g.vertices.withColumnRenamed("v", "target")).groupBy("graph_id", F.col("u").alias("v")).agg(F.count("*").alias("reach_cnt"))
    from dagprobe.order.kernels import LocalDag
    from dagprobe.order.kernels import reach_counts as local_counts

    parts = bridge_parts(g)
    lone = parts.groupBy("graph_id", "comp").agg(F.bool_and("is_bridge").alias("lone"))
    tagged = cut(parts.join(lone, ["graph_id", "comp"]), "tagged")
    plain = tagged.where("lone").groupBy("graph_id", F.col("src").alias("v")).agg((1 + F.sum("reach")).alias("reach_cnt"))

    def run(key, edges: pd.DataFrame) -> pd.DataFrame:
        behind = edges[edges["is_bridge"]]
        weight = dict(zip(behind["dst"].tolist(), behind["reach"].astype(int).tolist(), strict=True))
        dag = LocalDag.of(list(zip(edges["src"].tolist(), edges["dst"].tolist(), strict=True)), int(key[1]), weight)
        rows = [(key[0], v, n) for v, n in zip(dag.ids, local_counts(dag), strict=True) if v not in weight]
        return pd.DataFrame(rows, columns=["graph_id", "v", "reach_cnt"])

    mixed = tagged.where("not lone").groupBy("graph_id", "comp").applyInPandas(run, "graph_id string, v long, reach_cnt long")
    leaves = g.leaves().join(tagged.where("not lone").select("graph_id", F.col("dst").alias("v"), "is_bridge").where("not is_bridge"), ["graph_id", "v"], "left_anti").withColumn("reach_cnt", F.lit(1).cast("long"))
    return plain.unionByName(mixed).unionByName(leaves)


def ext_out(g: DagFrame, bridge: DataFrame | None = None) -> DataFrame:
    """graph_id, u, ext_out: the vertices behind the bridges that leave u, by reach count, then id."""
    bridge = cut(bridges(g), "bridges") if bridge is None else bridge
    each = bridge.join(entry_counts(g).withColumnRenamed("v", "dst"), ["graph_id", "dst"])
    listed = each.groupBy("graph_id", F.col("src").alias("u")).agg(F.sort_array(F.collect_list(F.struct((-F.col("size")).alias("order"), "dst"))).alias("l"))
    return listed.select("graph_id", "u", F.transform("l", lambda x: F.struct((-x["order"]).alias("reach_cnt"), x["dst"].alias("v"))).alias("ext_out"))
