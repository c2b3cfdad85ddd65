"""Guided target search for all targets at once, one round of joins for each level of recursion.

What is asked at a plan node depends on the answers that led there and not on the target, so targets at one node share
its tables. A round reads off, for every target, the first yes of the separator, of the flank and of the children; the
questions in between are counted by formulas on positions, whatever the oracle.
"""

from __future__ import annotations

from itertools import count

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dagprobe.io.lineage import apart, cut
from dagprobe.metrics.bisect import bisect_column
from dagprobe.model.graph import DagFrame
from dagprobe.order.kernels import LocalDag, heavy_dfs, k_separator, left_flank
from dagprobe.reach.closure import ancestors_of
from dagprobe.relational.joins import range_join
from dagprobe.search.bulk import KERNEL_EDGES, with_roots
from dagprobe.search.kernel import NAMES, local_costs

PLAN = "graph_id string, sub string, n int, v long, parent long, child_rank int, kids int, pre long, post long, size long, in_sep boolean, sep_rank int, sep_size int, above_sep long, flank array<long>"
PLAN_COLUMNS = [c.split()[0] for c in PLAN.split(", ")]


#: Subgraphs up to so many edges are searched to the end in one task each.
FINISH_EDGES = 200_000


def plans(edges: DataFrame, k: int, method: str = "base") -> DataFrame:
    """(graph_id, sub, root, src, dst), dst null in a graph of one vertex -> the plan rows of every subgraph, one for each vertex.

    flank: of a separator member, the vertices to ask after it, itself last. above_sep: pre of the nearest member above or at."""

    def run(key, part: pd.DataFrame) -> pd.DataFrame:
        pairs = [(int(u), int(v)) for u, v in zip(part["src"], part["dst"], strict=True) if pd.notna(v)]
        dag = LocalDag.of(pairs, int(part["root"].iloc[0]))
        t = heavy_dfs(dag, method)
        kids, chosen, ids = t.children(), k_separator(t, k), dag.ids
        members = sorted((v for v in range(len(ids)) if chosen[v]), key=t.post.__getitem__)
        place = {v: i for i, v in enumerate(members, 1)}
        above, rows = [0] * len(ids), []
        for v in t.order:
            above[v] = t.pre[v] if chosen[v] else above[t.parent[v]]
            flank = [ids[w] for w in [*left_flank(t, kids, v), v]] if chosen[v] else None
            rows.append((key[0], key[1], len(ids), ids[v], ids[t.parent[v]] if t.parent[v] >= 0 else None, t.rank[v], len(kids[v]), t.pre[v], t.post[v], t.size[v], chosen[v], place.get(v), len(members), above[v], flank))
        return pd.DataFrame(rows, columns=PLAN_COLUMNS).astype({"parent": "Int64", "sep_rank": "Int64"})

    # Subgraphs of one vertex, most of the last rounds, need no Python.
    lone = edges.groupBy("graph_id", "sub").agg(F.min("root").alias("v"), F.max("dst").alias("dst")).where("dst is null").select("graph_id", "sub", "v")
    one, none = F.lit(1), F.lit(None)
    values = {"n": one, "parent": none.cast("long"), "child_rank": F.lit(0), "kids": F.lit(0), "pre": one.cast("long"), "post": one.cast("long"), "size": one.cast("long"), "in_sep": F.lit(True), "sep_rank": one, "sep_size": one, "above_sep": one.cast("long"), "flank": F.array("v")}
    plain = lone.withColumns(values).select(*PLAN_COLUMNS)
    return edges.join(lone.drop("v"), ["graph_id", "sub"], "left_anti").groupBy("graph_id", "sub").applyInPandas(run, PLAN).unionByName(plain)


def plan_by_joins(g: DagFrame, k: int) -> DataFrame:
    """The plan rows of whole graphs whatever their size, with sub '': the component-parallel tree, the separator from the deepest
    level up, flanks by climbing. Of a separator, which has at most k members, all rows of a graph get the list."""
    from dagprobe.order.heavy_dfs import component_parallel
    from dagprobe.tree.relations import k_separator, left_flank

    tree = cut(component_parallel(g), "tree")
    of = Window.partitionBy("graph_id")
    sep = cut(k_separator(tree, k).join(tree.select("graph_id", "v", "pre", "post", "size"), ["graph_id", "v"]).withColumn("sep_rank", F.row_number().over(of.orderBy("post"))), "separator")
    left = left_flank(tree, sep.select("graph_id", F.col("v").alias("u"))).join(tree.select("graph_id", F.col("v").alias("w"), F.col("pre").alias("w_pre")), ["graph_id", "w"])
    left = left.groupBy("graph_id", F.col("u").alias("v")).agg(F.array_sort(F.collect_list(F.struct("w_pre", "w"))).alias("lefts"))
    own = sep.join(left, ["graph_id", "v"], "left").select("graph_id", "v", "sep_rank", F.concat(F.coalesce(F.transform("lefts", lambda x: x["w"]), F.array().cast("array<long>")), F.array("v")).alias("flank"))
    lists = sep.groupBy("graph_id").agg(F.count("*").cast("int").alias("sep_size"), F.collect_list(F.struct("pre", "size")).alias("members"))
    kids = tree.where("parent is not null").groupBy("graph_id", F.col("parent").alias("v")).agg(F.count("*").cast("int").alias("kids"))
    n = tree.groupBy("graph_id").agg(F.count("*").cast("int").alias("n"))
    above = F.array_max(F.transform(F.filter("members", lambda m: (m["pre"] <= F.col("pre")) & (F.col("pre") < m["pre"] + m["size"])), lambda m: m["pre"]))
    each = tree.join(kids, ["graph_id", "v"], "left").join(F.broadcast(own), ["graph_id", "v"], "left").join(F.broadcast(lists), "graph_id").join(F.broadcast(n), "graph_id")
    values = {"sub": F.lit(""), "kids": F.coalesce("kids", F.lit(0)), "in_sep": F.col("sep_rank").isNotNull(), "above_sep": above}
    return each.withColumns(values).select(*PLAN_COLUMNS)


def finished(edges: DataFrame, state: DataFrame, k: int, policy: str, method: str, level: int, names: list[str], share: int = 50_000) -> DataFrame:
    """The searches that go on inside small subgraphs, each subgraph and share of its targets in one task: rows as search returns them."""
    parts = cut(state.groupBy("graph_id", "sub").agg(F.ceil(F.count("*") / share).cast("int").alias("parts")), "parts")
    graph = edges.join(parts, ["graph_id", "sub"]).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("parts")
    wanted = state.join(parts, ["graph_id", "sub"]).withColumn("part", F.pmod(F.xxhash64("target"), F.col("parts")).cast("int")).drop("parts")
    schema = "graph_id string, target long, found long, levels int, " + ", ".join(f"{n} int" for n in names)

    def run(key, targets: pd.DataFrame, part: pd.DataFrame) -> pd.DataFrame:
        if not len(targets):
            return pd.DataFrame(columns=["graph_id", "target", "found", "levels", *names])
        inner = part[part["dst"].notna()]
        got = local_costs(inner["src"].to_numpy(np.int64), inner["dst"].to_numpy(np.int64), int(part["root"].iloc[0]), k, method, targets["target"].to_numpy(np.int64), policy)
        out = pd.DataFrame(got, columns=["found", "levels", *NAMES]).assign(graph_id=key[0], target=targets["target"].to_numpy())
        out["levels"] += level
        for n in names:
            out[n] += targets[n].to_numpy()
        return out[["graph_id", "target", "found", "levels", *names]]

    keys = ["graph_id", "sub", "part"]
    return wanted.groupBy(*keys).cogroup(graph.groupBy(*keys)).applyInPandas(run, schema)


def added(kind: str, length: Column, rank: Column, yes: Column, policy: str) -> list[Column]:
    """Costs of asking a sequence for its first yes, as columns in the order first-yes, any-yes, multi-bit by queries, clicks, tests."""
    one = F.lit(1)
    if policy == "literal":
        n = bisect_column(length, rank, False)
        return [one, one, rank, n, n, rank, one, F.least(length, yes + 1), length]
    if policy == "lean":
        n = bisect_column(length, rank, True)
        shown = length - 1
        costs = [one, one, F.least(rank, shown), n, n, F.least(rank, shown), one, F.least(shown, yes), shown]
    else:
        n = bisect_column(length, rank, False)
        costs = [one, one, rank, n, n, rank, one, F.least(length, yes + 1), length]
    return [F.when(length == 1, 0).otherwise(c) for c in costs]


def search(g: DagFrame, targets: DataFrame, k: int = 5, policy: str = "skip_known_singleton", method: str = "bridge", rounds: int | None = None, kernel_edges: int = KERNEL_EDGES, finish_edges: int = FINISH_EDGES) -> DataFrame:
    """targets(graph_id, target) -> graph_id, k, target, found, levels and the nine costs of search.bulk (no baseline).

    Graphs of more than `kernel_edges` edges get their first plan by joins; a subgraph has at most a k-th of the vertices
    of the one above, and one of at most `finish_edges` edges is finished in a task of its own (0: by joins to the end). Goes on until no target is live; where `rounds` is given and targets are live after so many, it raises."""
    from dagprobe.metrics.cost import ORACLES

    names = [f"{o}_{m}" for o in ORACLES for m in ("queries", "clicks", "tests")]
    large = cut(g.edges.groupBy("graph_id").agg(F.count("*").alias("m")).where(F.col("m") > kernel_edges).select("graph_id"), "large")
    edges = cut(with_roots(g).select("graph_id", F.lit("").alias("sub"), "root", "src", "dst"), "edges")
    state = cut(targets.select("graph_id", "target", F.lit("").alias("sub"), *[F.lit(0).cast("int").alias(n) for n in names]), "state")
    reach = None
    done = []
    for level in count():
        small = cut(edges.groupBy("graph_id", "sub").agg(F.count("dst").alias("m")).where(F.col("m") <= finish_edges).select("graph_id", "sub"), "small")
        if finish_edges and small.limit(1).count():
            ready = cut(state.join(small, ["graph_id", "sub"], "left_semi"), "ready")
            done.append(cut(finished(edges.join(small, ["graph_id", "sub"], "left_semi"), ready, k, policy, method, level, names), "finished"))
            state, edges, reach = (None if x is None else cut(x.join(small, ["graph_id", "sub"], "left_anti"), "rest") for x in (state, edges, reach))
            if not state.limit(1).count():
                break
        if reach is None:  # what reaches each live target inside its subgraph: it shrinks from round to round
            reach = cut(ancestors_of(g, state.select("graph_id", "target")).withColumn("sub", F.lit("")), "reach")
        plan = plans(edges if level else edges.join(F.broadcast(large), "graph_id", "left_anti"), k, method)
        if not level and large.limit(1).count():
            plan = plan.unionByName(plan_by_joins(DagFrame(g.edges.join(F.broadcast(large), "graph_id", "left_semi")), k))
        plan = cut(plan, "plan")
        at = plan.select("graph_id", "sub", F.col("v").alias("u"), "n", "parent", "child_rank", "kids", "pre", "post", "in_sep", "sep_rank", "sep_size", "flank")
        live = cut(reach.join(apart(at), ["graph_id", "sub", "u"]), "live")
        ends = live.where(F.col("n") <= k).groupBy("graph_id", "target", "sub").agg(F.min("post").alias("rank"), F.min_by("u", "post").alias("found"), F.first("n").alias("length"), F.count("*").alias("yes"))
        costs = added("first", F.col("length"), F.col("rank").cast("int"), F.col("yes").cast("int"), policy)
        ended = apart(state).join(ends, ["graph_id", "target", "sub"]).select("graph_id", "target", "found", F.lit(level + 1).alias("levels"), *[(F.col(n) + c).cast("int").alias(n) for n, c in zip(names, costs, strict=True)])
        done.append(ended)
        wide = live.where(F.col("n") > k)
        star = wide.where("in_sep").groupBy("graph_id", "target", "sub").agg(F.min_by(F.struct("u", "sep_rank", "flank", "sep_size"), "post").alias("s1"), F.count("*").alias("sep_yes"))
        flank = star.select("graph_id", "target", "sub", F.posexplode("s1.flank").alias("flank_pos", "u"))
        second = flank.join(wide.select("graph_id", "target", "sub", "u", "in_sep", "kids"), ["graph_id", "target", "sub", "u"]).groupBy("graph_id", "target", "sub").agg(F.min_by(F.struct("u", "in_sep", "kids", "flank_pos"), "flank_pos").alias("s2"), F.count("*").alias("flank_yes"))
        both = star.join(second, ["graph_id", "target", "sub"])
        under = wide.select("graph_id", "target", "sub", F.col("parent").alias("p"), "u", "child_rank")
        child = both.where("s2.in_sep").select("graph_id", "target", "sub", F.col("s2.u").alias("p")).join(under, ["graph_id", "target", "sub", "p"])
        first = child.groupBy("graph_id", "target", "sub").agg(F.min("child_rank").alias("x"), F.min_by("u", "child_rank").alias("child"), F.collect_list("child_rank").alias("ranks"))
        step = both.join(first, ["graph_id", "target", "sub"], "left")
        length, flank_len = F.col("s1.sep_size"), F.size("s1.flank")
        a = added("first", length, F.col("s1.sep_rank"), F.col("sep_yes").cast("int"), policy)
        b = added("first", flank_len, F.col("s2.flank_pos") + 1, F.col("flank_yes").cast("int"), policy)
        kids, x = F.col("s2.kids"), F.col("x")
        asks = F.col("s2.in_sep")
        before = F.floor((x - 1) / k).cast("int")  # groups without a yes, all full
        group = F.least(F.lit(k), kids - before * k)
        at_rank = x - before * k
        group_yes = F.size(F.filter("ranks", lambda r: r <= (before + 1) * k))
        more = bisect_column(group, at_rank, True)
        hit = [before + 1, before + 1, x, before + 1 + (more if policy == "literal" else F.when(group == 1, 0).otherwise(more)), None, x, before + 1, before + F.least(group, group_yes + 1), before * k + group]
        hit[4] = hit[3]
        groups = F.ceil(kids / k).cast("int")
        miss = [groups, groups, kids, groups, groups, kids, groups, groups, kids]
        c = [F.when(asks & x.isNotNull(), h).when(asks, m).otherwise(0) for h, m in zip(hit, miss, strict=True)]
        total = [(F.col(n) + p + q + r).cast("int").alias(n) for n, p, q, r in zip(names, a, b, c, strict=True)]
        stepped = cut(apart(state).join(step, ["graph_id", "target", "sub"]).select("graph_id", "target", "sub", (asks & x.isNull()).alias("ends"), F.when(asks, F.coalesce("child", "s2.u")).otherwise(F.col("s2.u")).alias("s"), *total), "stepped")
        done.append(stepped.where("ends").select("graph_id", "target", F.col("s").alias("found"), F.lit(level + 1).alias("levels"), *names))
        state = cut(stepped.where("not ends").select("graph_id", "target", F.concat_ws("/", "sub", "s").alias("sub"), *names), "state")
        if not state.limit(1).count():
            break
        if level + 1 == rounds:
            raise RuntimeError(f"targets are still live after {rounds} rounds")
        # The subgraphs that some live target enters: below s, and not below a separator member under s.
        nodes = stepped.where("not ends").select("graph_id", F.col("sub").alias("from_sub"), "s").distinct()
        tops = nodes.join(apart(plan.select("graph_id", F.col("sub").alias("from_sub"), F.col("v").alias("s"), F.col("pre").alias("s_pre"), F.col("size").alias("s_size"))), ["graph_id", "from_sub", "s"])
        # Places in intervals by the bucketed range join: equi-joins, also where one subgraph holds most rows.
        points = plan.select(F.struct("graph_id", F.col("sub").alias("from_sub")).alias("of"), "v", F.col("pre").alias("at"), "above_sep")
        spans = tops.select(F.struct("graph_id", "from_sub").alias("of"), "s", F.col("s_pre").alias("start"), (F.col("s_pre") + F.col("s_size")).alias("end"))
        inside = range_join(apart(points), spans, "of", "at", "start", "end", 256).where("above_sep < start").select("of.graph_id", "of.from_sub", "s", "v")
        inside = cut(inside, "inside")
        entered = stepped.where("not ends").select("graph_id", "target", F.col("sub").alias("from_sub"), "s")
        reach = live.select("graph_id", "target", F.col("sub").alias("from_sub"), F.col("u").alias("v")).join(apart(entered), ["graph_id", "target", "from_sub"]).join(apart(inside), ["graph_id", "from_sub", "s", "v"])
        reach = cut(reach.select("graph_id", "target", F.concat_ws("/", "from_sub", "s").alias("sub"), F.col("v").alias("u")), "reach")
        old = edges.where("dst is not null").select("graph_id", F.col("sub").alias("from_sub"), "src", "dst")
        kept = old.join(apart(inside.withColumnRenamed("v", "src")), ["graph_id", "from_sub", "src"]).join(apart(inside.withColumnRenamed("v", "dst")), ["graph_id", "from_sub", "s", "dst"])
        key = F.concat_ws("/", "from_sub", "s").alias("sub")
        lone = nodes.select("graph_id", key, F.col("s").alias("root"), F.col("s").alias("src"), F.lit(None).cast("long").alias("dst"))
        edges = cut(kept.select("graph_id", key, F.col("s").alias("root"), "src", "dst").unionByName(lone), "edges")
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return out.select("graph_id", F.lit(k).alias("k"), "target", "found", "levels", *names)
