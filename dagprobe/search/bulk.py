"""Searches for many targets: the kernel executor, one task for each graph, width and share of the targets."""

from __future__ import annotations

import sys
import types
import uuid
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dagprobe.io.lineage import apart, cut
from dagprobe.model.graph import DagFrame
from dagprobe.order.kernels import LocalDag
from dagprobe.search.kernel import NAMES, Searcher, lone_rows

METRICS = NAMES
SCHEMA = "graph_id string, k int, target long, found long, levels int, " + ", ".join(f"{m} int" for m in METRICS)
#: A graph goes whole to each task of the kernel executor, which is for graphs up to this many edges.
KERNEL_EDGES = 5_000_000


def checked_size(g: DagFrame, most: int = KERNEL_EDGES) -> None:
    """The guard of the grouped kernels: graphs over the limit are refused by name, not cut."""
    large = g.edges.groupBy("graph_id").agg(F.count("*").alias("m")).where(F.col("m") > most).limit(1).collect()
    if large:
        raise ValueError(f"graph {large[0]['graph_id']} has {large[0]['m']} edges; one task takes {most}: use search.lockstep, or the component-parallel order")


def with_roots(g: DagFrame) -> DataFrame:
    return g.edges.join(g.roots().select("graph_id", F.col("v").alias("root")), "graph_id")


@dataclass(frozen=True)
class Compact:
    """A graph without its lone leaves (their only in-neighbour has them; those with fewer than `least` keep them as vertices).

    edges(graph_id, src, dst, before): the other edges, with the number of src's lone leaves of smaller id; lone(graph_id, p,
    target, place): the lone leaves, numbered below p by id; plain: the whole graph."""

    edges: DataFrame
    lone: DataFrame
    plain: DataFrame
    graph: DagFrame


def compact(g: DagFrame, least: int) -> Compact:
    into = g.edges.groupBy("graph_id", "dst").agg(F.count("*").alias("entries"))
    inner = g.edges.select("graph_id", F.col("src").alias("dst"), F.lit(True).alias("inner")).distinct()
    below = Window.partitionBy("graph_id", "src").orderBy("dst")
    each = g.edges.join(into, ["graph_id", "dst"]).join(inner, ["graph_id", "dst"], "left").select("graph_id", "src", "dst", (F.col("inner").isNull() & (F.col("entries") == 1)).cast("long").alias("lone"))
    before = F.coalesce(F.sum("lone").over(below.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    each = each.select("*", before.alias("before"), (F.sum("lone").over(Window.partitionBy("graph_id", "src")) >= max(least, 1)).alias("many"))
    each = cut(each.withColumn("lone", (F.col("lone") == 1) & F.col("many")), "compact")
    return Compact(each.where("not lone").select("graph_id", "src", "dst", F.when(F.col("many"), F.col("before")).otherwise(0).alias("before")), each.where("lone").select("graph_id", F.col("src").alias("p"), F.col("dst").alias("target"), (F.col("before") + 1).alias("place")), g.edges, g)


def shared_graphs(c: Compact, most: int = KERNEL_EDGES):
    """All graphs in one broadcast, graph_id -> (sources, ends, lone leaves before, root, vertices with lone leaves, their
    numbers), if without lone leaves they have at most `most` edges together and at most `most` vertices have any; else None."""
    counts = cut(c.lone.groupBy("graph_id", "p").agg(F.count("*").alias("m")), "lone")
    if c.edges.limit(most + 1).count() > most or counts.limit(most + 1).count() > most:
        return None
    roots = {r["graph_id"]: r["v"] for r in c.graph.roots().collect()}
    parts = dict.fromkeys(roots, ((np.empty(0, np.int64),) * 3, (np.empty(0, np.int64),) * 2))
    for which, df, names in ((0, c.edges, ("src", "dst", "before")), (1, counts, ("p", "m"))):
        for r in df.select("graph_id").distinct().collect():  # graph by graph, without a name in every row
            name = r["graph_id"]
            rows = df.where(F.col("graph_id") == name).select(*names).toArrow()
            pair = list(parts[name])
            pair[which] = tuple(rows[n].to_numpy() for n in names)
            parts[name] = tuple(pair)
    return c.plain.sparkSession.sparkContext.broadcast({name: (*parts[name][0], int(root), *parts[name][1]) for name, root in roots.items()})


def prepared(g: DagFrame, least: int):
    """What searches in the same graphs share: the graphs without lone leaves, their broadcast or None, and its name."""
    small = compact(g, least)
    return small, shared_graphs(small), uuid.uuid4().hex


#: Votes differ by target, so every question is asked; more vertices than any table has: no leaf is left out of the graph.
ASK_ALL = 1 << 62


def searcher_of(graph, k: int, method: str) -> Searcher:
    """Of one graph of shared_graphs."""
    src, dst, before, root, p, m = (x.tolist() if isinstance(x, np.ndarray) else x for x in graph)
    weight = {v: n + 1 for v, n in zip(p, m, strict=True)}
    dag = LocalDag.of(list(zip(src, dst, strict=True)), root, weight, p)
    return Searcher(dag, k, method, {(u, v): n for u, v, n in zip(src, dst, before, strict=True) if u in weight})


def local_searcher(key, make) -> Searcher:
    """A searcher that the Python worker keeps for its later tasks (the last one); the key is unique to one broadcast, graph and width."""
    # Functions travel by value, so what is to outlive a task hangs on a module of the worker's own.
    home = sys.modules.setdefault("_dagprobe_searchers", types.ModuleType("_dagprobe_searchers"))
    kept = home.__dict__.setdefault("kept", {})
    if key not in kept:
        kept.clear()
        kept[key] = make()
    return kept[key]


def search(g: DagFrame, targets: DataFrame, ks=(5,), policy: str = "skip_known_singleton", method: str = "base", reference: bool = False, share: int = 2000, most_rows: int = 250_000, votes: tuple[int, float] | None = None, shared=None) -> DataFrame:
    """targets(graph_id, target) -> one row of metrics for each graph, k and target.

    The decisions are the same for every oracle, so one walk gives the costs of all; `reference` finds the star by its
    definition instead of by post order. The graphs go to every executor in one broadcast, without lone leaves, where they are
    checked to have at most KERNEL_EDGES edges together then; the searches for all lone leaves below one vertex differ by a
    rank at the end, so they are walked once and counted as columns. Else each graph goes by shuffle to the tasks that search
    it, and a single graph over that limit is refused (search.lockstep takes it). Targets are dealt by hash to shares of about
    `share`, but to few more than the cores for each k, and to shares of about `most_rows` at most.
    votes (workers, chance): every answer is the vote of so many workers, each right with that chance, so `found` may
    be wrong; queries count one for each vote. shared: what `prepared` gave for the graphs, for several calls.
    """
    count = targets.count()
    slots = -(-2 * targets.sparkSession.sparkContext.defaultParallelism // len(ks))
    parts = max(1, -(-count // most_rows), min(-(-count // share), slots))
    widths = F.explode(F.array(*[F.lit(int(k)) for k in ks]))
    # Aliases: graph and targets often come from one table, and the two sides must not share attributes.
    wanted = targets.select(F.col("graph_id").alias("graph_id"), F.col("target").alias("target"))
    columns = ["graph_id", "k", "target", "found", "levels", *METRICS]

    def rows_of(searcher: Searcher, key, wanted: pd.DataFrame) -> pd.DataFrame:
        if votes:
            rows = searcher.voted_searches(wanted["target"].to_numpy(np.int64), policy, reference, votes)
        else:
            rows = [searcher.search(t, policy, reference) for t in wanted["target"].tolist()]
        return pd.DataFrame(rows, columns=columns[2:]).assign(graph_id=key[0], k=key[1])[columns]

    small, sent, name = prepared(g, max(ks) if not votes else ASK_ALL) if shared is None else shared
    if sent is not None:

        def run(key, wanted: pd.DataFrame) -> pd.DataFrame:
            graph, k = sent.value[key[0]], int(key[1])
            searcher = local_searcher((name, key[0], k), lambda: searcher_of(graph, k, method))
            walked = rows_of(searcher, key, wanted[wanted["p"].isna()])
            lone = wanted[wanted["p"].notna()].sort_values("p", kind="stable")
            if not len(lone):
                return walked
            counted = pd.DataFrame(lone_rows(searcher, lone["p"].to_numpy(np.int64), lone["place"].to_numpy(np.int64), policy, reference), columns=[*METRICS, "levels"])
            counted["target"] = counted["found"] = lone["target"].to_numpy()
            return pd.concat([walked, counted.assign(graph_id=key[0], k=k)[columns]], ignore_index=True)

        lone = small.lone.select(F.col("graph_id").alias("graph_id"), F.col("target").alias("target"), F.col("p").alias("p"), F.col("place").alias("place"))
        wanted = wanted.join(apart(lone), ["graph_id", "target"], "left")
        near = F.xxhash64(F.coalesce("p", "target"), F.floor(F.coalesce("place", F.lit(0)) / 100_000))
        return wanted.withColumn("part", F.pmod(near, F.lit(parts)).cast("int")).withColumn("k", widths).groupBy("graph_id", "k", "part").applyInPandas(run, SCHEMA)
    checked_size(g)
    parts = max(1, -(-count // share))
    wanted = wanted.withColumn("part", F.pmod(F.xxhash64("target"), F.lit(parts)).cast("int")).withColumn("k", widths)
    jobs = F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))
    graph = with_roots(g).select(*[F.col(c).alias(c) for c in ("graph_id", "src", "dst", "root")]).withColumn("k", widths).withColumn("part", jobs)

    def run_apart(key, wanted: pd.DataFrame, edges: pd.DataFrame) -> pd.DataFrame:
        if not len(wanted) or not len(edges):
            return pd.DataFrame(columns=columns)
        dag = LocalDag.of(list(zip(edges["src"].tolist(), edges["dst"].tolist(), strict=True)), int(edges["root"].iloc[0]))
        return rows_of(Searcher(dag, int(key[1]), method), key, wanted)

    return wanted.groupBy("graph_id", "k", "part").cogroup(graph.groupBy("graph_id", "k", "part")).applyInPandas(run_apart, SCHEMA)


TRACE = "graph_id string, target long, level int, step int, phase string, kind string, asked array<long>, flags array<boolean>"


def transcript(g: DagFrame, targets: DataFrame, k: int, share: int = 500) -> DataFrame:
    """Every question of the searches for the targets, with its answers. Targets are dealt by hash to shares of about `share`, and
    each share gets its graph."""
    checked_size(g)
    parts = max(1, -(-targets.count() // share))

    def run(key, wanted: pd.DataFrame, edges: pd.DataFrame) -> pd.DataFrame:
        rows = []
        if len(wanted) and len(edges):
            dag = LocalDag.of(list(zip(edges["src"].tolist(), edges["dst"].tolist(), strict=True)), int(edges["root"].iloc[0]))
            searcher = Searcher(dag, k)
            for t in wanted["target"].tolist():
                reach = searcher.ancestors(t)
                for i, (level, phase, kind, seq, flags, _, _) in enumerate(searcher.steps(lambda _l, _p, ids, r=reach: [v in r for v in ids])):
                    rows.append((key[0], t, level, i, phase, kind, seq, flags))
        return pd.DataFrame(rows, columns=["graph_id", "target", "level", "step", "phase", "kind", "asked", "flags"])

    wanted = targets.select(F.col("graph_id").alias("graph_id"), F.col("target").alias("target")).withColumn("part", F.pmod(F.xxhash64("target"), F.lit(parts)).cast("int"))
    graph = with_roots(g).select(*[F.col(c).alias(c) for c in ("graph_id", "src", "dst", "root")]).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    return wanted.groupBy("graph_id", "part").cogroup(graph.groupBy("graph_id", "part")).applyInPandas(run, TRACE)
