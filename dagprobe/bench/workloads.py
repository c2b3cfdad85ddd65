"""The experiments over the given tables: statistics, widths, levels, synthetic sweeps, timings, hold-outs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dagprobe.assist import assisted as A
from dagprobe.hierarchy import synthetic as S
from dagprobe.hierarchy import tables as T
from dagprobe.io.lineage import cut
from dagprobe.metrics import summary as M
from dagprobe.model.graph import DagFrame
from dagprobe.order import heavy_dfs as H
from dagprobe.reach.closure import ancestors_of
from dagprobe.search import bulk, trees
from dagprobe.structure.bridges import graph_stats
from dagprobe.structure.levels import degree_by_level, levels

KS = (1, 2, 4, 5, 6, 8, 10)
#: Sizes of the synthetic graphs; the largest is the one of the other dials.
SIZES = (10_000, 100_000, 1_000_000)
#: Graphs that stand in for the commerce tree, the image DAG and the lexical DAG.
GRAPHS = {"geo": T.geo_tree, "catalog": T.catalog_dag, "supply": T.supply_dag}
#: All hierarchies over the tables.
HIERARCHIES = GRAPHS | {"catalog_s10": lambda s, d: T.catalog_dag(s, d, 10), "supply_rich": lambda s, d: T.supply_dag(s, d, True), "doc": T.doc_dag, "url": T.url_tree, "time": T.time_tree, "thread": T.thread_tree, "vector": T.vector_tree}


def workload(g: DagFrame) -> DataFrame:
    """All leaves."""
    return g.leaves().select("graph_id", F.col("v").alias("target"))


def leaf_costs(g: DagFrame, name: str, ks=KS) -> DataFrame:
    """The searches for all leaves: of the pure tree as columns, of the other graphs by walks."""
    return trees.search(g, ks) if name == "geo" else bulk.search(g, workload(g), ks)


def union(parts) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def statistics(spark: SparkSession, d: str) -> DataFrame:
    """Of all hierarchies, as graphs of one table."""
    edges = union(make(spark, d).edges.withColumn("graph_id", F.lit(name)) for name, make in HIERARCHIES.items())
    return graph_stats(DagFrame(cut(edges, "edges")))


def degrees(spark: SparkSession, d: str) -> DataFrame:
    return union(degree_by_level(make(spark, d)) for make in GRAPHS.values())


def width_sweep(spark: SparkSession, d: str, name: str, ks=KS) -> DataFrame:
    """Averages and maxima of queries, clicks and tests by k: all methods come from one walk for each target."""
    return M.by_width(leaf_costs(GRAPHS[name](spark, d), name, ks))


def level_costs(spark: SparkSession, d: str, name: str, k: int = 5) -> DataFrame:
    g = GRAPHS[name](spark, d)
    return M.by_level(leaf_costs(g, name, (k,)), levels(g))


def policies(spark: SparkSession, d: str, ks=(1, 2, 4, 5, 8, 23)) -> DataFrame:
    """All costs of the searches for every part of the catalogue by accounting policy and k; one graph is sent for all."""
    g = DagFrame(cut(T.catalog_dag(spark, d).edges, "edges"))
    targets, shared = cut(workload(g), "targets"), bulk.prepared(g, max(ks))
    return union(bulk.search(g, targets, ks, p, shared=shared).withColumn("policy", F.lit(p)) for p in ("skip_known_singleton", "literal", "lean")).drop("graph_id")


def synthetic_sweep(spark: SparkSession, ns=SIZES, ds=(10, 30), rs=(0.1, 0.3), ks=(2, 5, 10), targets: int = 1000, n0: int = SIZES[-1], d0: int = 30, r0: float = 0.1, k0: int = 5, rows: dict[int, DataFrame] | None = None) -> DataFrame:
    """dial, value, method, avg_cost, max_cost: one dial at a time, random leaves as targets. rows: by n, of given tables."""
    cases = [("k", k, (n0, d0, r0, k)) for k in ks] + [("n", n, (n, d0, r0, k0)) for n in ns] + [("d", d, (n0, d, r0, k0)) for d in ds] + [("r", r, (n0, d0, r, k0)) for r in rs]
    out, made = [], {}
    for dial, value, (n, d, r, k) in cases:
        if (n, d, r) not in made:  # several dials stand on one graph
            g = DagFrame(cut(S.synthetic_dag(spark, n, d, r, graph_id=f"n={n}, d={d}, r={r}", rows=rows and rows[n]).edges, "edges"))
            made[n, d, r] = g, cut(S.random_workload(g.leaves(), targets), "targets"), bulk.prepared(g, max(*ks, k0, 1))
        g, wanted, shared = made[n, d, r]
        cost = M.tall(bulk.search(g, wanted, (k,), shared=shared))
        out.append(cost.groupBy("method").agg(F.avg("cost").alias("avg_cost"), F.max("cost").alias("max_cost")).select(F.lit(dial).alias("dial"), F.lit(float(value)).alias("value"), "method", "avg_cost", "max_cost"))
    return union(out)


def table_rows(spark: SparkSession, d: str) -> dict[int, DataFrame]:
    """n -> the numbered rows of given tables."""
    return dict(S.numbered_rows(spark, d, t) for t in S.ROWS)


def table_sweep(spark: SparkSession, d: str) -> DataFrame:
    """synthetic_sweep over graphs whose vertices are the rows of given tables: n by table, the other dials on the largest."""
    rows = table_rows(spark, d)
    return synthetic_sweep(spark, ns=sorted(rows), n0=max(rows), rows=rows)


def growth_synthetic(sweep: DataFrame) -> DataFrame:
    """dial, method, slope of the average cost over each dial of synthetic_sweep (n in its logarithm)."""
    x = F.when(F.col("dial") == "n", F.log("value")).otherwise(F.col("value"))
    return sweep.groupBy("dial", "method").agg(F.regr_slope("avg_cost", x).alias("slope"))


def trend_violations(sweep: DataFrame) -> DataFrame:
    """Dials that do not move the first-yes cost as published: down as k grows, up as n and d grow, down as r grows. None are expected."""
    slope = growth_synthetic(sweep).where("method = 'first_yes'")
    up = F.col("dial").isin("n", "d")
    return slope.where((up & (F.col("slope") <= 0)) | (~up & (F.col("slope") >= 0))).select("dial")


def dfs_timing(spark: SparkSession, d: str, methods=("recompute", "base", "bridge"), searches: int = 50) -> DataFrame:
    """Kernel seconds and work counters of the three ways to the heavy-first tree, and seconds of one search with each. On shallow
    graphs and on deep ones: recompute is left out where it takes minutes, on the whole geo tree and on hierarchies of pages."""
    deep = {"thread": T.thread_tree, "url": T.url_tree}
    each = [H.work(make(spark, d) if name != "geo" else T.geo_tree(spark, d, 3), methods, 5, searches) for name, make in {**GRAPHS, **deep}.items()]
    whole = H.work(T.geo_tree(spark, d), methods[1:], 5, searches).withColumn("graph_id", F.lit("geo, whole"))
    return union([*each, whole])


def dfs_synthetic(spark: SparkSession, ns=SIZES, ds=(10, 30), rs=(0.1, 0.3), rows: dict[int, DataFrame] | None = None) -> DataFrame:
    """The same over synthetic graphs by n (with recompute at the smallest only), d and r; rows: by n, of given tables."""
    out = []
    for dial, values in (("n", ns), ("d", ds), ("r", rs)):
        for v in values:
            n, dd, r = (v, 30, 0.1) if dial == "n" else (ns[-1], v, 0.1) if dial == "d" else (ns[-1], 30, v)
            g = S.synthetic_dag(spark, n, dd, r, graph_id=f"{dial}={v}", rows=rows and rows[n])
            out.append(H.work(g, ("recompute", "base", "bridge") if dial == "n" and v == min(ns) else ("base", "bridge")))
    return union(out)


#: Judges are sent to every executor with the vectors of at most so many vertices.
JUDGE_VERTICES = 200_000


def leaf_vectors(spark: SparkSession, d: str) -> DataFrame:
    """v, vec of the leaves of the vector hierarchy."""
    return T.read(spark, d, "embeddings").select(T.vid(73, "vec_id").alias("v"), F.transform("embedding", lambda x: x.cast("double")).alias("vec"))


def inner_sums(g: DagFrame, own: DataFrame) -> DataFrame:
    """v, n, sum: how many leaves lie below an inner vertex (but the root), and the sum of their vectors."""
    up = g.edges.select(F.col("dst").alias("v"), F.col("src").alias("up"))
    one = own.join(up, "v")
    two = one.select(F.col("up").alias("v"), "vec").join(up, "v")
    each = one.unionByName(two).where("up > 0").select(F.col("up").alias("v"), F.posexplode("vec").alias("i", "x"))
    sums = each.groupBy("v", "i").agg(F.count("*").alias("n"), F.sum("x").alias("x"))
    return sums.groupBy("v").agg(F.max("n").alias("n"), F.transform(F.array_sort(F.collect_list(F.struct("i", "x"))), lambda s: s["x"]).alias("sum"))


def insertion_inputs(spark: SparkSession, d: str, count: int = 30):
    """The hierarchy, its hold-out cases, vectors of leaves, sums of inner vertices, and what lies above the cases' z."""
    g = T.vector_tree(spark, d)
    cases = cut(A.holdout_cases(g, count), "cases")
    own = cut(leaf_vectors(spark, d), "own")
    reach = cut(ancestors_of(g, cases.select("graph_id", F.col("z").alias("target"))).select("u", "target"), "reach")
    return g, cases, own, cut(inner_sums(g, own), "inner"), reach


def centroid_judge(own: DataFrame, inner: DataFrame, reach: DataFrame, threshold: float = 0.1) -> A.CentroidJudge:
    """A judge that knows vectors and not the truth."""
    if own.limit(JUDGE_VERTICES + 1).count() > JUDGE_VERTICES or inner.limit(JUDGE_VERTICES + 1).count() > JUDGE_VERTICES:
        raise ValueError(f"a judge takes the vectors of up to {JUDGE_VERTICES} vertices")
    below: dict[int, set[int]] = {}
    for r in reach.collect():  # of 30 cases
        below.setdefault(r["target"], set()).add(r["u"])
    return A.CentroidJudge({r["v"]: list(r["vec"]) for r in own.collect()}, threshold, {r["v"]: (r["n"], list(r["sum"])) for r in inner.collect()}, below)


def neighbours(spark: SparkSession, d: str, k: int) -> DataFrame:
    """The hold-outs by nearest neighbours among all other vertices with vectors."""
    _, cases, own, inner, reach = insertion_inputs(spark, d)
    return A.vector_knn(cases, own, inner, reach, k)


def insertion_detail(spark: SparkSession, d: str, k: int = 5, count: int = 30) -> DataFrame:
    """All eight methods on the same hold-outs, case by case: nearest neighbours, the judge alone in two ways, with human help in two,
    the human alone. Rows of judge 'hash control' are by a judge that is given the truth and errs by hash; they say what errors
    of a known rate cost, not how good a judge is."""
    g, cases, own, inner, reach = insertion_inputs(spark, d, count)
    out = []
    for n in (1, 10, 100):
        got = A.vector_knn(cases, own, inner, reach, n).join(cases.select("case_id", "z"), "case_id")
        out.append(got.select("case_id", F.lit(f"knn_{n}").alias("method"), "z", "truth", F.lit(None).cast("long").alias("found"), "success", F.lit(0).alias("queries"), "tests", F.lit("vectors").alias("judge")))
    ways = {"centroid": (centroid_judge(own, inner, reach), A.METHODS), "hash control": (A.HashNoiseJudge(fnr=0.1, fpr=0.02), A.METHODS[:-1])}
    for name, (judge, methods) in ways.items():
        out.append(A.holdout_detail(g, cases, judge, k, methods).drop("graph_id").withColumn("judge", F.lit(name)))
    return union(out)


def insertion_summary(spark: SparkSession, d: str, k: int = 5) -> DataFrame:
    """judge, method, cases, successes, avg_queries, avg_tests, saved: of the eight methods, and of the control."""
    detail = cut(insertion_detail(spark, d, k).withColumn("graph_id", F.lit("vectors")).withColumn("method", F.concat_ws(": ", F.when(F.col("judge") == "hash control", F.col("judge")), "method")), "detail")
    return A.summary(detail).drop("graph_id")


def fanout_case(spark: SparkSession, d: str, k: int = 5) -> DataFrame:
    """The most children under one target: a nation of the tree cut off at its customers, searched for itself."""
    g = T.geo_tree(spark, d, 3)
    hub = g.edges.where(F.col("src") >= 2 * T.TAG).groupBy("graph_id", F.col("src").alias("target")).agg(F.count("*").alias("kids")).orderBy(F.col("kids").desc(), "target").limit(1)
    found = bulk.search(g, hub.select("graph_id", "target"), (k,))
    return found.join(F.broadcast(hub.select(F.col("target").alias("target"), "kids")), "target").select("target", "kids", "k", "first_yes_queries", "first_yes_tests", F.ceil(F.col("kids") / k).alias("groups"))
