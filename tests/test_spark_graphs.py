"""The Spark forms against the kernels."""

import inspect
import random

import pytest
from pyspark.sql import functions as F

from dagprobe.hierarchy import fixture, synthetic
from dagprobe.hierarchy import tables as T
from dagprobe.model.graph import DagFrame, violations, with_super_root
from dagprobe.order import heavy_dfs as H
from dagprobe.order.kernels import LocalDag
from dagprobe.reach import closure as C
from dagprobe.search import bulk, lockstep
from dagprobe.structure import bridges as B
from dagprobe.structure import levels as L
from dagprobe.tree import relations as R
from tests.test_kernels import random_dag


def numbers(tree):
    return sorted(map(tuple, tree.select("v", "pre", "post", "size", "depth", "child_rank").collect()))


def test_component_parallel_equals_kernel(spark):
    dag = random_dag(random.Random(3), 60, 0.15, 12)
    g = fixture.from_pairs(spark, [(u, v) for u, vs in enumerate(dag.out) for v in vs])
    want = numbers(H.grouped(g, "recompute"))
    assert numbers(H.component_parallel(g)) == want == numbers(H.grouped(g, "bridge"))


def test_each_graph_gets_the_way_that_fits(spark):
    chain = spark.range(4).select(F.lit("chain").alias("graph_id"), F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))
    both = DagFrame(fixture.example(spark).edges.unionByName(chain))
    got = {(r.graph_id, r.v): r.pre for r in H.heavy_tree(both).collect()}
    assert got == {("example", v): v for v in range(1, 24)} | {("chain", v): v + 1 for v in range(5)}


def test_example_structure(spark):
    g = fixture.example(spark)
    assert {(r.src, r.dst) for r in B.bridges(g).collect()} == {(2, 3), (4, 5), (7, 8), (3, 9), (2, 12), (2, 13), (14, 15)}
    row = B.graph_stats(g).first()
    assert (row.n, row.m, row.bridges, row.delta) == (23, 26, 7, 11)
    assert {r.u: r.beta for r in B.beta(g).collect() if r.u in (2, 14)} == {2: 9, 14: 4}
    lists = {r.u: [x.v for x in r.ext_out] for r in B.ext_out(g).collect()}
    assert lists == {2: [3, 12, 13], 14: [15], 4: [5], 7: [8], 3: [9]}


def test_lockstep_leaves_no_target_out(spark):
    g = DagFrame(spark.createDataFrame([("path", v, v + 1) for v in range(3)], "graph_id string, src long, dst long"))
    target = spark.createDataFrame([("path", 3)], "graph_id string, target long")
    with pytest.raises(RuntimeError, match="still live after 1 rounds"):
        lockstep.search(g, target, 1, rounds=1, finish_edges=0)
    assert [(r.target, r.found) for r in lockstep.search(g, target, 1, finish_edges=0).collect()] == [(3, 3)]
    assert inspect.signature(lockstep.search).parameters["rounds"].default is None


def test_levels_and_counts_on_tables(spark, small):
    g = T.catalog_dag(spark, small)
    assert {r.level: r.n for r in L.degree_by_level(g).collect()}[3] == 200
    a = {(r.v, r.reach_cnt) for r in B.reach_counts(g, "closure").collect()}
    assert a == {(r.v, r.reach_cnt) for r in B.reach_counts(g).collect()}


def test_validation(spark):
    bad = fixture.from_pairs(spark, [(1, 2), (2, 3), (3, 2), (9, 3), (4, 4)])
    kinds = {r.kind: r.n for r in violations(bad).collect()}
    assert kinds["self loop"] == 1 and kinds["roots"] == 2 and kinds["cycle"] >= 2
    assert violations(fixture.example(spark)).count() == 0
    assert with_super_root(fixture.from_pairs(spark, [(1, 2), (3, 2)])).roots().first().v == -1


def test_reach_index(spark):
    g = fixture.example(spark)
    every = g.vertices.select("graph_id", F.col("v").alias("u")).join(g.vertices, "graph_id")
    got = {(r.u, r.v) for r in C.reaches(every, C.reach_index(g)).collect()}
    assert got == {(r.u, r.target) for r in C.closure(g).collect()}


def test_relations_on_the_example(spark):
    g = fixture.example(spark)
    t = H.grouped(g).cache()
    assert sorted(r.v for r in R.k_separator(t, 4).collect()) == [1, 3, 14]
    of = spark.createDataFrame([("example", u) for u in (9, 18, 22, 23)], "graph_id string, u long")
    want = {(9, 4), (9, 7), (18, 2), (18, 16), (22, 2), (22, 15), (22, 20), (23, 2), (23, 14)}
    assert {(r.u, r.w) for r in R.left_flank(t, of).collect()} == want == {(r.u, r.w) for r in R.left_flank_by_range(t, of, 4).collect()}
    members = spark.createDataFrame([("example", 1, v) for v in (1, 3, 14, 23)], "graph_id string, query_id int, v long")
    reach = C.ancestors_of(g, spark.createDataFrame([("example", 21)], "graph_id string, target long"))
    assert R.star_by_post(members, reach, t).first().star == R.star_by_definition(members, reach, t).first().star == 14
    sep = R.k_separator(t, 4)
    s = spark.createDataFrame([("example", 2), ("example", 19)], "graph_id string, s long")
    got = {}
    for r in R.recurse_vertices(t, sep, s).collect():
        got.setdefault(r.s, set()).add(r.v)
    assert got == {2: {2, 10, 11, 12, 13}, 19: {19, 20, 21, 22}}


def test_executors_agree(spark):
    g = fixture.example(spark)
    targets = g.vertices.withColumnRenamed("v", "target")
    for k, policy in ((4, "skip_known_singleton"), (2, "literal")):
        b = lockstep.search(g, targets, k, policy, finish_edges=0)
        a = bulk.search(g, targets, (k,), policy).select(*b.columns)
        want = sorted(map(tuple, a.collect()))
        assert want == sorted(map(tuple, b.collect()))
        # With the first plan by joins, and the rest in tasks, it is the same.
        c = lockstep.search(g, targets, k, policy, kernel_edges=3, finish_edges=9)
        assert want == sorted(map(tuple, c.collect()))


def test_searches_without_a_broadcast(spark, monkeypatch):
    g = fixture.example(spark)
    targets = g.vertices.withColumnRenamed("v", "target")
    want = sorted(map(tuple, bulk.search(g, targets, (4,)).collect()))
    monkeypatch.setattr(bulk, "shared_graphs", lambda g: None)
    assert sorted(map(tuple, bulk.search(g, targets, (4,), share=5).collect())) == want


def test_a_chain_of_200(spark):
    g = DagFrame(spark.range(200).select(F.lit("chain").alias("graph_id"), F.col("id").alias("src"), (F.col("id") + 1).alias("dst")))
    target = spark.createDataFrame([("chain", 200), ("chain", 100)], "graph_id string, target long")
    rows = lockstep.search(g, target, 1).collect()
    assert sorted((r.target, r.found, r.levels) for r in rows) == [(100, 100, 101), (200, 200, 201)]


def test_search_with_votes(spark):
    g = fixture.example(spark)
    leaves = g.leaves().withColumnRenamed("v", "target")
    share = lambda w: bulk.search(g, leaves, (2, 4, 5), votes=(w, 0.8)).agg(F.avg((F.col("found") == F.col("target")).cast("int"))).first()[0]
    assert share(1) < share(15) and share(41) == 1.0


def test_transcript(spark):
    rows = bulk.transcript(fixture.example(spark), spark.createDataFrame([("example", 11)], "graph_id string, target long"), 4).orderBy("step").collect()
    assert rows[0].asked == [3, 14, 1] and rows[1].asked == [2, 14] and rows[-1].asked == [11] and rows[-1].kind == "found"


def test_synthetic_shape(spark):
    n, d, r = 2000, 10, 0.3
    g = synthetic.synthetic_dag(spark, n, d, r)
    pairs = [(e.src, e.dst) for e in g.edges.collect()]
    assert len(pairs) == len(set(pairs)) and violations(g).count() == 0
    sizes = synthetic.level_sizes(n, d, r)
    assert sum(sizes) == n and {x.level: x.n for x in L.degree_by_level(g).collect()} == dict(enumerate(sizes))
    out = {}
    for u, v in pairs:
        out.setdefault(u, []).append(v)
    full = range(1, sum(sizes[: len(sizes) - 2]))
    assert len(out[0]) == d and all(len(out[u]) == d for u in full)
    assert synthetic.fanout(30, 0.1) == 27


def test_counts_of_the_published_shape(spark, small):
    """First-yes falls with k, is never above the one-bit method, and all meet at k = 1."""
    g = T.supply_dag(spark, small)
    rows = bulk.search(g, g.leaves().withColumnRenamed("v", "target"), (1, 2, 5, 10)).groupBy("k").agg(F.avg("first_yes_queries").alias("f"), F.avg("any_yes_queries").alias("a"), F.avg("baseline_queries").alias("b")).orderBy("k").collect()
    assert [r.f for r in rows] == sorted((r.f for r in rows), reverse=True) and all(r.f <= r.a for r in rows)
    assert rows[0].f == rows[0].a == rows[0].b


def test_guard_names_the_graph(spark):
    import pytest

    with pytest.raises(ValueError, match="example"):
        bulk.checked_size(fixture.example(spark), 10)


def test_local_dag_of_one_vertex():
    assert LocalDag.of([], 5).ids == [5]


def test_levels_by_recursive_sql_beyond_sparks_row_limit(spark, small):
    import __spark_entry__ as entry

    name = "spark.sql.cteRecursionRowLimit"
    spark.conf.set(name, "100")
    try:
        got = entry.queries()["levels_by_recursive_sql"](spark, small).count()
        assert got == T.catalog_dag(spark, small).vertices.count() > 100 and spark.conf.get(name) == "100"
    finally:
        spark.conf.unset(name)


def test_child_probe_never_pairs_targets_with_all_children(spark):
    """Joins over the parent also hold the child: a hub of n children probed for n targets would make n squared rows."""
    import re

    g = fixture.example(spark)
    t = H.grouped(g).cache()
    reach = C.ancestors_of(g, g.vertices.select("graph_id", F.col("v").alias("target")))
    of = t.where("parent is not null").select("graph_id", F.col("parent").alias("p"), F.col("v").alias("target"))
    probe = R.child_probe(t, reach, of, 2)
    by_parent = [x for x in re.findall(r"Join Inner, .*", probe._jdf.queryExecution().optimizedPlan().toString()) if re.search(r"\(p#\d+L = p#\d+L\)", x)]
    assert by_parent and all(re.search(r"\(u#\d+L = u#\d+L\)", x) for x in by_parent)
    assert {(r.target, r.child) for r in probe.collect() if r.target in (6, 11, 15)} == {(6, 6), (11, 11), (15, 15)}
