"""What keeps the lock-step search within a small driver and short tasks."""

import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from dagprobe.hierarchy import fixture
from dagprobe.io.lineage import cut
from dagprobe.order.kernels import LocalDag
from dagprobe.reach.closure import ancestors_of
from dagprobe.search import bulk, kernel
from tests.test_kernels import random_dag


def with_lone_leaves(seed: int) -> tuple[list[tuple[int, int]], int]:
    rng = random.Random(seed)
    dag = random_dag(rng, 30, 0.1, 8)
    pairs = {(u, v) for u, vs in enumerate(dag.out) for v in vs}
    for u in rng.sample(range(30), 5):
        pairs |= {(u, 1000 * (u + 1) + i) for i in range(rng.randrange(1, 25))}
    ids = sorted({x for p in pairs for x in p} - {dag.root})
    new = dict(zip(ids, rng.sample(range(1, len(ids) + 1), len(ids)), strict=True)) | {dag.root: 0}
    return [(new[u], new[v]) for u, v in sorted(pairs)], 0


@pytest.mark.parametrize("policy", ["skip_known_singleton", "literal", "lean"])
def test_local_costs_are_those_of_the_walks(policy):
    for seed in range(8):
        pairs, root = with_lone_leaves(seed)
        targets = np.array(sorted({x for p in pairs for x in p}))
        for k in (1, 2, 5):
            whole = kernel.Searcher(LocalDag.of(pairs, root), k)
            want = [[w["found"], w["levels"], *(w[n] for n in kernel.NAMES)] for w in (whole.search(int(t), policy) for t in targets)]
            assert kernel.local_costs(*np.array(pairs).T, root, k, "base", targets, policy).tolist() == want


def test_lone_leaves_of_a_finished_subgraph_are_not_walked_one_by_one(monkeypatch):
    walked = []
    walk = kernel.Searcher.walk
    monkeypatch.setattr(kernel.Searcher, "walk", lambda self, *a: walked.append(a) or walk(self, *a))
    got = kernel.local_costs(np.zeros(400, np.int64), np.arange(1, 401), 0, 5, "base", np.arange(1, 401), "skip_known_singleton")
    assert got[:, 0].tolist() == list(range(1, 401)) and len(walked) == 1


def test_cut_files_of_many_rows_are_not_broadcast(spark):
    """Columns of equal values take no room in files; the planner would broadcast their rows, however many."""
    g = fixture.example(spark)
    every = cut(g.vertices.select("graph_id", F.col("v").alias("target")), "targets")
    plan = ancestors_of(g, every)._jdf.queryExecution().toString()
    joins = []
    real = type(every).join

    def join(self, *a, **b):
        out = real(self, *a, **b)
        joins.append(out._jdf.queryExecution().sparkPlan().toString())
        return out

    type(every).join = join
    try:
        ancestors_of(g, every)
    finally:
        type(every).join = real
    assert plan and joins and not any(re.search("BroadcastHashJoin", j) for j in joins)


def test_lone_leaves_are_not_broadcast(spark):
    g = fixture.from_pairs(spark, [(0, v) for v in range(1, 40)])
    plan = bulk.search(g, g.leaves().select("graph_id", F.col("v").alias("target")), (5,))._jdf.queryExecution().sparkPlan().toString()
    assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan


def test_votes_of_many_targets_are_those_of_each(monkeypatch):
    for seed in range(4):
        pairs, root = with_lone_leaves(seed)
        targets = np.array(sorted({x for p in pairs for x in p}))
        for k, votes, policy, reference in ((1, (1, 0.9), "lean", False), (2, (3, 0.8), "literal", False), (5, (5, 0.7), "skip_known_singleton", True), (4, (1, 1.0), "skip_known_singleton", False)):
            s = kernel.Searcher(LocalDag.of(pairs, root), k)
            assert s.voted_searches(targets, policy, reference, votes, 50) == [s.voted_search(int(t), policy, reference, votes) for t in targets]
