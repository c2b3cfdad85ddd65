"""Searches of pure trees as columns, against walks that ask question by question."""

import random

import numpy as np
import pytest

from dagprobe.hierarchy import fixture
from dagprobe.order.kernels import LocalDag
from dagprobe.search import trees
from dagprobe.search.kernel import NAMES, Searcher


def random_tree(rng, n, wide):
    """parent of 1..n-1 under mixed ids; `wide`: how many of the first vertices get most of the others as children."""
    order = [0, *rng.sample(range(1, 2 * n), n - 1)]
    return {order[v]: order[rng.randrange(0, min(v, wide)) if rng.random() < 0.5 else rng.randrange(max(0, v - 9), v)] for v in range(1, n)}


def walked(parent, k):
    s = Searcher(LocalDag.of([(u, v) for v, u in parent.items()], 0), k)
    heads = set(parent.values())
    rows = [s.search(v) for v in parent if v not in heads]
    return {r["target"]: (r["found"], r["levels"], *(r[m] for m in NAMES)) for r in rows}


@pytest.mark.parametrize("seed", range(12))
def test_forests_as_walks(seed):
    rng = random.Random(seed)
    parent = random_tree(rng, rng.randrange(2, 150), 4)
    depth = {0: 0}
    for v in parent:
        depth[v] = depth[parent[v]] + 1
    ids = sorted(depth, key=lambda v: (depth[v], v))
    at = {v: i for i, v in enumerate(ids)}
    for k in (1, 2, 3, 5, 10):
        cost, levels = trees.forest_costs(np.array(ids), np.array([at[parent[v]] if v else -1 for v in ids]), np.array([depth[v] for v in ids]), k, {})
        for t, want in walked(parent, k).items():
            assert (t, levels[at[t]], *cost[:, at[t]].tolist()) == want


@pytest.mark.parametrize("unit", [1, 12, 60, 1000])
def test_units_change_nothing(spark, unit):
    """Small units, which make every way: units apart, whole subgraphs where units are too large, no vertex above units."""
    parent = random_tree(random.Random(unit), 400, 6)
    g = fixture.from_pairs(spark, [(u, v) for v, u in parent.items()])
    rows = trees.search(g, (1, 3, 10), unit, 100).collect()
    for k in (1, 3, 10):
        want = walked(parent, k)
        mine = [r for r in rows if r.k == k]
        assert len(mine) == len(want) and {r.target: (r.found, r.levels, *(r[m] for m in NAMES)) for r in mine} == want


@pytest.mark.parametrize("unit", [1, 12, 60])
def test_shuffled_sides_and_small_pieces_change_nothing(spark, unit, monkeypatch):
    """Layers too large for a broadcast, and plans given out piece by piece."""
    monkeypatch.setattr(trees, "SENT", 3)
    monkeypatch.setattr(trees, "PIECE", 7)
    parent = random_tree(random.Random(unit), 300, 5)
    g = fixture.from_pairs(spark, [(u, v) for v, u in parent.items()])
    rows = trees.search(g, (2, 5), unit, 50).collect()
    for k in (2, 5):
        want = walked(parent, k)
        mine = [r for r in rows if r.k == k]
        assert len(mine) == len(want) and {r.target: (r.found, r.levels, *(r[m] for m in NAMES)) for r in mine} == want


def test_sides_of_many_rows_stay_off_the_driver(spark):
    """What the planner takes for small."""
    small = spark.range(20)
    plans = [small.join(trees.side(spark.range(10), n), "id")._jdf.queryExecution().executedPlan().toString() for n in (trees.SENT, trees.SENT + 1)]
    assert "BroadcastHashJoin" in plans[0] and "Broadcast" not in plans[1] and "SortMergeJoin" in plans[1]
