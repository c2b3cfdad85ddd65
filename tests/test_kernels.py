"""The worked example, literal, and the invariants of heavy DFS, separators and searches on random DAGs."""

import random

import pytest

from dagprobe.hierarchy.fixture import example_edges
from dagprobe.metrics.cost import bisect_cost, step_cost
from dagprobe.order.kernels import LocalDag, bridges_of, components_of, heavy_dfs, k_separator, left_flank, reach_counts
from dagprobe.search.kernel import Searcher, remaining


def random_dag(rng, n, extra, window):
    pairs = set()
    for v in range(1, n):
        low = max(0, v - window)
        pairs.add((rng.randrange(low, v), v))
        for _ in range(3):
            if rng.random() < extra:
                pairs.add((rng.randrange(low, v), v))
    return LocalDag.of(sorted(pairs), 0)


@pytest.fixture(scope="module")
def example():
    return LocalDag.of(example_edges(), 1)


def ids(dag, vs):
    return [dag.ids[v] for v in vs]


@pytest.mark.parametrize("method", ["recompute", "base", "bridge"])
def test_example_order(example, method):
    t = heavy_dfs(example, method)
    assert ids(example, t.order) == list(range(1, 24))
    assert ids(example, sorted(range(23), key=t.post.__getitem__)) == [5, 6, 4, 8, 7, 9, 3, 11, 10, 12, 13, 2, 17, 16, 18, 15, 21, 20, 22, 19, 14, 23, 1]
    assert all(t.post[v] == t.pre[v] + t.size[v] - 1 - t.depth[v] for v in range(23))


def test_example_counts_bridges_components(example):
    count = dict(zip(example.ids, reach_counts(example), strict=True))
    assert {v: count[v] for v in (1, 2, 14, 23, 3, 10, 15, 9, 7)} == {1: 23, 2: 12, 14: 10, 23: 2, 3: 7, 10: 2, 15: 4, 9: 1, 7: 3}
    found = {(example.ids[u], example.ids[v]) for u, v in bridges_of(example)}
    assert found == {(2, 3), (4, 5), (7, 8), (3, 9), (2, 12), (2, 13), (14, 15)}
    comp = components_of(example, bridges_of(example))
    groups = {}
    for v, c in enumerate(comp):
        groups.setdefault(example.ids[c], set()).add(example.ids[v])
    assert groups[1] == {1, 2, 10, 11, 14, 19, 20, 21, 22, 23} and groups[3] == {3, 4, 6, 7} and groups[15] == {15, 16, 17, 18} and len(groups) == 8


def test_example_separator_and_flanks(example):
    t = heavy_dfs(example)
    assert [example.ids[v] for v, c in enumerate(k_separator(t, 4)) if c] == [1, 3, 14]
    want = {1: [], 3: [], 9: [4, 7], 14: [2], 18: [2, 16], 22: [2, 15, 20], 23: [2, 14]}
    assert {u: ids(example, left_flank(t, t.children(), u - 1)) for u in want} == want


def test_example_walks(example):
    s = Searcher(example, 4)
    for target, found, inside in ((11, [14, 2], {2, 10, 11, 12, 13}), (21, [14, 14], {19, 20, 21, 22})):
        reach = s.ancestors(target)
        steps = list(s.steps(lambda _l, _p, seq, r=reach: [v in r for v in seq]))
        assert [n.dag.ids[x] for _, p, _, _, _, n, x in steps[:2]] == found
        low = next(n for level, _, _, _, _, n, _ in steps if level == 1)
        assert set(low.dag.ids) == inside


#: Regression counts of the example over its leaves, skip_known_singleton: average and maximum of first-yes, any-yes, the
#: earlier method, clicks and tests.
EXAMPLE_COSTS = {
    1: [(4.778, 6)] * 5,
    2: [(3.889, 5), (6.111, 9), (6.111, 9), (7.333, 10), (5.222, 8)],
    4: [(3.444, 4), (6.556, 10), (6.778, 9), (8.333, 11), (5.556, 9)],
    5: [(2.889, 4), (6.0, 8), (6.667, 9), (8.111, 11), (5.111, 8)],
    8: [(2.667, 4), (6.222, 9), (6.778, 11), (7.111, 9), (5.778, 10)],
    23: [(1.0, 1), (4.667, 5), (5.889, 11), (6.0, 8), (8.0, 17)],
}
COLUMNS = ["first_yes_queries", "any_yes_queries", "baseline_queries", "multi_bit_clicks", "first_yes_tests"]


@pytest.mark.parametrize("k", EXAMPLE_COSTS)
def test_example_costs(example, k):
    s = Searcher(example, k)
    rows = [s.search(example.ids[v]) for v in range(23) if not example.out[v]]
    assert [(round(sum(r[c] for r in rows) / len(rows), 3), max(r[c] for r in rows)) for c in COLUMNS] == EXAMPLE_COSTS[k]


def test_example_costs_literal(example):
    s = Searcher(example, 4)
    got = {t: s.search(t, "literal") for t in (11, 21)}
    assert [(got[t]["first_yes_queries"], got[t]["multi_bit_clicks"], got[t]["first_yes_tests"]) for t in (11, 21)] == [(6, 10, 7), (4, 11, 7)]


@pytest.mark.parametrize("seed", range(30))
def test_random_dags(seed):
    rng = random.Random(seed)
    dag = random_dag(rng, rng.choice([1, 2, 5, 20, 45]), rng.choice([0, 0.05, 0.2, 0.5]), rng.choice([3, 8, 30])) if seed else LocalDag.of([], 0)
    trees = [heavy_dfs(dag, m) for m in ("recompute", "base", "bridge")]
    assert trees[0].pre == trees[1].pre == trees[2].pre and trees[0].parent == trees[2].parent
    t, n = trees[0], len(dag.ids)
    kids = t.children()
    for siblings in kids:
        assert [t.size[c] for c in siblings] == sorted((t.size[c] for c in siblings), reverse=True)
    for k in (1, 2, 3, 5, n + 1):
        chosen = k_separator(t, k)
        assert sum(chosen) <= k or n < k
        if n > k:
            assert all(len(left_flank(t, kids, v)) < k for v in range(n) if chosen[v])
        s = Searcher(dag, k)
        for target in dag.ids:
            a, b = s.search(target), s.search(target, reference=True)
            assert a["found"] == target and a == b
            assert a["first_yes_queries"] == a["multi_bit_queries"] <= a["any_yes_queries"] and a["multi_bit_clicks"] >= a["first_yes_clicks"]
            if k == 1:
                assert a["any_yes_queries"] == a["baseline_queries"] == a["first_yes_queries"] == a["multi_bit_clicks"]
        if n > k:
            for x in range(n):
                if not s.root.chosen[x]:
                    assert len(remaining(s.root, x).ids) <= n // k


def test_work_counts_fall_with_the_method():
    rng = random.Random(4)
    dag = random_dag(rng, 300, 0.02, 30)
    work = {m: heavy_dfs(dag, m).work["edges"] for m in ("recompute", "base", "bridge")}
    assert work["bridge"] < work["base"] and heavy_dfs(dag, "bridge").work["updates"] == 300


def test_trace_of_the_example(example):
    rows = []
    heavy_dfs(example, "base", rows)
    assert ("black", 6, 7, 2) in [(r[1], r[2], r[3], r[4]) for r in rows]  # once 6 is done, 7 reaches two


def test_bisect_and_steps():
    assert [bisect_cost(1, 1, k) for k in (True, False)] == [0, 1]
    assert all(bisect_cost(n, r, False) <= (n + 1 - 1).bit_length() + 1 for n in range(1, 40) for r in range(1, n + 1))
    assert step_cost("miss", 5, 0, 0)["first_yes"] == (1, 1, 5)
    assert step_cost("group", 5, 3, 2)["multi_bit"] == (1, 3, 5)


def test_hub_of_399_children():
    dag = LocalDag.of([(0, v) for v in range(1, 400)], 0)
    got = Searcher(dag, 5).search(0)
    assert got["first_yes_queries"] == 80 + 0 and got["found"] == 0  # ceil(399 / 5) groups, all without
    assert got["first_yes_tests"] == 399


@pytest.mark.parametrize("seed", range(20))
def test_lone_leaves_cost_what_their_searches_cost(seed):
    """Graphs with and without their lone leaves, by the rank formula and by walks that ask question by question."""
    import numpy as np

    rng = random.Random(seed)
    inner = rng.randrange(2, 20)
    pairs = {(rng.randrange(0, v), v) for v in range(1, inner) for _ in range(rng.choice((1, 1, 2)))}
    pairs |= {(rng.randrange(0, inner) if rng.random() < 0.3 else 1, v) for v in range(inner, inner + 60)}
    order = [0, *rng.sample(range(1, 80), inner + 59)]
    pairs = sorted((order[u], order[v]) for u, v in pairs)
    heads, into = {u for u, _ in pairs}, {}
    for u, v in pairs:
        into.setdefault(v, []).append(u)
    for k, policy in ((1, "lean"), (3, "literal"), (5, "skip_known_singleton")):
        lone = {}
        for v, us in sorted(into.items()):
            if v not in heads and len(us) == 1:
                lone.setdefault(us[0], []).append(v)
        lone = {p: vs for p, vs in lone.items() if len(vs) >= k}
        left = [(u, v) for u, v in pairs if v not in lone.get(u, ())]
        whole = Searcher(LocalDag.of(pairs, 0), k)
        short = Searcher(LocalDag.of(left, 0, {p: 1 + len(vs) for p, vs in lone.items()}, list(lone)), k, "base", {(u, v): sum(x < v for x in lone[u]) for u, v in left if u in lone})

        def asked(t):
            reach = whole.ancestors(t)
            return [(kind, len(seq), flags.index(True) + 1 if True in flags else 0, sum(flags)) for _, _, kind, seq, flags, _, _ in whole.steps(lambda _l, _p, ids: [v in reach for v in ids]) if kind != "found"]

        for p, vs in lone.items():
            cost, levels = short.lone_costs(p, np.arange(1, len(vs) + 1), policy)
            for row, v in zip(cost.tolist(), vs, strict=True):
                want = [sum(step_cost(*step, policy)[o][j] for step in asked(v)) for o in ("first_yes", "any_yes", "multi_bit") for j in range(3)]
                got = whole.search(v, policy)
                assert row == list(got.values())[:10] and row[:9] == want and levels == got["levels"] and got["found"] == v
        for v in {x for u, x in left}:
            assert short.search(v, policy) == whole.search(v, policy)


def test_a_hub_of_a_million_leaves():
    """Asked group by group, these would be 10 ** 11 questions."""
    import time

    import numpy as np

    hub = Searcher(LocalDag.of([(0, 1), (0, 2), (2, 3)], 0, {1: 1 + 10**6}), 5)
    began = time.perf_counter()
    cost, _ = hub.lone_costs(1, np.arange(1, 10**6 + 1), "skip_known_singleton")
    assert cost[:, 0].max() - cost[:, 0].min() == 10**6 // 5 - 1 and time.perf_counter() - began < 20
