"""Queries whose data were made up read given tables."""

import pytest

import __spark_entry__ as entry
from dagprobe.hierarchy import synthetic as S
from dagprobe.hierarchy import tables as T
from dagprobe.order.kernels import LocalDag
from dagprobe.search.kernel import Searcher


def local(g) -> LocalDag:
    return LocalDag.of([(r.src, r.dst) for r in g.edges.collect()], 0)


@pytest.mark.parametrize("name, table", [("example_costs", "customer"), ("search_policies_example", "part"), ("heavy_dfs_trace", "supplier"), ("synthetic_out_degrees", "part"), ("synthetic_sweep", "part"), ("growth_synthetic", "part"), ("synthetic_dfs_work", "part")])
def test_a_given_table_is_read(spark, small, name, table, monkeypatch):
    seen, read = [], T.read
    monkeypatch.setattr(T, "read", lambda s, d, t: seen.append((d, t)) or read(s, d, t))
    assert entry.queries()[name](spark, small).count() and (small, table) in seen


def test_rows_are_numbered_without_gaps(spark, small):
    n, rows = S.numbered_rows(spark, small, "customer")
    assert n == T.read(spark, small, "customer").count() + 1 and sorted(r.id for r in rows.collect()) == list(range(1, n))
    of = lambda **b: sorted(map(tuple, S.synthetic_dag(spark, n, 10, 0.3, **b).edges.collect()))
    assert of(rows=rows) == of()


def test_policies_are_those_of_the_walks(spark, small):
    dag = local(T.catalog_dag(spark, small))
    made = {k: Searcher(dag, k) for k in (1, 4, 23)}
    rows = [r for r in entry.queries()["search_policies_example"](spark, small).collect() if r.k in made and r.target % 7 == 0]
    assert len(rows) > 100 and {r.policy for r in rows} == {"skip_known_singleton", "literal", "lean"}
    for r in rows:
        want = made[r.k].search(r.target, r.policy)
        assert {c: r[c] for c in want} == want


def test_trace_of_the_suppliers(spark, small):
    g = T.supplier_dag(spark, small)
    rows = entry.queries()["heavy_dfs_trace"](spark, small).collect()
    vertices = {r.v for r in g.vertices.collect()}
    assert {r.vertex for r in rows if r.event == "enter"} == vertices and {r.event for r in rows} == {"enter", "black", "return"}
    last = {r.vertex: r.value for r in sorted(rows, key=lambda r: r.step)}
    assert last[0] == 0
