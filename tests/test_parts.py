"""Oracles, judges, sessions, joins, SQL surface, sources, entry."""

import importlib
import inspect
import math
import pickle
import pkgutil
import subprocess
import sys

import duckdb
import pytest
from pyspark.sql import functions as F

from dagprobe.assist import assisted as A
from dagprobe.bench import workloads as W
from dagprobe.hierarchy import fixture
from dagprobe.hierarchy import tables as T
from dagprobe.hierarchy.fixture import example_edges
from dagprobe.io import sources
from dagprobe.metrics import bisect, summary
from dagprobe.metrics.cost import bisect_cost
from dagprobe.oracle import answers as O
from dagprobe.order.kernels import LocalDag
from dagprobe.relational import joins as J
from dagprobe.search import bulk
from dagprobe.search.kernel import Searcher
from dagprobe.sql import views
from dagprobe.streaming import sessions as ST


def test_three_oracles_on_labels(spark):
    from dagprobe.model.graph import DagFrame
    from dagprobe.reach.closure import ancestors_of

    g = DagFrame(fixture.labels(spark))
    q = spark.createDataFrame([("labels", 1, 3, p, v) for p, v in ((1, 1), (2, 2), (3, 3))], "graph_id string, query_id int, target long, pos int, v long")
    reach = ancestors_of(g, spark.createDataFrame([("labels", 3)], "graph_id string, target long"))
    assert O.answer(q, reach, "multi_bit").first().bits == [False, True, True]
    assert O.answer(q, reach, "any_yes").first().any is True
    first = O.answer(q, reach, "first_yes").first()
    assert first.first == 2 and first.bits is None
    assert O.answer_bits("first_yes", 3) == 2.0


def test_votes(spark):
    assert O.vote_error(1, 0.9) == pytest.approx(0.1) and O.vote_error(3, 0.9) == pytest.approx(0.028)
    assert O.workers_needed(0.9) == 9 and O.vote_error(9, 0.9) < 0.001 <= O.vote_error(7, 0.9)
    truth = spark.range(2000).select(F.col("id").alias("query_id"), (F.col("id") % 3 == 0).alias("answer"))
    wrong = []
    for w in (1, 5, 9):
        voted = O.majority(O.noisy(truth, w, 0.85)).withColumnRenamed("answer", "said")
        wrong.append(voted.join(truth, "query_id").where("said <> answer").count())
    assert wrong[0] > wrong[1] > wrong[2] and O.majority(O.noisy(truth, 3, 1.0)).withColumnRenamed("answer", "s").join(truth, "query_id").where("s <> answer").count() == 0
    voted = O.noisy(truth, 3, 1.0).groupBy("query_id").agg(O.majority_udaf()("answer").alias("said"))
    assert voted.join(truth, "query_id").where("said <> answer").count() == 0


@pytest.fixture(scope="module")
def example():
    return LocalDag.of(example_edges(), 1)


def test_judges_and_humans(example):
    perfect = A.HashNoiseJudge(0.0, 0.0)
    for truth in (9, 11, 21, 17, 14):
        human = A.run_case(example, 99, truth, 4, perfect, "human", 1)
        assert human["found"] == truth
        for m in ("assisted", "assisted_plus", "judge_search"):
            got = A.run_case(example, 99, truth, 4, perfect, m, 1)
            assert got["found"] == truth and got["tests"] <= human["tests"]
    noisy = A.HashNoiseJudge(0.4, 0.1, 5)
    found = [(A.run_case(example, 99 + t, t, 4, noisy, "assisted", 1), A.run_case(example, 99 + t, t, 4, noisy, "assisted_plus", 1)) for t in range(2, 24)]
    assert sum(b["found"] == t for t, (_, b) in enumerate(found, 2)) >= sum(a["found"] == t for t, (a, _) in enumerate(found, 2)) > 0


def test_word_and_vector_judges():
    words = A.TokenOverlapJudge({1: {"red", "bolt"}, 2: {"blue"}, 9: {"red", "bolt"}})
    assert words.score(1, 9, True) >= 0.5 > words.score(2, 9, False)
    near = A.CentroidJudge({1: [1.0, 0.0], 2: [0.0, 1.0], 9: [0.9, 0.1]})
    assert near.score(1, 9, True) >= 0.5 > near.score(2, 9, False)


def test_holdouts(spark, small):
    g = T.doc_dag(spark, small)
    cases = A.holdout_cases(g, 6)
    detail = A.holdout_detail(g, cases, A.HashNoiseJudge(0.1, 0.02), 5).cache()
    rows = {r.method: r for r in A.summary(detail).collect()}
    assert rows["human"].successes == 6 and rows["judge_search"].avg_tests == 0
    assert rows["assisted_plus"].avg_tests <= rows["human"].avg_tests


def test_sessions_equal_batch(spark, tmp_path, example):
    searcher = Searcher(example, 4)
    targets, rows = [11, 21, 6], []
    for sid, t in enumerate(targets, 1):
        above, given = searcher.ancestors(t), []
        while True:
            ask, found = ST.next_question(searcher, given)
            if ask is None:
                assert found == t
                break
            flags = [v in above for v in ask[1]]
            given.append(flags.index(True) + 1 if True in flags else 0)
        rows += [(sid, i, a) for i, a in enumerate(given, 1)]
    assert ST.next_question(searcher, [])[0][1] == [3, 14, 1]
    schema = "session_id long, ask_no int, worker long, answer int, ts timestamp"
    stamp = lambda i: f"2024-01-01 00:{i:02d}:00"
    frames = [rows[0::2], rows[1::2] + rows[:2]]  # out of turn, and two repeats
    for n, part in enumerate(frames):
        df = spark.createDataFrame([(s, i, 7, a, stamp(10 * n + i)) for s, i, a in part], "session_id long, ask_no int, worker long, answer int, ts string")
        df.withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.parquet(str(tmp_path / "in"), mode="append")
    stream = sources.read_stream(spark, str(tmp_path / "in"), schema)
    q = sources.to_memory(ST.sessions(stream, example_edges(), 1, 4), "live", "update")
    q.awaitTermination(120)
    got = {r.session_id: r.found for r in spark.table("live").where("found is not null").collect()}
    assert got == dict(enumerate(targets, 1))


def test_stream_windows(spark, tmp_path):
    rows = [(1, 1, w, w != 3, f"2024-01-01 00:0{w}:00") for w in (1, 2, 3)] + [(1, 1, 1, True, "2024-01-01 00:01:30")]
    df = spark.createDataFrame(rows, "session_id long, ask_no int, worker long, answer boolean, ts string").withColumn("ts", F.to_timestamp("ts"))
    df.coalesce(1).write.parquet(str(tmp_path / "a"))
    stream = lambda: sources.read_stream(spark, str(tmp_path / "a"), "session_id long, ask_no int, worker long, answer boolean, ts timestamp")
    q = sources.to_memory(ST.votes(ST.without_repeats(stream()), late=None).select("session_id", "answer", "votes"), "votes", "append")
    q.awaitTermination(120)
    q = sources.to_memory(ST.without_repeats(stream()), "once")
    q.awaitTermination(120)
    assert spark.table("once").count() == 3
    asked = stream().where("worker = 1").select("session_id", "ask_no", F.col("ts").alias("asked_at"))
    q = sources.to_memory(ST.answered(asked, stream().where("worker > 1")), "pairs")
    q.awaitTermination(120)
    assert spark.table("pairs").count() == 4


def test_range_and_asof_joins(spark):
    points = spark.createDataFrame([(1, x) for x in range(0, 300, 7)], "key int, at long")
    spans = spark.createDataFrame([(1, i, s, e) for i, (s, e) in enumerate([(0, 300), (5, 6), (14, 22), (100, 100), (250, 100000)])], "key int, id int, start long, end long")
    got = {(r.at, r.id) for r in J.range_join(points, spans, "key", "at", "start", "end", 4).collect()}
    want = {(p.at, s.id) for p in points.collect() for s in spans.collect() if s.start <= p.at < s.end}
    assert got == want and J.range_join(points, spans, "key", "at", "start", "end", 4).count() == len(want)
    left = spark.createDataFrame([(1, 5), (1, 9), (2, 1)], "k int, t int")
    right = spark.createDataFrame([(1, 5, "a"), (1, 8, "b"), (2, 3, "c")], "k int, u int, x string")
    assert {(r.k, r.t): r.asof_x for r in J.asof_join(left, right, "k", "t", "u", "x").collect()} == {(1, 5): "a", (1, 9): "b", (2, 1): None}


def test_bisect_forms(spark):
    rows = bisect.bisect_table(spark, 20).collect()
    assert all(r.asked == bisect_cost(r.length, r.rank, r.known) for r in rows) and len(rows) == 2 * sum(range(1, 21))
    views.register(spark)
    assert spark.sql("SELECT bisect_cost(7, 4, false) AS c").first().c == bisect_cost(7, 4, False)
    steps = spark.sql("SELECT * FROM expand_bisect(array(1L, 2L, 3L, 4L, 5L), 5, false)").collect()
    assert len(steps) == bisect_cost(5, 5, False) and spark.sql("SELECT is_ancestor(2, 5, 6) AS y").first().y


def test_edge_lists(spark, tmp_path):
    g = fixture.example(spark)
    sources.write_edges(g, str(tmp_path / "edges"))
    assert sources.read_edges(spark, str(tmp_path / "edges")).edges.count() == 26
    (tmp_path / "t.txt").write_text("1 2\n2,3\n\n")
    assert sources.read_edges(spark, str(tmp_path / "t.txt"), "text").edges.count() == 2
    (tmp_path / "t.csv").write_text("src,dst\n1,2\n1,2\n2,2\n")
    assert sources.read_edges(spark, str(tmp_path / "t.csv"), "csv").edges.count() == 1


def test_bounds_and_summaries(spark, small):
    assert summary.query_bound(1024, 2, 4, "first_yes") == pytest.approx(5 + 0.5 * 10)
    assert summary.query_bound(1024, 2, 4, "any_yes") == pytest.approx(10 + 5) and summary.prior_bound(1024, 2, 4) == pytest.approx(20 + 5)
    g = T.catalog_dag(spark, small)
    m = bulk.search(g, g.leaves().withColumnRenamed("v", "target"), (2, 10)).cache()
    s = summary.by_width(m)
    assert s.where("k is null").count() == 6 and summary.improvement(s, "first_yes", "any_yes").where("saving < 0").count() == 0
    assert not math.isnan(summary.growth(s).where("method = 'first_yes'").first().slope)


#: Queries that are quick on the smallest tables; the driver compares all of them at sf0.01.
QUICK = ["geo_edges", "catalog_edges", "supply_edges", "doc_edges", "url_edges", "thread_edges", "vector_edges", "catalog_ancestors", "search_catalog", "oracle_three_answers", "k1_cost_geo", "smallgraph_cost", "star_by_post_geo", "majority_vote", "holdout_cases", "vector_knn_10", "fanout_case", "bisect_expanded", "bisect_cost_table", "vote_error_by_workers", "answer_entropy", "exists_by_first_yes", "example_costs", "search_transcript_example", "synthetic_out_degrees", "synthetic_trend_violations", "asof_last_view", "range_join_sizes", "session_windows", "sliding_rate"]


@pytest.mark.parametrize("name", QUICK)
def test_queries_equal_their_sql(spark, small, name):
    import glob
    import os

    import __spark_entry__ as entry

    con = duckdb.connect()
    con.sql("SET TimeZone='UTC'")
    for p in glob.glob(f"{small}/*.parquet"):
        con.sql(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    want = con.sql(entry.oracle_sql()[name]).df()
    got = entry.queries()[name](spark, small).toPandas()
    cols = sorted(want.columns)
    norm = lambda df: sorted(map(str, df[cols].astype(object).where(df[cols].notna(), None).map(lambda x: float(x) if isinstance(x, (int, float)) and not isinstance(x, bool) else str(x)).itertuples(index=False)))
    assert sorted(got.columns) == cols and norm(got) == norm(want)


@pytest.mark.parametrize("name", ["geo_levels", "degree_by_level_geo", "leaf_workload_geo", "geo_tree_orders", "search_geo"])
def test_whole_geo_equals_its_sql(spark, small, name):
    test_queries_equal_their_sql(spark, small, name)


def test_experiments_cover_all_levels_and_hierarchies(spark, small, monkeypatch):
    lines = T.read(spark, small, "lineitem").select("l_orderkey", "l_linenumber").distinct().count()
    assert W.workload(W.GRAPHS["geo"](spark, small)).where(F.col("target") >= 5 * T.TAG).count() == lines
    monkeypatch.setattr(W, "graph_stats", lambda g: g.edges.groupBy("graph_id").agg(F.count("*").alias("m")))
    assert {r.graph_id for r in W.statistics(spark, small).collect()} == {"geo", "catalog", "catalog_s10", "supply", "supply_rich", "doc", "url", "time", "thread", "vector"}


def test_every_leaf_is_asked_for(spark, small):
    import __spark_entry__ as entry

    targets = [r.target for r in entry.queries()["oracle_three_answers"](spark, small).select("target").collect()]
    leaves = [r.target for r in W.workload(T.catalog_dag(spark, small)).collect()]
    assert len(leaves) > 50 and sorted(targets) == sorted(leaves)


def test_synthetic_experiments_take_leaves_and_recompute(spark, monkeypatch):
    asked, ways = [], []
    monkeypatch.setattr(W.bulk, "search", lambda g, targets, ks, **_: asked.append((g, targets)) or targets)
    monkeypatch.setattr(W.M, "tall", lambda df: df.select(F.lit("m").alias("method"), F.lit(1).alias("cost")))
    monkeypatch.setattr(W.H, "work", lambda g, methods: ways.append(methods) or spark.range(1))
    W.synthetic_sweep(spark, ns=(2000,), ds=(), rs=(), ks=(), n0=2000)
    g, targets = asked[0]
    assert targets.count() == 1000 and targets.join(g.edges, F.col("target") == F.col("src"), "left_semi").count() == 0
    W.dfs_synthetic(spark, ns=(100, 200))
    assert [("recompute" in w) for w in ways] == [True, False, False, False, False, False] and max(W.SIZES) == 1_000_000


def test_functions_travel_without_the_package(tmp_path):
    """Every function and class of the engine loads where the package cannot be imported."""
    import dagprobe
    from pyspark import cloudpickle

    import dagprobe.registry  # noqa: F401 (registers the package)

    sent = {}
    for m in pkgutil.walk_packages(dagprobe.__path__, "dagprobe."):
        if m.name.startswith("dagprobe.llm"):
            continue
        for name, thing in vars(importlib.import_module(m.name)).items():
            if getattr(thing, "__module__", "") == m.name and (inspect.isclass(thing) or callable(thing)):
                sent[f"{m.name}.{name}"] = cloudpickle.dumps(thing)
    assert len(sent) > 100
    (tmp_path / "sent").write_bytes(pickle.dumps(sent))
    load = "import pickle\nfor k, b in pickle.load(open('sent', 'rb')).items():\n  try: pickle.loads(b)\n  except ModuleNotFoundError as e: print(k, e)"
    said = subprocess.run([sys.executable, "-c", load], cwd=tmp_path, env={"PYTHONPATH": ":".join(p for p in sys.path if "site-packages" in p)}, capture_output=True, text=True, timeout=120)
    assert said.returncode == 0 and said.stdout == "", said.stdout + said.stderr[-2000:]


def test_entry(spark):
    import __spark_entry__ as entry

    df = entry.entry(spark)
    assert df.count() == 200 and df.where("found <> target").count() == 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["bisect_cost_table", "bisect_expanded"])
def test_queries_read_a_given_table(spark, small, name):
    import __spark_entry__ as entry

    assert any(f.endswith(".parquet") and small in f for f in entry.queries()[name](spark, small).inputFiles())
