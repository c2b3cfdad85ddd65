"""Searches question by question."""

from pyspark.sql import functions as F

import __spark_entry__ as entry
from dagprobe.hierarchy import fixture
from dagprobe.hierarchy import tables as T
from dagprobe.search import bulk

#: The searches of the worked example for 11 and 21 at k = 4.
EXAMPLE = """11 0 0 separator first 3,14,1 011
11 0 1 flank first 2,14 11
11 1 2 separator first 10,2 11
11 1 3 flank first 10 1
11 1 4 children group 11 1
11 2 5 small first 11 1
11 2 6 small found 11 -
21 0 0 separator first 3,14,1 011
21 0 1 flank first 2,14 01
21 0 2 children group 15,19 01
21 1 3 small first 21,20,22,19 1101
21 1 4 small found 21 -"""


def told(df) -> list[str]:
    return [" ".join(map(str, (r.target, r.level, r.step, r.phase, r.kind, ",".join(map(str, r.asked)), "".join("01"[f] for f in r.flags) or "-"))) for r in df.orderBy("target", "step").collect()]


def test_the_worked_example(spark):
    targets = spark.createDataFrame([("example", 11), ("example", 21)], "graph_id string, target long")
    assert told(bulk.transcript(fixture.example(spark), targets, 4)) == EXAMPLE.splitlines()


def test_suppliers_are_read_and_all_are_searched_for(spark, small, monkeypatch):
    seen, read = [], T.read
    monkeypatch.setattr(T, "read", lambda s, d, t: seen.append((d, t)) or read(s, d, t))
    rows = entry.queries()["search_transcript_example"](spark, small).collect()
    last = {r.target: r for r in sorted(rows, key=lambda r: r.step)}
    suppliers = {21 * T.TAG + r.s_suppkey for r in T.read(spark, small, "supplier").collect()}
    assert (small, "supplier") in seen and suppliers <= set(last) == {r.v for r in T.supplier_tree(spark, small).leaves().collect()}
    assert all(r.kind == "found" and r.asked == str(r.target) for r in last.values())


def test_shares_do_not_change_transcripts(spark, small):
    g = T.supplier_tree(spark, small)
    targets = g.leaves().select("graph_id", F.col("v").alias("target"))
    few = bulk.transcript(g, targets, 3, share=5)
    assert told(few) == told(bulk.transcript(g, targets, 3))
