"""The data model: single-rooted DAGs as edge tables, many of them in one table under graph_id."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Vertex ids are tag * TAG + natural key, so that Spark and other engines mint the same ones; the root is 0.
TAG = 10**12


@dataclass(frozen=True)
class DagFrame:
    """edges(graph_id, src, dst), distinct, without self loops; roots are the vertices without an in-edge."""

    edges: DataFrame

    @property
    def vertices(self) -> DataFrame:
        """graph_id, v."""
        e = self.edges
        return e.select("graph_id", F.explode(F.array("src", "dst")).alias("v")).distinct()

    def roots(self) -> DataFrame:
        """graph_id, v of vertices without an in-edge."""
        return self.edges.select("graph_id", F.col("src").alias("v")).distinct().join(self.edges.select("graph_id", F.col("dst").alias("v")), ["graph_id", "v"], "left_anti")

    def leaves(self) -> DataFrame:
        """graph_id, v of vertices without an out-edge."""
        return self.edges.select("graph_id", F.col("dst").alias("v")).distinct().join(self.edges.select("graph_id", F.col("src").alias("v")), ["graph_id", "v"], "left_anti")


def with_super_root(g: DagFrame, root: int = -1) -> DagFrame:
    """One more vertex above all roots, in graphs that have several."""
    many = g.roots().groupBy("graph_id").agg(F.collect_list("v").alias("vs")).where(F.size("vs") > 1)
    return DagFrame(g.edges.unionByName(many.select("graph_id", F.lit(root).cast("long").alias("src"), F.explode("vs").alias("dst"))))


def violations(g: DagFrame, rounds: int = 200) -> DataFrame:
    """graph_id, kind, n: self loops, repeated edges, more or fewer than one root, vertices on or below a cycle. No row means valid.

    Vertices lose their in-edges from the roots down; what never gets free lies on a cycle or below one.
    """
    from dagprobe.io.lineage import cut

    e = g.edges
    loops = e.where("src = dst").groupBy("graph_id").agg(F.count("*").alias("n")).select("graph_id", F.lit("self loop").alias("kind"), "n")
    twice = e.groupBy("graph_id", "src", "dst").agg(F.count("*").alias("k")).where("k > 1").groupBy("graph_id").agg(F.count("*").alias("n")).select("graph_id", F.lit("repeated edge").alias("kind"), "n")
    found = g.roots().groupBy("graph_id").agg(F.count("*").alias("n"))
    graphs = e.select("graph_id").distinct()
    roots = graphs.join(found, "graph_id", "left").select("graph_id", F.lit("roots").alias("kind"), F.coalesce("n", F.lit(0)).alias("n")).where("n <> 1")
    left = e.where("src <> dst").distinct()
    for _ in range(rounds):
        free = left.join(left.select("graph_id", F.col("dst").alias("src")).distinct(), ["graph_id", "src"], "left_anti")
        rest = cut(left.join(left.select("graph_id", F.col("dst").alias("src")).distinct(), ["graph_id", "src"], "left_semi"), "validate")
        if not free.limit(1).count() or not rest.limit(1).count():
            left = rest
            break
        left = rest
    cyclic = left.groupBy("graph_id").agg(F.countDistinct("dst").alias("n")).select("graph_id", F.lit("cycle").alias("kind"), "n")
    return loops.unionByName(twice).unionByName(roots).unionByName(cyclic)
