"""Putting a held-out vertex back below its parent: nearest neighbours, judges, and judges that help a human."""

from __future__ import annotations

import math
import pickle

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dagprobe.io.lineage import cut
from dagprobe.model.graph import DagFrame
from dagprobe.order.heavy_dfs import sent_graphs
from dagprobe.order.kernels import LocalDag
from dagprobe.search.bulk import KERNEL_EDGES
from dagprobe.search.kernel import Searcher


def holdout_cases(g: DagFrame, count: int = 30, seed: int = 7) -> DataFrame:
    """graph_id, case_id, z, truth: leaves with one parent, the first by arithmetic hash."""
    alone = g.edges.groupBy("graph_id", "dst").agg(F.count("*").alias("n"), F.min("src").alias("truth")).where("n = 1")
    free = alone.join(g.leaves().select("graph_id", F.col("v").alias("dst")), ["graph_id", "dst"])
    h = ((F.col("dst") % 2147483648) * 48271 + F.lit(seed)) % 2147483647
    rank = F.row_number().over(Window.partitionBy("graph_id").orderBy("h", "dst"))
    first = free.withColumn("h", h).orderBy("h", "dst").limit(count)
    return first.withColumn("case_id", rank.cast("int")).select("graph_id", "case_id", F.col("dst").alias("z"), "truth")


def cosine(a: str, b: str):
    dot = F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
    norm = lambda c: F.sqrt(F.aggregate(c, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
    return dot / (norm(a) * norm(b))


def without(mean_sum: str, n: str, z_vec: str, below: Column) -> Column:
    """The mean of what lies below a vertex, without z where z is among it; null where nothing else is."""
    rest = F.zip_with(mean_sum, z_vec, lambda a, b: (a - b) / (F.col(n) - 1))
    return F.when(~below, F.transform(mean_sum, lambda x: x / F.col(n))).when(F.col(n) > 1, rest)


def vector_knn(cases: DataFrame, own: DataFrame, inner: DataFrame, reach: DataFrame, k: int) -> DataFrame:
    """cases(case_id, z, truth), own(v, vec) of leaves, inner(v, n, sum) of what lies below inner vertices, reach(u, target) of the
    cases' z -> case_id, truth, success, tests: whether the parent is among the k vertices nearest to z by cosine, z itself
    left out everywhere, also of the means. The cases are few (30) and are sent to where the vectors are."""
    z = cases.join(own.select(F.col("v").alias("z"), F.col("vec").alias("z_vec")), "z").select("case_id", "z", "truth", "z_vec")
    z = F.broadcast(cut(z, "cases"))
    leaves = own.join(z, F.col("v") != F.col("z")).select("case_id", "truth", "v", "vec", "z_vec")
    above = F.broadcast(reach.select(F.col("u").alias("a"), F.col("target").alias("a_z")).withColumn("below", F.lit(True)))
    means = inner.crossJoin(z).join(above, (F.col("v") == F.col("a")) & (F.col("z") == F.col("a_z")), "left")  # inner vertices by 30 cases
    means = means.withColumn("vec", without("sum", "n", "z_vec", F.coalesce("below", F.lit(False)))).where("vec is not null").select("case_id", "truth", "v", "vec", "z_vec")
    near = leaves.unionByName(means).select("case_id", "truth", "v", cosine("vec", "z_vec").alias("cos"))
    top = near.withColumn("rank", F.row_number().over(Window.partitionBy("case_id").orderBy(F.round("cos", 9).desc(), "v"))).where(F.col("rank") <= k)
    return top.groupBy("case_id", "truth").agg(F.bool_or(F.col("v") == F.col("truth")).alias("success")).withColumn("tests", F.lit(k))


def hash_unit(*xs: int) -> float:
    h = 17
    for x in xs:
        h = ((h * 1_000_003) ^ (int(x) % (1 << 61))) % ((1 << 61) - 1)
        h = h * 48271 % ((1 << 61) - 1)
    return h / ((1 << 61) - 1)


class HashNoiseJudge:
    """Knows the truth and errs by hash: misses with chance fnr, falsely accepts with chance fpr."""

    def __init__(self, fnr: float = 0.1, fpr: float = 0.02, seed: int = 1):
        self.fnr, self.fpr, self.seed = fnr, fpr, seed

    def score(self, v: int, z: int, truth: bool) -> float:
        u = hash_unit(v, z, self.seed)
        yes = u >= self.fnr if truth else u < self.fpr
        return 0.5 + u / 2 if yes else u / 2.001


class CentroidJudge:
    """Accepts a vertex whose vector is near enough to z's; of inner vertices that is the mean of what lies below, without z.

    vectors: v -> vector of a leaf; sums: v -> (n, sum) of an inner vertex; below: z -> the vertices above it. It does not
    look at the truth. A vertex without a vector is accepted if nothing is known of it at all (a root), and not if z was
    all it had."""

    def __init__(self, vectors: dict[int, list[float]], threshold: float = 0.35, sums: dict[int, tuple[int, list[float]]] | None = None, below: dict[int, set[int]] | None = None):
        self.vectors, self.threshold, self.sums, self.below = vectors, threshold, sums or {}, below or {}

    def vector(self, v: int, z: int) -> list[float] | None:
        if v not in self.sums:
            return self.vectors.get(v)
        n, total = self.sums[v]
        if v not in self.below.get(z, ()):
            return [x / n for x in total]
        return [(x - y) / (n - 1) for x, y in zip(total, self.vectors[z], strict=True)] if n > 1 else []

    def score(self, v: int, z: int, truth: bool) -> float:
        a, b = self.vector(v, z), self.vectors.get(z)
        if a is None or b is None:
            return 1.0 if a is None else 0.0
        if not a:
            return 0.0
        cos = sum(x * y for x, y in zip(a, b, strict=True)) / (math.sqrt(sum(x * x for x in a)) * math.sqrt(sum(x * x for x in b)) + 1e-12)
        return min(1.0, max(0.0, 0.5 + (cos - self.threshold)))


class TokenOverlapJudge:
    """Accepts a vertex whose words cover enough of z's (labels or glosses)."""

    def __init__(self, words: dict[int, set[str]], threshold: float = 0.3):
        self.words, self.threshold = words, threshold

    def score(self, v: int, z: int, truth: bool) -> float:
        a, b = self.words.get(v), self.words.get(z)
        if not a or not b:
            return 1.0 if not a else 0.0
        return min(1.0, max(0.0, 0.5 + len(a & b) / len(b) - self.threshold))


def tests_of(flags: list[bool]) -> int:
    return flags.index(True) + 1 if True in flags else len(flags)


def run_case(dag: LocalDag, z: int, truth: int, k: int, judge, method: str, root: int, policy: str = "skip_known_singleton", searcher: Searcher | None = None) -> dict:
    """One insertion by one method: found, queries, human tests.

    human: the human answers. judge_search: the judge answers. assisted: the human sees what the judge lets through, and
    the rest only if none of it holds. assisted_plus: but takes whole sequences that contain the root. judge_topdown: the
    best child by score, as long as one is accepted."""
    searcher = searcher or Searcher(dag, k)  # the plans are the same for all methods
    above = searcher.ancestors(truth)
    yes = lambda v: judge.score(v, z, v in above) >= 0.5
    if method == "judge_topdown":
        at = {v: i for i, v in enumerate(dag.ids)}
        v, queries = root, 0
        while True:
            kids = [dag.ids[c] for c in dag.out[at[v]]]
            queries += 1
            good = [(judge.score(c, z, c in above), -c) for c in kids]
            good = [x for x in good if x[0] >= 0.5]
            if not good:
                return {"found": v, "queries": queries, "tests": 0}
            v = -max(good)[1]
    cost = {"queries": 0, "tests": 0}

    def answers(level: int, phase: str, ids: list[int]) -> list[bool]:
        known = phase != "children"
        if len(ids) == 1 and known and policy != "literal":
            return [True]
        cost["queries"] += 1
        if method == "judge_search":
            flags = [yes(v) for v in ids]
            return flags if any(flags) or not known else [*flags[:-1], True]
        truth_flags = [v in above for v in ids]
        if method == "human" or (method == "assisted_plus" and root in ids):
            cost["tests"] += tests_of(truth_flags)
            return truth_flags
        kept = [i for i, v in enumerate(ids) if yes(v)]
        dropped = [i for i in range(len(ids)) if i not in set(kept)]
        for order in (kept, dropped):
            flags = [truth_flags[i] for i in order]
            cost["tests"] += tests_of(flags)
            if True in flags:
                hit = order[flags.index(True)]
                return [i == hit for i in range(len(ids))]
        return [False] * len(ids) if not known else [*[False] * (len(ids) - 1), True]

    for _, _, kind, seq, _, _, _ in searcher.steps(answers):
        if kind == "found":
            return cost | {"found": seq[0]}
    raise AssertionError("the plan ends with a found vertex")


METHODS = ("judge_topdown", "judge_search", "assisted", "assisted_plus", "human")
DETAIL = "graph_id string, case_id int, method string, z long, truth long, found long, success boolean, queries int, tests int"


def holdout_detail(g: DagFrame, cases: DataFrame, judge, k: int = 5, methods=METHODS) -> DataFrame:
    """One row for each case and method. Every case is the graph without its z, made in the task from the one copy of the edges
    that each executor has (graphs beyond KERNEL_EDGES are refused); its tree is built once for all methods."""
    if g.edges.limit(KERNEL_EDGES + 1).count() > KERNEL_EDGES:
        raise ValueError(f"hold-outs take graphs of up to {KERNEL_EDGES} edges together")
    sent = sent_graphs(g)
    # As bytes with its class inside: a broadcast names classes by their module, which executors need not have.
    told = g.edges.sparkSession.sparkContext.broadcast(cloudpickle.dumps(judge))
    wanted = cases.select(*[F.col(n).alias(n) for n in ("graph_id", "case_id", "z", "truth")])

    def run(key, case: pd.DataFrame) -> pd.DataFrame:
        rows, local_judge = [], pickle.loads(told.value)
        src, dst, root = sent[key[0]].value
        for r in case.itertuples():
            pairs = [(u, v) for u, v in zip(src.tolist(), dst.tolist(), strict=True) if v != r.z]
            dag = LocalDag.of(pairs, root, vertices=[int(r.truth)])
            searcher = Searcher(dag, k, "bridge")
            for m in methods:
                got = run_case(dag, int(r.z), int(r.truth), k, local_judge, m, root, searcher=searcher)
                rows.append((key[0], int(r.case_id), m, int(r.z), int(r.truth), got["found"], got["found"] == r.truth, got["queries"], got["tests"]))
        return pd.DataFrame(rows, columns=[c.split()[0] for c in DETAIL.split(", ")])

    return wanted.groupBy("graph_id", "case_id").applyInPandas(run, DETAIL)


def summary(detail: DataFrame) -> DataFrame:
    """graph_id, method, cases, successes, avg_queries, avg_tests, saved (share of the human's tests)."""
    agg = detail.groupBy("graph_id", "method").agg(F.count("*").alias("cases"), F.count_if("success").alias("successes"), F.avg("queries").alias("avg_queries"), F.avg("tests").alias("avg_tests"))
    human = agg.where("method = 'human'").select("graph_id", F.col("avg_tests").alias("human_tests"))
    return agg.join(human, "graph_id", "left").withColumn("saved", 1 - F.col("avg_tests") / F.col("human_tests")).drop("human_tests")
