"""The three oracles over batches of questions, an erring one, and the vote of several workers."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ORACLES = ("multi_bit", "any_yes", "first_yes")


def answer(questions: DataFrame, reach: DataFrame, oracle: str) -> DataFrame:
    """questions(graph_id, query_id, target, pos, v), reach(graph_id, u, target) -> graph_id, query_id, target, bits, any, first.

    Only what the oracle may tell is not null: every bit, whether any reaches, or the first that does (null if none)."""
    each = questions.join(reach.select("graph_id", F.col("u").alias("v"), "target", F.lit(True).alias("hit")), ["graph_id", "v", "target"], "left").withColumn("hit", F.coalesce("hit", F.lit(False)))
    keys = ["graph_id", "query_id", "target"]
    if oracle == "multi_bit":
        told = each.groupBy(*keys).agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "hit"))), lambda x: x["hit"]).alias("bits"))
        return told.withColumn("any", F.lit(None).cast("boolean")).withColumn("first", F.lit(None).cast("long"))
    if oracle == "any_yes":
        told = each.groupBy(*keys).agg(F.bool_or("hit").alias("any"))
        return told.select(*keys, F.lit(None).cast("array<boolean>").alias("bits"), "any", F.lit(None).cast("long").alias("first"))
    told = each.groupBy(*keys).agg(F.min_by("v", F.when(F.col("hit"), F.col("pos"))).alias("first"))
    return told.select(*keys, F.lit(None).cast("array<boolean>").alias("bits"), F.lit(None).cast("boolean").alias("any"), "first")


def exists_by_first_yes(questions: DataFrame, reach: DataFrame, seed: int = 1) -> DataFrame:
    """questions(graph_id, query_id, target, v), sets without an order -> graph_id, query_id, target, any_yes: each set is put to
    the first-yes oracle in an arbitrary order, by hash; any name is a yes."""
    placed = questions.withColumn("pos", F.xxhash64("graph_id", "query_id", "v", F.lit(seed)))
    return answer(placed, reach, "first_yes").select("graph_id", "query_id", "target", F.col("first").isNotNull().alias("any_yes"))


def answer_bits(oracle: str, k: int) -> float:
    """Bits of information that one answer to k vertices can carry."""
    return {"any_yes": 1.0, "multi_bit": float(k), "first_yes": math.log2(1 + k)}[oracle]


def noisy(truth: DataFrame, workers: int, correct: float, seed: int = 3) -> DataFrame:
    """truth(query_id, answer boolean) -> query_id, worker, answer: right with the given chance, by an arithmetic hash."""
    x = (F.col("query_id") * 1000 + F.col("worker")) % 2147483647
    h = (x * 48271 + F.lit(seed * 7919)) % 2147483647
    h = (h * h + x) % 2147483647  # a square, or workers' errors would be spread evenly instead of by chance
    h = (h * 69621 + F.lit(seed)) % 2147483647
    each = truth.withColumn("worker", F.explode(F.sequence(F.lit(1), F.lit(workers))))
    return each.withColumn("answer", F.when(h < F.lit(int(correct * 2147483647)), F.col("answer")).otherwise(~F.col("answer")))


def majority(answers: DataFrame) -> DataFrame:
    """query_id, worker, answer -> query_id, answer, votes: yes if more than half say so."""
    return answers.groupBy("query_id").agg((2 * F.count_if("answer") > F.count("*")).alias("answer"), F.count("*").alias("votes"))


def majority_udaf():
    """The same vote as a grouped-aggregate pandas UDF."""
    @F.pandas_udf("boolean")
    def vote(answers: pd.Series) -> bool:
        return bool(2 * answers.sum() > len(answers))

    return vote


def vote_error(workers: int, correct: float) -> float:
    """Chance that at most half of the workers are right."""
    return sum(math.comb(workers, i) * correct**i * (1 - correct) ** (workers - i) for i in range(workers // 2 + 1))


def workers_needed(correct: float, target: float = 0.999) -> int:
    """The smallest odd number of workers whose vote is right with the target's chance."""
    if correct <= 0.5:
        raise ValueError("a vote helps only workers who are right more often than not")
    w = 1
    while 1 - vote_error(w, correct) < target:
        w += 2
    return w


def entropy(c: Column) -> Column:
    """Term of the entropy in bits for a share."""
    return -c * F.log2(c)


def answer_entropy(answers: DataFrame, value: str = "first") -> DataFrame:
    """Measured entropy of the answers given, in bits."""
    total = answers.count()
    share = answers.groupBy(value).agg((F.count("*") / F.lit(float(max(total, 1)))).alias("p"))
    return share.agg(F.coalesce(F.sum(entropy(F.col("p"))), F.lit(0.0)).alias("bits"))
