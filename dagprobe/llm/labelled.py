"""Labelled rows for the classifiers: held-out split, bounded training sample, one fitted model."""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dagprobe.llm.common import materialise, text_of


def held_out(doc_id: Column) -> Column:
    """Rows whose crc32 of the doc_id as text leaves 1 by 3; their labels are never learned from. A null doc_id is not held out."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, most: int) -> DataFrame:
    """draw, text, label of at most `most` labelled rows of either label, none held out; the sample is by hash of doc_id."""
    known = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    known = known.groupBy(F.col("doc_id").cast("long").alias("l_doc_id")).agg(F.max(label).cast("int").alias("label")).withColumn("draw", F.xxhash64("l_doc_id", F.lit(label)))
    drawn = [known.where(F.col("label") == y).orderBy("draw").limit(most) for y in (0, 1)]
    ids = materialise(drawn[0].unionByName(drawn[1]), "drawn")
    return docs.select(F.col("doc_id").cast("long").alias("t_doc_id"), text_of().alias("text")).join(F.broadcast(ids), F.col("t_doc_id") == F.col("l_doc_id")).select("draw", "t_doc_id", "text", "label")


def fitted(rows: DataFrame, fit: Callable[[list[str], list[int]], object]):
    """The model that `fit` makes of the (bounded) training rows, fitted in one task and brought to the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[tuple, tuple] = {}
        for batch in batches:
            for r in batch.to_pylist():
                found.setdefault((r["draw"], r["t_doc_id"], r["text"]), (r["text"], r["label"]))
        order = [found[k] for k in sorted(found)]
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(fit([t for t, _ in order], [y for _, y in order]))], pa.binary())], ["model"])

    made = rows.repartition(1).mapInArrow(run, "model binary").head(1)
    return pickle.loads(made[0]["model"]) if made else None


def scored(docs: DataFrame, score: Callable[[list[str]], list[float]], threshold: float) -> DataFrame:
    """doc_id, held_out, score and predicted for every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[float] = []
            for at in range(0, batch.num_rows, 512):
                out += score([x or "" for x in batch.column("text").slice(at, 512).to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(out, pa.float64())], ["doc_id", "score"])

    out = docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, score double")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", F.when(F.col("score") >= threshold, 1).otherwise(0).alias("predicted"))
