"""Exact top-k search by tiled matrix products.

Vectors become integers (floor of a multiple of each component) and are laid out as blocks, one row each. Query
blocks meet candidate blocks on a grid of shards; a tile is one matrix product and a partial selection, and the
lists are merged in three steps: in the task, for each query and salt, and for each query.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BLOCK = "dim int, block long, ids binary, cells binary, wide boolean"


def blocks(vectors: DataFrame, rows: int, scale: float) -> DataFrame:
    """(vec_id, embedding) -> blocks of at most `rows` vectors of one dimension; invalid vectors are left out."""

    def laid_out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_: dict[int, list] = {}

        def block(dim: int, ids: np.ndarray, cells: np.ndarray) -> pa.RecordBatch:
            wide = bool(np.abs(cells).max() > 32767)
            return pa.RecordBatch.from_arrays(
                [pa.array([dim], pa.int32()), pa.array([int(ids[0])], pa.int64()), pa.array([ids.astype("<i8").tobytes()]), pa.array([cells.astype("<f8" if wide else "<i2").tobytes()]), pa.array([wide])],
                ["dim", "block", "ids", "cells", "wide"],
            )

        for batch in batches:
            ids = batch.column("vec_id").to_numpy(zero_copy_only=False)
            lists = batch.column("embedding")
            sizes = np.diff(lists.offsets.to_numpy())
            values = lists.flatten().to_numpy(zero_copy_only=False)  # nulls become NaN
            ends = np.cumsum(sizes)
            for dim in np.unique(sizes[sizes > 0]).tolist():
                at = np.flatnonzero(sizes == dim)
                cells = values[(ends[at] - dim)[:, None] + np.arange(dim)]
                good = np.isfinite(cells).all(axis=1)
                if good.any():
                    with np.errstate(over="ignore"):
                        whole = np.floor(cells[good] * scale)
                    have = open_.setdefault(dim, [])
                    have.append((ids[at][good], whole))
                    while sum(len(i) for i, _ in have) >= rows:
                        i, c = (np.concatenate(x) for x in zip(*have, strict=True))
                        yield block(dim, i[:rows], c[:rows])
                        have[:] = [(i[rows:], c[rows:])] if len(i) > rows else []
        for dim, have in open_.items():
            if have:
                yield block(dim, *(np.concatenate(x) for x in zip(*have, strict=True)))

    valid = vectors.where("vec_id is not null and embedding is not null")
    return valid.select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>")).mapInArrow(laid_out, BLOCK)


def product(q: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Integer inner products, in the narrowest arithmetic that is exact for these two blocks; beyond 64 bits they stop at its ends."""
    bound = float(np.abs(q).max()) * float(np.abs(c).max()) * q.shape[1]
    if bound < 2**24:
        return (q.astype(np.float32) @ c.astype(np.float32).T).astype(np.int64)
    if bound < 2**53:
        return (q.astype(np.float64) @ c.astype(np.float64).T).astype(np.int64)
    exact = np.vectorize(int, otypes=[object])
    ends = np.iinfo(np.int64)
    return np.clip(exact(q) @ exact(c).T, ends.min + 1, ends.max).astype(np.int64)


def keep_best(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k best of each row, by score and then smaller id; scores and ids have one shape."""
    if scores.shape[1] > k:
        edge = np.partition(scores, scores.shape[1] - k, axis=1)[:, -k]
        if (scores >= edge[:, None]).sum() == k * len(scores):
            pick = np.argpartition(scores, scores.shape[1] - k, axis=1)[:, -k:]
        else:  # ties at the edge: order by both
            pick = np.lexsort((ids, ~scores), axis=1)[:, :k]  # ~ descends as - does, and the least integer has one
        scores, ids = np.take_along_axis(scores, pick, 1), np.take_along_axis(ids, pick, 1)
    return scores, ids


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 5, scale: float = 256.0, tile: int = 4096, query_tile: int = 1024) -> DataFrame:
    """vectors and queries (vec_id, embedding) -> query_id, rank, vec_id, score: the k highest integer inner products.

    A query's own row (same vec_id) is no candidate. Vectors that are null or empty, or hold null or non-finite
    components, take no part; only vectors of one dimension are compared. Ties go to the smaller vec_id; a query
    with fewer candidates gets them all; repeated candidate rows count once each. Empty tables give no rows.
    """
    spark = vectors.sparkSession
    none = np.iinfo(np.int64).min

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[bytes, list] = {}

        def told() -> pa.RecordBatch:
            q, v, s = [], [], []
            for ids, scores, found in best.values():
                good = scores != none
                q.append(np.repeat(ids, good.sum(axis=1)))
                v.append(found[good])
                s.append(scores[good])
            best.clear()
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x).astype(np.int64)) for x in (q, v, s)], ["query_id", "vec_id", "score"])

        for batch in batches:
            for r in batch.to_pylist():
                q_ids, c_ids = np.frombuffer(r["q_ids"], "<i8"), np.frombuffer(r["ids"], "<i8")
                q = np.frombuffer(r["q_cells"], "<f8" if r["q_wide"] else "<i2").reshape(len(q_ids), -1)
                c = np.frombuffer(r["cells"], "<f8" if r["wide"] else "<i2").reshape(len(c_ids), -1)
                scores = product(q, c)
                scores[q_ids[:, None] == c_ids[None, :]] = none
                scores, ids = keep_best(scores, np.broadcast_to(c_ids, scores.shape), k)
                if r["q_ids"] in best:
                    _, s, i = best[r["q_ids"]]
                    scores, ids = keep_best(np.hstack([s, scores]), np.hstack([i, ids]), k)
                best[r["q_ids"]] = [q_ids, scores, ids]
                if len(best) >= 64:
                    yield told()
        if best:
            yield told()

    shards = min(2048, max(1, -(-vectors.count() // (4 * tile))))
    shard = F.pmod(F.xxhash64("block"), F.lit(shards))
    wanted = blocks(queries, query_tile, scale).select("dim", F.col("ids").alias("q_ids"), F.col("cells").alias("q_cells"), F.col("wide").alias("q_wide"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(shards - 1).cast("long"))).alias("shard"))
    tiles = blocks(vectors, tile, scale).withColumn("shard", shard).join(wanted, ["dim", "shard"])
    lists = tiles.select("ids", "cells", "wide", "q_ids", "q_cells", "q_wide").mapInArrow(scored, "query_id long, vec_id long, score long")
    order = [F.col("score").desc(), F.col("vec_id")]
    first = Window.partitionBy("query_id", F.pmod(F.xxhash64("vec_id"), F.lit(8))).orderBy(*order)
    merged = lists.withColumn("rank", F.row_number().over(first)).where(F.col("rank") <= k).drop("rank")
    return merged.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(*order))).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


TOP5_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * CAST(x AS DOUBLE))) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id AS vec_id, CAST(list_inner_product(q.e, c.e) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INT) AS rank, vec_id, score FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
