"""Packing of documents into fixed-length sequences as a cutting-stock problem.

Each document is cut at multiples of the capacity; what is left over is its tail. A histogram of piece lengths
(a bounded table: one row per length class) goes to the driver, where a linear program over patterns of classes
is solved by column generation: a knapsack dynamic program prices new patterns against the duals. Patterns are
rounded down, the few pieces of the remaining demand are placed by best fit. On the cluster every piece gets its
rank within its class, and the rank says which copy of which pattern it belongs to.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dagprobe.llm.common import materialise, process_cache

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


class Ids:
    """Token ids of the byte-level vocabulary: the rank file through tiktoken, the library's own file where that fails."""

    def __init__(self, ranks_path: str, json_path: str, pattern: str):
        import base64

        import tiktoken

        with open(ranks_path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.fast = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={"<|endoftext|>": len(ranks)})
        self.json_path, self.slow = json_path, None

    def __call__(self, text: str) -> np.ndarray:
        try:
            return self.fast.encode_to_numpy(text, allowed_special="all")
        except BaseException as e:  # noqa: BLE001  its pattern engine gives up on some very long texts with a panic, which isn't an Exception
            if isinstance(e, (KeyboardInterrupt, SystemExit, MemoryError)):
                raise
            if self.slow is None:
                from tokenizers import Tokenizer

                self.slow = Tokenizer.from_file(self.json_path)
            return np.array(self.slow.encode(text, add_special_tokens=False).ids, dtype=np.uint32)


def cut(docs: DataFrame, capacity: int = 2048, end_id: int = 1, ranks_path: str | None = None, json_path: str | None = None) -> DataFrame:
    """Token pieces of at most `capacity` ids: full ones from the start of a document, then its tail."""

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from dagprobe import _tokenizer_assets as public

        at = ranks_path or public.path("byte_bpe_50k.tiktoken"), json_path or public.path("byte_bpe_50k.json")
        encode = process_cache(f"ids:{at}", lambda: Ids(*at, public.PATTERN))
        for batch in batches:
            doc_ids, starts, lengths, crcs, totals = [], [], [], [], []
            for doc_id, cell in zip(batch.column("doc_id").to_pylist(), batch.column("text"), strict=True):
                ids = np.append(encode(cell.as_py() or ""), np.uint32(end_id)).astype("<u4")
                for start in range(0, len(ids), capacity):
                    part = ids[start : start + capacity]
                    doc_ids.append(doc_id)
                    starts.append(start)
                    lengths.append(len(part))
                    crcs.append(zlib.crc32(part.tobytes()))
                    totals.append(len(ids))
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (doc_ids, starts, lengths, crcs, totals)], ["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(pieces, PIECES)


def best_pattern(weights: np.ndarray, prices: np.ndarray, room: int) -> tuple[float, np.ndarray]:
    """Unbounded knapsack: the multiset of classes within `room` of the highest total price."""
    best = np.zeros(room + 1)
    came = [0] * (room + 1)  # the amount of room that was filled before the last class went in
    reverse = np.full(room + 1, -1.0)
    reverse[room - weights] = prices
    for c in range(1, room + 1):
        value = best[:c] + reverse[room - c : room]
        k = int(value.argmax())
        if value[k] > best[c - 1] + 1e-12:
            best[c], came[c] = value[k], k
        else:
            best[c], came[c] = best[c - 1], c
    place = {w: i for i, w in enumerate(weights.tolist())}
    counts, c = np.zeros(len(weights)), room
    while c > 0:
        if came[c] == c:
            c -= 1
        else:
            counts[place[c - came[c]]] += 1
            c = came[c]
    return float(best[room]), counts


def filled_patterns(weights: np.ndarray, demand: np.ndarray, room: int) -> list[np.ndarray]:
    """Patterns of filling from the largest class down, each repeated while the demand lasts: where the program starts from."""
    left, out = demand.copy(), []
    while left.any():
        pattern, rest = np.zeros(len(weights)), room
        for i in np.flatnonzero(left)[::-1].tolist():
            pattern[i] = min(left[i], rest // int(weights[i]))
            rest -= int(pattern[i]) * int(weights[i])
        held = np.flatnonzero(pattern)
        left[held] -= pattern[held] * max(1.0, float((left[held] // pattern[held]).min()))
        out.append(pattern)
    return out


def solve_patterns(weights: np.ndarray, demand: np.ndarray, room: int, gap: float = 1e-3, rounds: int = 4000) -> list[tuple[np.ndarray, float]]:
    """Fractional numbers of patterns that cover the demand with about as few sequences as the linear program allows.

    Revised simplex on the covering rows, starting from one-class patterns. Known patterns whose price is over 1 enter
    first; when there is none the knapsack looks for a new one, and while it finds one over 1 + `gap` that enters, so
    the value is within that share of the optimum (or as far as `rounds` pivots come; any stage is feasible).
    """
    n = len(weights)
    fits = room // weights
    columns = [np.eye(n)[i] * fits[i] for i in range(n)]
    inverse = np.diag(1.0 / fits)
    x = demand / fits
    cost = np.ones(n)
    known = np.array(filled_patterns(weights, demand, room))
    for _ in range(rounds):
        prices = cost @ inverse
        values = known @ prices
        entering, price = known[int(values.argmax())], 1.0
        if values.max() <= 1 + 1e-6:
            value, entering = best_pattern(weights, prices, room)
            known = np.vstack([known, entering])
            if value <= 1 + gap:
                worst = int(prices.argmin())
                if prices[worst] >= -gap:
                    break
                entering, price = -np.eye(n)[worst], 0.0  # covering one more than asked costs nothing
        direction = inverse @ entering
        up = direction > 1e-9
        if not up.any():
            break
        ratio = np.full(n, np.inf)
        ratio[up] = np.maximum(x[up], 0) / direction[up]
        out = int(ratio.argmin())
        step = ratio[out]
        x -= step * direction
        x[out] = step
        inverse[out] /= direction[out]
        direction[out] = 0
        inverse -= np.outer(direction, inverse[out])
        columns[out], cost[out] = entering, price
    return [(c, float(v)) for c, v, k in zip(columns, x, cost, strict=True) if k and v > 1e-9]


def plan(histogram: dict[int, int], room: int, gap: float = 1e-3) -> list[tuple[int, int, int, int, int]]:
    """Histogram of classes -> rows (class, first rank, end rank, pieces of the class in each sequence, first sequence)."""
    if not histogram:
        return []
    weights = np.array(sorted(histogram))
    demand = np.array([histogram[w] for w in weights.tolist()], dtype=float)
    used = np.zeros(len(weights), dtype=np.int64)
    rows, sequence = [], 0

    def take(pattern: np.ndarray, times: int) -> None:
        nonlocal sequence
        for i in np.flatnonzero(pattern):
            per, have = int(pattern[i]), int(demand[i] - used[i])
            if have > 0:
                end = int(used[i]) + min(have, per * times)
                rows.append((int(weights[i]), int(used[i]), end, per, sequence))
                used[i] = end
        sequence += times

    for pattern, times in solve_patterns(weights, demand, room, gap):
        whole = int(times + 1e-9)
        if whole:
            take(pattern, whole)
    rest = [i for i in range(len(weights))[::-1] for _ in range(int(demand[i] - used[i]))]  # bounded: under one sequence for each pattern
    open_room: list[list] = []
    for i in rest:
        w = int(weights[i])
        fitting = [b for b in open_room if b[0] >= w]
        if fitting:
            b = min(fitting, key=lambda b: b[0])
        else:
            b = [room, np.zeros(len(weights), dtype=np.int64)]
            open_room.append(b)
        b[0] -= w
        b[1][i] += 1
    for _, pattern in open_room:
        take(pattern, 1)
    return rows


def ranked(pieces: DataFrame, salts: int) -> DataFrame:
    """Adds rank (from 0) within the class without gathering a class in one task: numbers within a salt plus the count of the salts before."""
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("doc_id", "start"), F.lit(salts)))
    before = Window.partitionBy("class").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    base = salted.groupBy("class", "salt").agg(F.count("*").alias("n")).withColumn("base", F.coalesce(F.sum("n").over(before), F.lit(0))).select(F.col("class").alias("b_class"), F.col("salt").alias("b_salt"), "base")
    within = Window.partitionBy("class", "salt").orderBy("doc_id", "start")
    return salted.withColumn("n", F.row_number().over(within) - 1).join(base, (F.col("class") == F.col("b_class")) & (F.col("salt") == F.col("b_salt"))).withColumn("rank", F.col("n") + F.col("base")).drop("b_class", "b_salt", "base", "n", "salt")


def pack(docs: DataFrame, capacity: int = 2048, width: int = 4, ranks_path: str | None = None, json_path: str | None = None) -> DataFrame:
    """docs(doc_id, text, ...) -> one row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    Pieces are at most `capacity` ids. `width` is the width of a length class; a sequence may stay short by less
    than `width` ids for each of its pieces. A null or empty text is its end id alone. Repeated rows are packed as
    often as they come. An empty table gives no rows; further columns are not read.
    """
    spark = docs.sparkSession
    room = capacity // width
    pieces = materialise(cut(docs, capacity, ranks_path=ranks_path, json_path=json_path), "pieces").withColumn("class", F.ceil(F.col("length") / width).cast("int"))
    histogram = {r["class"]: r["n"] for r in pieces.groupBy("class").agg(F.count("*").alias("n")).collect()}  # at most capacity / width rows
    rows = plan(histogram, room)
    slots = spark.createDataFrame(rows or [(0, 0, 0, 1, 0)], "s_class int, first long, end long, per long, first_sequence long")
    put = ranked(pieces, max(64, sum(histogram.values()) // 100_000)).join(F.broadcast(slots), (F.col("class") == F.col("s_class")) & (F.col("rank") >= F.col("first")) & (F.col("rank") < F.col("end")))
    at = F.col("rank") - F.col("first")
    before = Window.partitionBy("sequence_id").orderBy(F.col("class").desc(), "slot").rowsBetween(Window.unboundedPreceding, -1)
    return (
        put.withColumns({"sequence_id": F.col("first_sequence") + (at / F.col("per")).cast("long"), "slot": at % F.col("per")})
        .withColumn("offset", F.coalesce(F.sum("length").over(before), F.lit(0)))
        .select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")
    )
