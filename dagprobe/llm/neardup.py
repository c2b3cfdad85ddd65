"""Near-duplicate detection with SuperMinHash signatures, banding, verification on full sets and union-find grouping.

An element of a set throws into every slot of the signature in the order of its own random permutation: its j-th
throw is j plus a random fraction, so a slot's minimum comes from the earliest round that reaches it, and rounds stop
once no later throw can matter. Equal sets collapse first. Members of a band bucket are verified against the bucket's
first document; what stays apart in a bucket is compared in tiles of bounded size. Links are grouped by joins alone.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagprobe.llm.common import materialise, process_cache, small_or_none, text_of

#: Rows of a band and bands: a pair of similarity 0.8 shares no band once in 300,000 pairs.
ROWS, BANDS = 5, 32
#: Members of a residual bucket that meet in one task.
TILE = 256
#: Bits of the bitmap that finds the documents to verify; a full one passes every document, which costs time and no result.
MAP_BITS = 26
_U = np.uint64


class WordHashes(dict):
    """word -> 64-bit hash, remembered by the worker up to a bound."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        h = xxhash.xxh3_64_intdigest(word)
        if len(self) >= 400_000:
            self.clear()
        self[word] = h
        return h


def mix64(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (public constants)."""
    x = (x ^ (x >> _U(33))) * _U(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> _U(33))) * _U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> _U(33))


def shingles(text: str | None, size: int, hashes: dict) -> np.ndarray:
    """Sorted distinct hashes of the runs of `size` words (A-Z lower-cased); of the whole sequence if there are fewer."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, dtype=np.uint64)
    h = np.fromiter(map(hashes.__getitem__, words), dtype=np.uint64, count=len(words))
    n = max(1, len(h) - size + 1)
    out = np.full(n, min(len(h), size), dtype=np.uint64)
    for i in range(min(size, len(h))):
        out = mix64(out * _U(0x9E3779B97F4A7C15) + h[i : i + n])
    return np.unique(out)


def signatures(sets: list[np.ndarray], slots: int) -> np.ndarray:
    """SuperMinHash signatures, one row for each set; an empty set's row is all infinite.

    All sets of the list advance round by round together; a set leaves when every slot holds a throw of an earlier
    round. Permutations are kept only for elements that go on.
    """
    out = np.full((len(sets), slots), np.inf)
    owner = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    seed = np.concatenate(sets) if sets else np.empty(0, dtype=np.uint64)
    perm = None
    flat = out.reshape(-1)
    for j in range(slots):
        if not len(seed):
            break
        draw = mix64(seed + _U((j + 1) * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF))
        value = j + (draw >> _U(11)).astype(np.float64) / 9007199254740992.0
        k = j + ((draw & _U(0x7FF)) * _U(slots - j) >> _U(11)).astype(np.int64)
        if perm is None:
            place = k
        else:
            row = np.arange(len(seed))
            place = perm[row, k].astype(np.int64)
            perm[row, k] = perm[row, j]
            perm[row, j] = place
        np.minimum.at(flat, owner * slots + place, value)
        done = out.max(axis=1) < j + 1
        stay = ~done[owner]
        if not stay.all():
            seed, owner, k = seed[stay], owner[stay], k[stay]
            perm = None if perm is None else perm[stay]
        if j == 0 and len(seed):
            perm = np.broadcast_to(np.arange(slots, dtype=np.int16), (len(seed), slots)).copy()
            row = np.arange(len(seed))
            perm[row, k] = 0
            perm[row, 0] = k
    return out


def band_hashes(signature: np.ndarray, rows: int, bands: int) -> np.ndarray:
    """One 64-bit hash for each band."""
    bits = np.ascontiguousarray(signature[:, : rows * bands]).view(np.uint64).reshape(len(signature), bands, rows)
    h = np.broadcast_to(np.arange(bands, dtype=np.uint64), (len(signature), bands))
    for r in range(rows):
        h = mix64(h * _U(0x9E3779B97F4A7C15) + bits[:, :, r])
    return h


def signed(docs: DataFrame, size: int, rows: int, bands: int) -> DataFrame:
    """doc_id, look, n (distinct shingles), set_id (a digest of the whole set; null if empty), bands. `docs`: doc_id, look, text."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh3_128_digest as digest

        hashes = process_cache("word_hashes", WordHashes)

        def told(ids: list, look: list, sets: list[np.ndarray]) -> pa.RecordBatch:
            keys = band_hashes(signatures(sets, rows * bands), rows, bands).view(np.int64)
            digests = [digest(s.tobytes()) if len(s) else None for s in sets]
            offsets = np.arange(0, (len(sets) + 1) * bands, bands, dtype=np.int32)
            lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(keys.reshape(-1)))
            return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(look, pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array(digests, pa.binary()), lists], ["doc_id", "look", "n", "set_id", "bands"])

        for batch in batches:
            ids, look, sets, held = [], [], [], 0
            for doc_id, key, cell in zip(batch.column("doc_id").to_pylist(), batch.column("look").to_pylist(), batch.column("text"), strict=True):
                s = shingles(cell.as_py(), size, hashes)
                ids.append(doc_id)
                look.append(key)
                sets.append(s)
                held += len(s)
                if held >= 16_384 or len(ids) >= 1024:
                    yield told(ids, look, sets)
                    ids, look, sets, held = [], [], [], 0
            if ids:
                yield told(ids, look, sets)

    return docs.mapInArrow(sign, "doc_id long, look long, n long, set_id binary, bands array<long>")


def places(ids: np.ndarray) -> np.ndarray:
    """Places of ids in a bitmap of 2**MAP_BITS bits."""
    return (ids.astype(np.int64).view(np.uint64) * _U(0x9E3779B97F4A7C15)) >> _U(64 - MAP_BITS)


def bitmap_of(wanted: DataFrame) -> np.ndarray:
    """A bitmap of fixed size of the keys in `wanted` (look): at most 2**MAP_BITS / 64 rows reach the driver, however many keys there are."""

    def placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = np.unique(places(batch.column("look").to_numpy()))
            word, first = np.unique((at >> _U(6)).astype(np.int64), return_index=True)
            bits = np.bitwise_or.reduceat(_U(1) << (at & _U(63)), first) if len(at) else np.empty(0, np.uint64)
            yield pa.RecordBatch.from_arrays([pa.array(word), pa.array(bits.view(np.int64))], ["word", "bits"])

    words = wanted.mapInArrow(placed, "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits")).toArrow()
    out = np.zeros(1 << (MAP_BITS - 6), dtype=np.uint64)
    out[words.column("word").to_numpy()] = words.column("bits").to_numpy().view(np.uint64)
    return out


def sets_of(docs: DataFrame, size: int, wanted: DataFrame) -> DataFrame:
    """docs (doc_id, look, text), wanted (id, set_id, look) -> id and its sorted shingle hashes as bytes. Texts stay where they are
    read: a bitmap passes over (almost) all others, and only the sets meet the exact list of digests."""
    sent = docs.sparkSession.sparkContext.broadcast(bitmap_of(wanted))

    def listed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh3_128_digest as digest

        hashes = process_cache("word_hashes", WordHashes)
        bits = sent.value
        for batch in batches:
            at = places(batch.column("look").to_numpy(zero_copy_only=False))
            rows = np.flatnonzero((bits[(at >> _U(6)).astype(np.int64)] >> (at & _U(63))) & _U(1))
            texts = batch.column("text")
            sets = [shingles(texts[i].as_py(), size, hashes).tobytes() for i in rows.tolist()]
            yield pa.RecordBatch.from_arrays([pa.array([digest(x) for x in sets], pa.binary()), pa.array(sets, pa.binary())], ["w_set_id", "shingles"])

    read = docs.select("look", "text").mapInArrow(listed, "w_set_id binary, shingles binary")
    return read.join(wanted.select("id", "set_id"), F.col("w_set_id") == F.col("set_id")).select("id", "shingles").dropDuplicates(["id"])


def overlap(a: np.ndarray, b: np.ndarray) -> int:
    """Size of the intersection of two sorted sets."""
    if len(a) > len(b):
        a, b = b, a
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    return int((b[at] == a).sum()) if len(b) else 0


def linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    small, large = sorted((len(a), len(b)))
    if 100 * small < percent * large:
        return False
    both = overlap(a, b)
    return 100 * both >= percent * (len(a) + len(b) - both)


def verified(pairs: DataFrame, percent: int) -> DataFrame:
    """(a, b, a_set, b_set) -> the pairs (a, b) that are linked."""

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = [linked(np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64), percent) for x, y in zip(batch.column("a_set"), batch.column("b_set"), strict=True)]
            yield batch.select(["a", "b"]).filter(pa.array(good, pa.bool_()))

    return pairs.select("a", "b", "a_set", "b_set").mapInArrow(check, "a long, b long")


def grouped(links: DataFrame) -> DataFrame:
    """Links (a, b) -> (id, component): the smallest id that each can reach. Union-find by joins.

    By turns every id hooks onto the smallest component among its neighbours' and then jumps to the component of
    its component, until nothing changes; each turn is written out, and only a count of changes comes to the driver.
    """
    both = materialise(links.select(F.col("a").alias("id"), F.col("b").alias("other")).union(links.select("b", "a")).distinct(), "links")
    label = materialise(both.groupBy("id").agg(F.least(F.col("id"), F.min("other")).alias("component")), "label")
    while True:
        # What an id's neighbours belong to, handed to its component's root as well as to itself.
        near = both.join(label.select(F.col("id").alias("l_id"), F.col("component").alias("l_component")), F.col("other") == F.col("l_id")).groupBy("id").agg(F.min("l_component").alias("near"))
        seen = label.join(near, "id").select("id", "component", F.least("component", "near").alias("low"))
        roots = seen.groupBy(F.col("component").alias("root")).agg(F.min("low").alias("low"))
        hooked = materialise(seen.join(roots.withColumnRenamed("low", "root_low"), F.col("component") == F.col("root")).select("id", F.least("low", "root_low").alias("component"), F.col("component").alias("was")), "hooked")
        jump = hooked.select(F.col("id").alias("j_id"), F.col("component").alias("j_component"))
        label = materialise(hooked.join(jump, F.col("component") == F.col("j_id"), "left").select("id", F.least("component", "j_component").alias("component"), "was"), "label")
        if not label.where("component <> was").limit(1).count():
            return label.select("id", "component")
        label = label.select("id", "component")


def tiles_of(members: DataFrame, percent: int) -> DataFrame:
    """(bucket, id, n, component, parts, shingles) -> links between members of different components, in tiles of two parts."""

    def meet(key, frame: pd.DataFrame) -> pd.DataFrame:
        i, j = key[1], key[2]
        frame = frame.sort_values("n", kind="stable").reset_index(drop=True)
        sets = [np.frombuffer(x, np.uint64) for x in frame["shingles"]]
        ids, part, n = frame["id"].to_numpy(), frame["part"].to_numpy(), frame["n"].to_numpy()
        root = {c: c for c in frame["component"].tolist()}

        def find(c: int) -> int:
            while root[c] != c:
                root[c] = root[root[c]]
                c = root[c]
            return c

        own = frame["component"].tolist()
        out = []
        for x in range(len(frame)):
            for y in range(x + 1, len(frame)):
                if percent * n[y] > 100 * n[x]:  # sizes ascend: no later one is near enough
                    break
                if (i != j and part[x] == part[y]) or find(own[x]) == find(own[y]):
                    continue
                if linked(sets[x], sets[y], percent):
                    out.append((ids[x], ids[y]))
                    root[find(own[x])] = find(own[y])
        return pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    part = F.pmod(F.xxhash64("id"), F.col("parts"))
    each = members.withColumn("part", part)
    # Part p meets every part once: as the first of (p, q) for q >= p and as the second of (q, p) for q < p.
    low = each.withColumn("q", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
    keyed = low.withColumn("i", F.least("part", "q")).withColumn("j", F.greatest("part", "q"))
    return keyed.select("bucket", "i", "j", "id", "n", "component", "part", "shingles").groupBy("bucket", "i", "j").applyInPandas(meet, "a long, b long")


def named(sets: DataFrame) -> DataFrame:
    """sets (set_id, rep, ...) -> the same with id, the number that stands for the set: its smallest doc_id; where another
    set holds that doc_id too (or none is known), a hash of the set, for all of the sets but the first."""
    shared = materialise(sets.where("rep is not null").groupBy(F.col("rep").alias("s_rep")).agg(F.count("*").alias("sharers"), F.min("set_id").alias("first_set")).where("sharers > 1").drop("sharers"), "shared-ids")
    near = small_or_none(shared, 100_000)
    each = sets.join(shared if near is None else near, F.col("rep") == F.col("s_rep"), "left")
    other = F.col("rep").isNull() | (F.col("first_set").isNotNull() & (F.col("set_id") != F.col("first_set")))
    return each.withColumn("id", F.when(other, F.xxhash64("set_id")).otherwise(F.col("rep"))).drop("s_rep", "first_set")


def in_buckets(rows_of_bands: DataFrame, buckets: DataFrame, total: int) -> DataFrame:
    """The members (id, n, bucket) of the listed buckets. Those with more than a 2000th of all members, at most 2000 buckets,
    are sent to the members; only the others' are dealt by bucket, so that no task gets a large one."""
    hot = F.broadcast(buckets.where(F.col("m") > total / 2000))
    cold = buckets.where(F.col("m") <= total / 2000)
    at = F.col("bucket") == F.col("k_bucket")
    columns = ["bucket", "id", "n", "m", "pivot", "pivot_n", "parts"]
    return rows_of_bands.join(hot, at).select(*columns).unionByName(rows_of_bands.join(hot.select("k_bucket"), at, "left_anti").join(cold, at).select(*columns))


def with_sets(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Pairs (a, b, salt) with a_set and b_set. The second ends, pivots, are met by many: each pair goes to one of as many
    copies of its pivot's set as the pivot has thousands of pairs."""
    of_pivot = materialise(pairs.groupBy(F.col("b").alias("pivot")).agg((F.ceil(F.count("*") / 1000)).cast("int").alias("copies")).where("copies > 1"), "hot-pivots")
    near = small_or_none(of_pivot, 100_000)
    hot = of_pivot if near is None else near
    salted = pairs.join(hot, F.col("b") == F.col("pivot"), "left").withColumn("salt", F.pmod(F.xxhash64("a"), F.coalesce("copies", F.lit(1)))).drop("pivot", "copies")
    a_sets = sets.select(F.col("id").alias("a"), F.col("shingles").alias("a_set"))
    b_sets = sets.join(hot, F.col("id") == F.col("pivot"), "left").select(F.col("id").alias("b"), F.col("shingles").alias("b_set"), F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce("copies", F.lit(1)).cast("long") - 1)).alias("salt"))
    return salted.join(a_sets, "a").join(b_sets, ["b", "salt"])


def near_duplicates(docs: DataFrame, size: int = 5, percent: int = 80, rows: int = ROWS, bands: int = BANDS, tile: int = TILE) -> DataFrame:
    """docs(doc_id, text, ...) -> doc_id, n_shingles, component_id, kept: documents linked by Jaccard similarity of word shingles.

    Links are confirmed on full sets; every pair that shares a band is settled: verified, ruled out by its sizes, or in
    one component already. Sets are told apart by a digest of the whole set and not by doc_id, so rows that share an id
    but not a text, and rows without an id, are each compared. A text with fewer words than `size` is one shingle; a
    null or empty one has none and is its own component. One row for each input row; repeated rows share a component,
    and rows of one doc_id and text are kept alike. A null doc_id is nobody's smallest id. Empty tables give no rows;
    further columns are not read.
    """
    key = F.coalesce(F.col("doc_id").cast("long"), F.xxhash64("text"))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), key.alias("look"), text_of().alias("text"))
    marks = materialise(signed(texts, size, rows, bands), "signatures")
    # Equal sets: one representative, the smallest id.
    equal = marks.where("set_id is not null").groupBy("set_id").agg(F.min("doc_id").alias("rep"), F.min_by("look", F.struct(F.col("doc_id").isNull().alias("none"), F.col("look"))).alias("look"), F.first("n").alias("n"), F.first("bands").alias("bands"))
    reps = materialise(named(materialise(equal, "equal-sets")), "representatives")
    total = reps.count() * bands
    rows_of_bands = reps.select("id", "n", F.explode("bands").alias("bucket"))
    mark = F.xxhash64("id")
    buckets = rows_of_bands.groupBy("bucket").agg(F.count("*").alias("m"), F.min("id").alias("pivot"), F.min_by("n", "id").alias("pivot_n"), F.bit_xor(mark).alias("x"), F.sum(F.shiftright(mark, 8)).alias("s"), F.min("n").alias("least_n"), F.max("n").alias("most_n")).where("m > 1")
    # Buckets with the same members (by two independent sums of hashes) count once.
    buckets = buckets.groupBy("m", "pivot", "pivot_n", "x", "s", "least_n", "most_n").agg(F.min("bucket").alias("k_bucket")).drop("x", "s", "least_n", "most_n")
    kept_buckets = materialise(buckets.withColumn("parts", F.ceil(F.col("m") / tile)), "buckets")
    members = materialise(in_buckets(rows_of_bands, kept_buckets, total), "members")
    wanted = materialise(members.select(F.col("id").alias("w_id")).distinct().join(reps.select("id", "set_id", "look"), F.col("w_id") == F.col("id")).drop("w_id"), "wanted")
    sets = materialise(sets_of(texts, size, wanted), "sets")
    pairs = members.where("id <> pivot").where(100 * F.least("n", "pivot_n") >= percent * F.greatest("n", "pivot_n")).select(F.col("id").alias("a"), F.col("pivot").alias("b")).distinct()
    pairs = materialise(pairs, "pairs")
    links = materialise(verified(with_sets(pairs, sets), percent), "links")
    groups = grouped(links)
    # Buckets of three and more whose members, but for the pivot, are not all in one component yet.
    label = groups.select(F.col("id").alias("g_id"), F.col("component").alias("g_component"))
    placed = members.where("m > 2 and id <> pivot").join(label, F.col("id") == F.col("g_id"), "left").select("bucket", "id", "n", F.coalesce("g_component", "id").alias("component"), "parts", "m")
    apart = materialise(placed.groupBy("bucket").agg(F.min("component").alias("low"), F.max("component").alias("high"), F.first("m").alias("m")).where("low < high").select("bucket", "m"), "apart")
    hot = F.col("m") > total / 2000  # as in in_buckets: at most 2000 of them, and no task gets a large one
    rest = placed.where(hot).join(F.broadcast(apart.where(hot).select("bucket")), "bucket", "left_semi").unionByName(placed.where(~hot).join(apart.where(~hot).select("bucket"), "bucket", "left_semi")).drop("m")
    more = materialise(tiles_of(rest.join(sets.withColumnRenamed("id", "s_id"), F.col("id") == F.col("s_id")), percent), "more-links")
    if more.limit(1).count():
        groups = grouped(links.union(more))
    # A component is named by the smallest doc_id of its sets, which a hash that stands for a set is not.
    label = materialise(groups, "components")
    of_set = reps.select("id", "rep").join(label.select(F.col("id").alias("g_id"), "component"), F.col("id") == F.col("g_id"))
    smallest = of_set.groupBy(F.col("component").alias("c")).agg(F.min("rep").alias("smallest"))
    named_groups = label.join(smallest, F.col("component") == F.col("c")).select(F.col("id").alias("g_id"), "smallest")
    component = reps.select(F.col("set_id").alias("r_set_id"), "rep", "id").join(named_groups, F.col("id") == F.col("g_id"), "left").select("r_set_id", F.coalesce("smallest", "rep").alias("component"))
    out = marks.select("doc_id", "n", "set_id").join(component, F.col("set_id") == F.col("r_set_id"), "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component", "doc_id").alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.col("component_id").isNull()))
