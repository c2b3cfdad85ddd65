"""Mixing sources to target weights by pivotal dependent rounding, in DataFrame operations only.

A document is to be taken target / size-of-its-source times. The whole part is certain; the fractional part, in
words, is its mass. Two documents of a source meet: mass moves between them at random, one way or the other with
the odds that keep both expectations, until one holds none or all of its words. The other meets the next. Groups
do this apart, and what they leave over is combined up a reduction tree, so that a source is off its target by what
one last document is rounded by. That residual is then settled with small documents, the largest that fit first.
Where documents are too few for that, some that were taken once more go and others come.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dagprobe.llm.common import WORD, materialise, row_key, small_or_none, text_of, uniform

FAN = 32
DONE = "array<struct<doc_id:bigint,size:bigint,extra:int,source_size:bigint,target:double,row:bigint>>"


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most: float = 3.0) -> DataFrame:
    """(source, size) -> source, source_size, target. One row for each source, null counted as the last one.

    Targets share the total by weight; those over `most` times their source's size stop there and the excess goes to
    the others by weight. With the sources in order of capacity per weight, the level at which that ends is where
    the share of what is left first fits.
    """
    whole = Window.partitionBy()
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    by_room = Window.orderBy("room_per_weight", "no")
    total = sizes.groupBy("source").agg(F.sum("size").alias("source_size")).withColumn("no", F.row_number().over(by_name) - 1)
    weighed = total.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("no") % len(weights) + 1).cast("int")))
    room = weighed.withColumn("room", F.col("source_size") * F.lit(float(most))).withColumn("room_per_weight", F.col("room") / F.col("weight"))
    level = room.withColumn("level", (F.sum("source_size").over(whole) - F.coalesce(F.sum("room").over(by_room.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))) / F.sum("weight").over(by_room.rowsBetween(0, Window.unboundedFollowing)))
    found = F.min(F.when(F.col("level") <= F.col("room_per_weight"), F.struct("room_per_weight", "no", "level"))).over(whole)["level"]
    return level.withColumn("found", found).select("source", "source_size", F.least(F.col("room"), F.coalesce(F.col("found") * F.col("weight"), F.col("room"))).alias("target"))


def duel(seed: int):
    """One step of the sequential method: the held document (state) meets the next one."""

    def step(state: Column, y: Column) -> Column:
        a, x, b, m = state["size"].cast("double"), state["mass"], y["size"].cast("double"), y["mass"]
        gain, loss = F.least(a - x, m), F.least(x, b - m)
        up = uniform(F.lit(seed), state["doc_id"], y["doc_id"]) * (gain + loss) < loss
        held_out = F.when(up, a - x <= m).otherwise(x <= b - m)  # the held one is decided, the new one goes on
        decided = F.struct(
            F.when(held_out, state["doc_id"]).otherwise(y["doc_id"]).alias("doc_id"),
            F.when(held_out, state["size"]).otherwise(y["size"]).alias("size"),
            F.when(held_out == up, 1).otherwise(0).alias("extra"),
            F.when(held_out, state["source_size"]).otherwise(y["source_size"]).alias("source_size"),
            F.when(held_out, state["target"]).otherwise(y["target"]).alias("target"),
            F.when(held_out, state["row"]).otherwise(y["row"]).alias("row"),
        )
        mass = F.when(held_out, F.when(up, m - (a - x)).otherwise(m + x)).otherwise(F.when(up, x + m).otherwise(x - (b - m)))
        none = state["size"].isNull()
        keep = none | held_out
        return F.struct(
            F.when(keep, y["doc_id"]).otherwise(state["doc_id"]).alias("doc_id"),
            F.when(keep, y["size"]).otherwise(state["size"]).alias("size"),
            F.when(none, m).otherwise(mass).alias("mass"),
            F.when(keep, y["source_size"]).otherwise(state["source_size"]).alias("source_size"),
            F.when(keep, y["target"]).otherwise(state["target"]).alias("target"),
            F.when(keep, y["row"]).otherwise(state["row"]).alias("row"),
            F.when(none, state["done"]).otherwise(F.concat(state["done"], F.array(decided))).cast(DONE).alias("done"),
        )

    return step


def mix(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most: float = 3.0, seed: int = 17) -> DataFrame:
    """docs(doc_id, text, source, ...) -> doc_id, size, source_size, target, taken (words, repeats counted).

    One row for each input row, repeated ones included. A null text has size 0 and nothing of it is taken; null is
    a source of its own, the last. A source without words has target 0. Empty tables give no rows; further columns
    are not read. Draws depend on the seed and the ids alone, so reruns agree.
    """
    return keyed_mix(docs, weights, most, seed).drop("row")


def keyed_mix(docs: DataFrame, weights: tuple[int, ...], most: float, seed: int) -> DataFrame:
    """The rows of mix, each with the key of its row. The key has no part in the draws."""
    sizes = materialise(docs.select(F.col("doc_id").cast("long"), row_key().alias("row"), "source", F.regexp_count(text_of(), F.lit(WORD)).cast("long").alias("size")), "sizes")
    goals = materialise(source_targets(sizes, weights, most), "targets")
    near = small_or_none(goals, 50_000)
    goals = (goals if near is None else near).withColumnRenamed("source", "of_source")
    each = sizes.join(goals, F.col("source").eqNullSafe(F.col("of_source"))).drop("of_source")
    times = F.when(F.col("source_size") > 0, F.least(F.lit(float(most)), F.col("target") / F.col("source_size"))).otherwise(0.0)
    each = each.withColumn("times", times).withColumn("sure", F.floor("times").cast("long")).withColumn("mass", (F.col("times") - F.col("sure")) * F.col("size"))
    settled = each.where("not mass > 0").select("doc_id", "size", "source_size", "target", (F.col("sure") * F.col("size")).alias("taken"), "row", F.lit(None).cast("int").alias("extra"), "source")
    # Leaves of the tree: documents of like size, about FAN in each, numbered from the largest down within the source.
    # Large documents meet first, so what is left over in the end is most likely a small one.
    unsettled = each.where("mass > 0").withColumn("band", -F.floor(F.log2("size") * 4))
    by_band = Window.partitionBy("source").orderBy("band").rowsBetween(Window.unboundedPreceding, -1)
    bands = materialise(unsettled.groupBy("source", "band").agg(F.ceil(F.count("*") / FAN).alias("leaves")).withColumn("offset", F.coalesce(F.sum("leaves").over(by_band), F.lit(0))), "bands")
    leaves = bands.groupBy("source").agg(F.sum("leaves").alias("n")).agg(F.max("n")).first()[0] or 1
    near = small_or_none(bands, 100_000)
    bands = (bands if near is None else near).withColumnsRenamed({"source": "b_source", "band": "b_band"})
    state = unsettled.join(bands, F.col("source").eqNullSafe(F.col("b_source")) & (F.col("band") == F.col("b_band")))
    state = state.select("source", (F.col("offset") + F.pmod(F.xxhash64("doc_id"), F.col("leaves"))).alias("group"), "size", "doc_id", "mass", "source_size", "target", "row")
    start = F.from_json(F.lit('{"done":[]}'), f"doc_id bigint, size bigint, mass double, source_size bigint, target double, row bigint, done {DONE}")
    sure = F.floor(F.least(F.lit(float(most)), F.col("target") / F.col("source_size"))).cast("long")
    taken = lambda extra: ((sure + extra) * F.col("size")).alias("taken")
    out = [settled]
    while True:
        met = state.groupBy("source", "group").agg(F.array_sort(F.collect_list(F.struct((-F.col("size")).alias("largest_first"), "doc_id", "size", "mass", "source_size", "target", "row"))).alias("items"))
        met = materialise(met.select("source", "group", F.aggregate("items", start, duel(seed)).alias("s")), "rounds")
        out.append(met.select("source", F.inline("s.done")).select("doc_id", "size", "source_size", "target", taken(F.col("extra")), "row", "extra", "source"))
        state = met.select("source", F.floor(F.col("group") / FAN).alias("group"), "s.size", "s.doc_id", "s.mass", "s.source_size", "s.target", "s.row")
        if leaves <= 1:
            break
        leaves = -(-leaves // FAN)
    last = state.withColumn("extra", F.when(F.col("mass") * 2 >= F.col("size"), 1).otherwise(0)).select("doc_id", "size", "source_size", "target", taken(F.col("extra")), "row", "extra", "source")
    out.append(last)
    result = out[0]
    for x in out[1:]:
        result = result.unionByName(x)
    return settled_by_exchange(settled_residuals(result, seed), seed)


def settled_residuals(result: DataFrame, seed: int) -> DataFrame:
    """The rounded rows (doc_id, size, source_size, target, taken, row, extra, source), where extra tells whether a rounded document
    was taken once more (1) or not (0), with both settled: some small ones are turned round, so that each source is off its target by less
    than the smallest of them has words, as far as its documents allow.

    Candidates are rounded documents no larger than the residual, by hash and of each class of sizes about as many as
    could be needed: a residual is at most the size of one document, so they are few, whatever the size of the source.
    """
    goals = materialise(result.groupBy("source").agg(F.first("target").alias("target"), F.sum("taken").alias("taken")).select(F.col("source").alias("g_source"), (F.col("target") - F.col("taken")).alias("residual")), "residuals")
    near = small_or_none(goals.where("abs(residual) >= 1"), 50_000)
    off = goals.where("abs(residual) >= 1") if near is None else near
    wrong = F.when(F.col("residual") > 0, 0).otherwise(1)
    fits = result.where("extra is not null and size > 0").select("source", "row", "size", "extra").join(off, F.col("source").eqNullSafe(F.col("g_source")) & (F.col("extra") == wrong) & (F.col("size") <= F.abs("residual")))
    fits = materialise(fits.select("source", "row", "size", "extra", F.abs("residual").alias("room"), F.floor(F.log2("size") * 4).alias("band")), "fits")
    counts = fits.groupBy(F.col("source").alias("c_source"), F.col("band").alias("c_band")).agg(F.count("*").alias("n"), F.min("size").alias("least"))
    wanted = F.least(F.lit(1.0), (2 * F.ceil(F.col("room") / F.col("least")) + 8) / F.col("n"))
    near = small_or_none(counts := materialise(counts, "classes"), 200_000)
    few = fits.join(counts if near is None else near, F.col("source").eqNullSafe(F.col("c_source")) & (F.col("band") == F.col("c_band"))).where(uniform(F.lit(seed + 1), F.col("row")) < wanted)
    # Equal rows share a key and are turned round together.
    each = few.groupBy("source", "row", "extra", "size").agg(F.count("*").alias("copies"), F.first("room").alias("room"))
    lists = each.groupBy("source").agg(F.first("room").alias("room"), F.array_sort(F.collect_list(F.struct((-F.col("size") * F.col("copies")).alias("less"), "row"))).alias("items"))
    start = F.struct(F.col("room").alias("room"), F.array().cast("array<bigint>").alias("rows"))

    def step(state: Column, x: Column) -> Column:
        size = -x["less"].cast("double")
        take = size <= state["room"]
        return F.struct(F.when(take, state["room"] - size).otherwise(state["room"]).alias("room"), F.when(take, F.concat(state["rows"], F.array(x["row"]))).otherwise(state["rows"]).alias("rows"))

    turned = materialise(lists.select("source", F.explode(F.aggregate("items", start, step)["rows"]).alias("t_row")).select("t_row").distinct(), "turned")
    near = small_or_none(turned, 1_000_000)
    both = result.join(turned if near is None else near, (F.col("row") == F.col("t_row")) & F.col("extra").isNotNull(), "left")
    both = both.join(F.broadcast(off.select(F.col("g_source").alias("o_source"), F.signum("residual").alias("sign"))) if near is not None else off.select(F.col("g_source").alias("o_source"), F.signum("residual").alias("sign")), F.col("source").eqNullSafe(F.col("o_source")), "left")
    change = F.when(F.col("t_row").isNotNull() & (F.col("extra") == F.when(F.col("sign") > 0, 0).otherwise(1)), (F.col("sign") * F.col("size")).cast("long")).otherwise(F.lit(0).cast("long"))
    both = both.withColumn("change", change)
    return both.select("doc_id", "size", "source_size", "target", (F.col("taken") + F.col("change")).alias("taken"), "row", F.when(F.col("change") != 0, 1 - F.col("extra")).otherwise(F.col("extra")).alias("extra"), "source")


#: Documents of one source of which any may be turned round together, and what part of its target a source may be off without it.
EXCHANGED, NEAR = 12, 0.01


def settled_by_exchange(result: DataFrame, seed: int) -> DataFrame:
    """The same rows without extra and source. Where a source is still off by more than NEAR of its target, as one of few documents
    can be, some go and others come: of about EXCHANGED rounded documents by hash, those turned round whose sizes, added
    and taken off, come next to the residual, the fewest first."""
    result = materialise(result, "settled")
    goals = result.groupBy(F.col("source").alias("g_source")).agg((F.first("target") - F.sum("taken")).alias("residual"), F.first("target").alias("goal"), F.count(F.when(F.col("extra").isNotNull() & (F.col("size") > 0), 1)).alias("n"))
    goals = materialise(goals.where((F.abs("residual") >= 1) & (F.abs("residual") > NEAR * F.col("goal"))).select("g_source", "residual", "n"), "far")
    off = goals if (near := small_or_none(goals, 50_000)) is None else near
    some = result.where("extra is not null and size > 0").select("source", "row", "size", "extra").join(off, F.col("source").eqNullSafe(F.col("g_source")))
    some = some.where(uniform(F.lit(seed + 2), F.col("row")) * F.col("n") < EXCHANGED)
    # Equal rows share a key and are turned round together.
    each = some.groupBy("source", "row", "extra", "size").agg(F.count("*").alias("copies"), F.first("residual").alias("residual"))
    item = F.struct(uniform(F.lit(seed + 3), F.col("row"), F.col("extra")).alias("draw"), "row", "extra", (F.when(F.col("extra") == 0, 1).otherwise(-1) * F.col("size") * F.col("copies")).alias("gain"))
    lists = each.groupBy("source").agg(F.first("residual").alias("residual"), F.slice(F.array_sort(F.collect_list(item)), 1, EXCHANGED).alias("items"))
    start = F.array(F.struct(F.lit(0).cast("long").alias("gain"), F.lit(0).alias("turned"), F.array().cast("array<struct<row:bigint,extra:int>>").alias("rows")))

    def step(sums: Column, x: Column) -> Column:
        more = F.transform(sums, lambda y: F.struct((y["gain"] + x["gain"]).alias("gain"), (y["turned"] + 1).alias("turned"), F.concat(y["rows"], F.array(F.struct(x["row"].alias("row"), x["extra"].alias("extra")))).alias("rows")))
        return F.concat(sums, more)

    ways = lists.select("source", F.array_min(F.transform(F.aggregate("items", start, step), lambda y: F.struct(F.abs(F.col("residual") - y["gain"]).alias("left"), y["turned"].alias("turned"), y["rows"].alias("rows"))))["rows"].alias("rows"))
    turned = materialise(ways.select(F.col("source").alias("t_source"), F.explode("rows").alias("t")).select("t_source", F.col("t.row").alias("t_row"), F.col("t.extra").alias("t_extra")), "exchanged")
    few = small_or_none(turned, 1_000_000)
    both = result.join(turned if few is None else few, F.col("source").eqNullSafe(F.col("t_source")) & (F.col("row") == F.col("t_row")) & (F.col("extra") == F.col("t_extra")), "left")
    change = F.when(F.col("t_row").isNull(), 0).when(F.col("extra") == 0, F.col("size")).otherwise(-F.col("size"))
    return both.select("doc_id", "size", "source_size", "target", (F.col("taken") + change).alias("taken"), "row")


def mixed_rows(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most: float = 3.0, seed: int = 17) -> DataFrame:
    """The mix itself: each document as often as it is taken, with the columns it came with, whatever their names."""
    copies = keyed_mix(docs, weights, most, seed).where("taken > 0").select(F.col("row").alias("mix_row"), (F.col("taken") / F.col("size")).cast("int").alias("mix_copies")).groupBy("mix_row").agg(F.max("mix_copies").alias("mix_copies"))
    rows = docs.select(row_key().alias("d_row"), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("d"))
    return rows.join(copies, F.col("d_row") == F.col("mix_row")).withColumn("mix_copy", F.explode(F.sequence(F.lit(1), F.col("mix_copies")))).select(*[F.col("d")[c].alias(c) for c in docs.columns])
