"""Synthetic DAGs by number of vertices n, degree d and cross ratio r, for any n: parents by arithmetic, no shuffle.

Levels fill up in order of id. The root has d children; every other inner vertex has f = ceil(d (1 - r)) children and
d - f cross edges to distinct vertices of the next level that are no children of its own.
"""

from __future__ import annotations

from decimal import ROUND_CEILING, Decimal

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dagprobe.hierarchy import tables as T
from dagprobe.io.lineage import cut
from dagprobe.model.graph import DagFrame


def fanout(d: int, r: float) -> int:
    """ceil(d (1 - r)) in decimals, which binary fractions would miss."""
    return int((Decimal(d) * (1 - Decimal(str(r)))).to_integral_value(ROUND_CEILING))


def level_sizes(n: int, d: int, r: float) -> list[int]:
    f, sizes, left, size = fanout(d, r), [1], n - 1, d
    while left > 0:
        sizes.append(min(size, left))
        left -= sizes[-1]
        size = sizes[-1] * f
    return sizes


def uniform_places(v: Column, free: Column, want: Column, seed: int) -> Column:
    """`want` distinct places of 0..free-1, every such set as likely: the first different ones of a row of draws by hash; where
    places are few, the first of them in an order by hash."""
    few = F.transform(F.array_sort(F.transform(F.sequence(F.lit(0).cast("long"), free - 1), lambda x: F.struct(F.xxhash64(v, x, F.lit(seed)).alias("h"), x.alias("x")))), lambda s: s["x"])
    many = F.array_distinct(F.transform(F.sequence(F.lit(0).cast("long"), 8 * want + 15), lambda i: F.pmod(F.xxhash64(v, i, F.lit(seed)), free)))
    return F.when(free <= 4 * want, F.slice(few, 1, want.cast("int"))).otherwise(F.slice(many, 1, want.cast("int")))


#: Given tables whose rows are the vertices of the synthetic graphs, from small to large.
ROWS = {"supplier": "s_suppkey", "customer": "c_custkey", "part": "p_partkey"}


def numbered_rows(spark: SparkSession, sf_dir: str, table: str) -> tuple[int, DataFrame]:
    """n and `id`, 1 to n - 1: the rows of a given table, numbered by key range by range; vertex 0 is the root above them."""
    keys = T.read(spark, sf_dir, table).select(F.col(ROWS[table]).alias("key")).distinct()
    ranges = cut(keys.repartitionByRange("key").withColumn("part", F.spark_partition_id()), "keys")
    before, n = {}, 1
    for row in sorted(ranges.groupBy("part").count().collect()):
        before[row["part"]] = n
        n += row["count"]
    start = F.create_map(*[F.lit(x) for pair in before.items() for x in pair])[F.col("part")] if before else F.lit(1)
    return n, cut(ranges.select((start + F.row_number().over(Window.partitionBy("part").orderBy("key")) - 1).cast("long").alias("id")), "rows")


def synthetic_dag(spark: SparkSession, n: int = 1_000_000, d: int = 30, r: float = 0.1, seed: int = 1, graph_id: str = "synthetic", rows: DataFrame | None = None) -> DagFrame:
    """Vertices 0..n-1 (but the root, `rows`, where they are given), level by level. Cross edges go to a uniform sample of the
    free places of the next level."""
    f, sizes = fanout(d, r), level_sizes(n, d, r)
    starts = [sum(sizes[:i]) for i in range(len(sizes) + 1)]
    table = F.array(*[F.struct(F.lit(a).alias("start"), F.lit(z).alias("size")) for a, z in zip(starts[:-1], sizes, strict=True)])
    v = (spark.range(1, n) if rows is None else rows).select(F.col("id").alias("v"))
    at = F.size(F.filter(F.array(*map(F.lit, starts[:-1])), lambda s: s <= F.col("v"))) - 1
    v = v.withColumn("level", at).withColumn("j", F.col("v") - F.get(table, F.col("level"))["start"])
    tree = v.select(F.when(F.col("level") == 1, F.lit(0)).otherwise(F.get(table, F.col("level") - 1)["start"] + F.floor(F.col("j") / f)).cast("long").alias("src"), F.col("v").cast("long").alias("dst"))
    if d > f and len(sizes) > 2:
        size = F.get(table, F.col("level") + 1)["size"].cast("long")
        own_from = F.least(F.col("j") * f, size)
        own = F.least(size - own_from, F.lit(f))
        free = size - own
        inner = v.where((F.col("level") < len(sizes) - 1)).withColumn("m", size).withColumn("own", own).withColumn("own_from", own_from).where("own > 0").withColumn("free", free)
        want = F.least(F.lit(d - f).cast("long"), F.col("free"))
        drawn = inner.where("free > 0").withColumn("want", want).withColumn("place", F.explode(uniform_places(F.col("v"), F.col("free"), F.col("want"), seed)))
        cross = drawn.withColumn("p", F.col("place")).withColumn("q", F.when(F.col("p") < F.col("own_from"), F.col("p")).otherwise(F.col("p") + F.col("own")))
        tree = tree.unionByName(cross.select(F.col("v").cast("long").alias("src"), (F.get(table, F.col("level") + 1)["start"] + F.col("q")).cast("long").alias("dst")))
    return DagFrame(tree.select(F.lit(graph_id).alias("graph_id"), "src", "dst"))


def random_workload(vertices: DataFrame, most: int = 1000, seed: int = 7, v: str = "v") -> DataFrame:
    """graph_id, target: the `most` vertices of smallest arithmetic hash (the sample is the feature)."""
    h = ((F.col(v) % 2147483648) * 48271 + F.lit(seed)) % 2147483647
    return vertices.withColumn("h", h).orderBy("h", v).limit(most).select("graph_id", F.col(v).alias("target"))
