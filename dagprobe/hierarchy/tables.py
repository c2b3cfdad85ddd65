"""Hierarchies over the given tables. Each builder has its SQL twin for DuckDB beside it."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dagprobe.model.graph import TAG, DagFrame


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vid(tag: int, key: Column | str) -> Column:
    key = F.col(key) if isinstance(key, str) else key
    return F.lit(tag * TAG) + key.cast("long")


def edges(graph_id: str, *parts: DataFrame) -> DagFrame:
    """(src, dst) tables as one graph."""
    both = reduce(DataFrame.unionByName, parts).distinct()
    return DagFrame(both.select(F.lit(graph_id).alias("graph_id"), "src", "dst"))


def top() -> Column:
    """The root's id, as a column."""
    return F.lit(0).cast("long")


def pair(df: DataFrame, src: Column, dst: Column) -> DataFrame:
    return df.select(src.alias("src"), dst.alias("dst"))


def geo_tree(spark: SparkSession, d: str, depth: int = 5) -> DagFrame:
    """root, region, nation, customer, order, line (depth 1 to 5): a pure tree."""
    nation, customer = read(spark, d, "nation"), read(spark, d, "customer")
    parts = [
        pair(read(spark, d, "region"), top(), vid(1, "r_regionkey")),
        pair(nation, vid(1, "n_regionkey"), vid(2, "n_nationkey")),
        pair(customer, vid(2, "c_nationkey"), vid(3, "c_custkey")),
        pair(read(spark, d, "orders"), vid(3, "o_custkey"), vid(4, "o_orderkey")),
        pair(read(spark, d, "lineitem"), vid(4, "l_orderkey"), vid(5, F.col("l_orderkey") * 100 + F.col("l_linenumber"))),
    ]
    return edges("geo", *parts[:depth])


def geo_sql(depth: int) -> str:
    parts = [
        "SELECT CAST(0 AS BIGINT) AS src, 1*1000000000000+CAST(r_regionkey AS BIGINT) AS dst FROM region",
        "SELECT 1*1000000000000+CAST(n_regionkey AS BIGINT), 2*1000000000000+CAST(n_nationkey AS BIGINT) FROM nation",
        "SELECT 2*1000000000000+CAST(c_nationkey AS BIGINT), 3*1000000000000+c_custkey FROM customer",
        "SELECT 3*1000000000000+o_custkey, 4*1000000000000+o_orderkey FROM orders",
        "SELECT DISTINCT 4*1000000000000+l_orderkey, 5*1000000000000+l_orderkey*100+l_linenumber FROM lineitem",
    ]
    return " UNION ALL ".join(parts[:depth])


ADJECTIVES = ("blue", "cold", "hot", "large", "new", "old", "red", "small")
NOUNS = ("anvil", "bolt", "gear", "gizmo", "plate", "ring", "rod", "widget")
TYPES = ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")
EVENTS_SQL = "dense_rank() OVER (ORDER BY event_type)"


def place(names: tuple[str, ...], c: Column) -> Column:
    return F.array_position(F.array(*map(F.lit, names)), c)


def catalog_dag(spark: SparkSession, d: str, s: int = 2) -> DagFrame:
    """root, brand, (brand, type), part; parts of size <= s have their name, under adjective and noun, as second parent."""
    part = read(spark, d, "part").select("p_partkey", "p_size", F.regexp_extract("p_brand", r"(\d+)$", 1).cast("long").alias("brand"), place(TYPES, F.col("p_type")).alias("kind"), place(ADJECTIVES, F.split_part("p_name", F.lit(" "), F.lit(1))).alias("adj"), place(NOUNS, F.split_part("p_name", F.lit(" "), F.lit(2))).alias("noun"))
    brand, both = vid(11, "brand"), vid(12, F.col("brand") * 10 + F.col("kind"))
    faceted = part.where(F.col("p_size") <= s)
    adj, noun, name = vid(14, "adj"), vid(15, "noun"), vid(16, F.col("adj") * 10 + F.col("noun"))
    return edges("catalog", pair(part, top(), brand), pair(part, brand, both), pair(part, both, vid(13, "p_partkey")), pair(faceted, top(), adj), pair(faceted, top(), noun), pair(faceted, adj, name), pair(faceted, noun, name), pair(faceted, name, vid(13, "p_partkey")))


def _index_sql(names: tuple[str, ...], of: str) -> str:
    return "CASE " + of + " " + " ".join(f"WHEN '{n}' THEN {i}" for i, n in enumerate(names, 1)) + " END"


def catalog_sql(s: int) -> str:
    t = "1000000000000"
    p = f"SELECT p_partkey, p_size, CAST(substr(p_brand, 7) AS BIGINT) AS brand, {_index_sql(TYPES, 'p_type')} AS kind, {_index_sql(ADJECTIVES, "split_part(p_name, ' ', 1)")} AS adj, {_index_sql(NOUNS, "split_part(p_name, ' ', 2)")} AS noun FROM part"
    return f"""SELECT DISTINCT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM (
      WITH p AS ({p}) SELECT 0 AS src, 11*{t}+brand AS dst FROM p
      UNION ALL SELECT 11*{t}+brand, 12*{t}+brand*10+kind FROM p UNION ALL SELECT 12*{t}+brand*10+kind, 13*{t}+p_partkey FROM p
      UNION ALL SELECT 0, 14*{t}+adj FROM p WHERE p_size <= {s} UNION ALL SELECT 0, 15*{t}+noun FROM p WHERE p_size <= {s}
      UNION ALL SELECT 14*{t}+adj, 16*{t}+adj*10+noun FROM p WHERE p_size <= {s} UNION ALL SELECT 15*{t}+noun, 16*{t}+adj*10+noun FROM p WHERE p_size <= {s}
      UNION ALL SELECT 16*{t}+adj*10+noun, 13*{t}+p_partkey FROM p WHERE p_size <= {s})"""


def supply_dag(spark: SparkSession, d: str, rich: bool = False) -> DagFrame:
    """root, region, nation, supplier, part: each part under its lowest supplier and under those of large (lean: and cheapened) lines."""
    line = read(spark, d, "lineitem").select("l_partkey", "l_suppkey", "l_quantity", "l_discount")
    lowest = line.groupBy("l_partkey").agg(F.min("l_suppkey").alias("l_suppkey"))
    more = line.where(F.col("l_quantity") >= 50) if rich else line.where((F.col("l_quantity") >= 50) & (F.col("l_discount") >= 0.09))
    own = lowest.select("l_partkey", "l_suppkey").unionByName(more.select("l_partkey", "l_suppkey")).distinct()
    return edges(
        "supply",
        pair(read(spark, d, "region"), top(), vid(1, "r_regionkey")),
        pair(read(spark, d, "nation"), vid(1, "n_regionkey"), vid(2, "n_nationkey")),
        pair(read(spark, d, "supplier"), vid(2, "s_nationkey"), vid(21, "s_suppkey")),
        pair(own, vid(21, "l_suppkey"), vid(13, "l_partkey")),
    )


def supply_sql(rich: bool) -> str:
    t = "1000000000000"
    more = "l_quantity >= 50" + ("" if rich else " AND l_discount >= 0.09")
    return f"""SELECT DISTINCT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM (
      SELECT 0 AS src, 1*{t}+r_regionkey AS dst FROM region UNION ALL SELECT 1*{t}+n_regionkey, 2*{t}+n_nationkey FROM nation
      UNION ALL SELECT 2*{t}+s_nationkey, 21*{t}+s_suppkey FROM supplier
      UNION ALL SELECT 21*{t}+min(l_suppkey), 13*{t}+l_partkey FROM lineitem GROUP BY l_partkey
      UNION ALL SELECT 21*{t}+l_suppkey, 13*{t}+l_partkey FROM lineitem WHERE {more})"""


def supplier_tree(spark: SparkSession, d: str) -> DagFrame:
    """root, region, nation, supplier: a pure tree."""
    return edges(
        "suppliers",
        pair(read(spark, d, "region"), top(), vid(1, "r_regionkey")),
        pair(read(spark, d, "nation"), vid(1, "n_regionkey"), vid(2, "n_nationkey")),
        pair(read(spark, d, "supplier"), vid(2, "s_nationkey"), vid(21, "s_suppkey")),
    )


def supplier_tree_sql() -> str:
    t = "1000000000000"
    return f"{geo_sql(2)} UNION ALL SELECT 2*{t}+CAST(s_nationkey AS BIGINT), 21*{t}+s_suppkey FROM supplier"


def supplier_dag(spark: SparkSession, d: str) -> DagFrame:
    """root, region, nation, supplier; those in debt also below a band of their debt, bands below the root."""
    supplier = read(spark, d, "supplier").select("s_suppkey", "s_nationkey", "s_acctbal")
    debt = supplier.where("s_acctbal < 0").withColumn("band", F.floor(-F.col("s_acctbal") / 100))
    return edges(
        "suppliers",
        pair(read(spark, d, "region"), top(), vid(1, "r_regionkey")),
        pair(read(spark, d, "nation"), vid(1, "n_regionkey"), vid(2, "n_nationkey")),
        pair(supplier, vid(2, "s_nationkey"), vid(21, "s_suppkey")),
        pair(debt, top(), vid(22, "band")),
        pair(debt, vid(22, "band"), vid(21, "s_suppkey")),
    )


LANGS = ("de", "en", "es", "fr")


def doc_dag(spark: SparkSession, d: str) -> DagFrame:
    """root over languages and sources, both over their pair, that over its documents; exact copies hang below the first of them too."""
    docs = read(spark, d, "documents").select("doc_id", place(LANGS, F.col("lang")).alias("lang"), F.regexp_extract("source", r"(\d+)$", 1).cast("long").alias("source"), F.sha2("text", 256).alias("digest"))
    first = docs.groupBy("digest").agg(F.min("doc_id").alias("first"))
    docs = docs.join(first, "digest")
    lang, source, both = vid(31, "lang"), vid(32, "source"), vid(33, F.col("lang") * 100 + F.col("source"))
    return edges("docs", pair(docs, top(), lang), pair(docs, top(), source), pair(docs, lang, both), pair(docs, source, both), pair(docs, both, vid(34, "doc_id")), pair(docs.where("doc_id <> first"), vid(34, "first"), vid(34, "doc_id")))


def doc_sql() -> str:
    t = "1000000000000"
    return f"""SELECT DISTINCT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM (
      WITH x AS (SELECT doc_id, {_index_sql(LANGS, 'lang')} AS lang, CAST(substr(source, 4) AS BIGINT) AS source, min(doc_id) OVER (PARTITION BY text) AS f FROM documents), p AS (SELECT * FROM x)
      SELECT 0 AS src, 31*{t}+lang AS dst FROM p UNION ALL SELECT 0, 32*{t}+source FROM p UNION ALL SELECT 31*{t}+lang, 33*{t}+lang*100+source FROM p
      UNION ALL SELECT 32*{t}+source, 33*{t}+lang*100+source FROM p UNION ALL SELECT 33*{t}+lang*100+source, 34*{t}+doc_id FROM p
      UNION ALL SELECT 34*{t}+f, 34*{t}+doc_id FROM x WHERE doc_id <> f)"""


def ranked(df: DataFrame, by: str | Column, name: str, few: bool = False) -> DataFrame:
    """Numbers distinct strings by binary order, through their (small) distinct list. few: there are few, whatever the table's
    size; the list is broadcast then, where the planner, which takes it for as large as the table, may broadcast the table."""
    from pyspark.sql import Window

    known = df.select(by if isinstance(by, Column) else F.col(by)).toDF("r_value").distinct().withColumn(name, F.row_number().over(Window.orderBy("r_value")).cast("long"))
    return df.join(F.broadcast(known) if few else known, (by if isinstance(by, Column) else F.col(by)) == F.col("r_value")).drop("r_value")


def url_tree(spark: SparkSession, d: str) -> DagFrame:
    """root, last two host labels, host, (host, first path segment), page."""
    p = read(spark, d, "pages").select("page_id", F.regexp_extract("url", r"://([^/?#]*)", 1).alias("host"), F.regexp_extract("url", r"://[^/]*/([^/?#]*)", 1).alias("seg"))
    p = p.withColumn("suffix", F.regexp_extract("host", r"([^.]*\.[^.]*)$", 1)).withColumn("host_seg", F.concat_ws("/", "host", "seg"))
    for by, name in (("suffix", "suffix_no"), ("host", "host_no"), ("host_seg", "seg_no")):
        p = ranked(p, by, name)
    return edges("urls", pair(p, top(), vid(41, "suffix_no")), pair(p, vid(41, "suffix_no"), vid(42, "host_no")), pair(p, vid(42, "host_no"), vid(43, "seg_no")), pair(p, vid(43, "seg_no"), vid(45, "page_id")))


def url_sql() -> str:
    t = "1000000000000"
    return f"""SELECT DISTINCT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM (
      WITH a AS (SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, regexp_extract(url, '://[^/]*/([^/?#]*)', 1) AS seg FROM pages),
      p AS (SELECT page_id, dense_rank() OVER (ORDER BY regexp_extract(host, '([^.]*\\.[^.]*)$', 1)) AS x, dense_rank() OVER (ORDER BY host) AS h, dense_rank() OVER (ORDER BY host || '/' || seg) AS hs FROM a)
      SELECT 0 AS src, 41*{t}+x AS dst FROM p UNION ALL SELECT 41*{t}+x, 42*{t}+h FROM p UNION ALL SELECT 42*{t}+h, 43*{t}+hs FROM p UNION ALL SELECT 43*{t}+hs, 45*{t}+page_id FROM p)"""


def time_tree(spark: SparkSession, d: str) -> DagFrame:
    """root, event type, day, hour, event."""
    e = ranked(read(spark, d, "events").select("event_id", "event_type", "ts"), "event_type", "kind", few=True)
    day = F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).cast("long")
    e = e.select("event_id", "kind", day.alias("day"), (day * 24 + F.hour("ts")).alias("hour"))
    days, hours = vid(52, F.col("kind") * 10**6 + F.col("day")), vid(53, F.col("kind") * 10**6 + F.col("hour"))
    return edges("events", pair(e, top(), vid(51, "kind")), pair(e, vid(51, "kind"), days), pair(e, days, hours), pair(e, hours, vid(54, "event_id")))


def time_sql() -> str:
    t = "1000000000000"
    return f"""SELECT DISTINCT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM (
      WITH a AS (SELECT event_id, dense_rank() OVER (ORDER BY event_type) AS k, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS d, hour(ts) AS h FROM events)
      SELECT 0 AS src, 51*{t}+k AS dst FROM a UNION ALL SELECT 51*{t}+k, 52*{t}+k*1000000+d FROM a
      UNION ALL SELECT 52*{t}+k*1000000+d, 53*{t}+k*1000000+d*24+h FROM a UNION ALL SELECT 53*{t}+k*1000000+d*24+h, 54*{t}+event_id FROM a)"""


def thread_tree(spark: SparkSession, d: str) -> DagFrame:
    """root, first turn, next turn, ...: deep paths."""
    from pyspark.sql import Window

    c = read(spark, d, "conversations").select("conv_id", "turn").distinct()
    before = F.lag("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    c = c.withColumn("before", before)
    return edges("threads", pair(c, F.when(F.col("before").isNull(), top()).otherwise(vid(61, F.col("conv_id") * 100 + F.col("before"))), vid(61, F.col("conv_id") * 100 + F.col("turn"))))


def thread_sql() -> str:
    t = "1000000000000"
    return f"""SELECT CAST(CASE WHEN b IS NULL THEN 0 ELSE 61*{t}+conv_id*100+b END AS BIGINT) AS src, CAST(61*{t}+conv_id*100+turn AS BIGINT) AS dst FROM (
      SELECT conv_id, turn, lag(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM (SELECT DISTINCT conv_id, turn FROM conversations))"""


def vector_tree(spark: SparkSession, d: str) -> DagFrame:
    """root, label, (label, signs of the first four coordinates), vector."""
    bits = sum((F.when(F.element_at("embedding", i + 1) > 0, 2**i).otherwise(0) for i in range(4)), F.lit(0))
    v = read(spark, d, "embeddings").select("vec_id", "label", bits.alias("bits"))
    bucket = vid(72, F.col("label") * 100 + F.col("bits"))
    return edges("vectors", pair(v, top(), vid(71, "label")), pair(v, vid(71, "label"), bucket), pair(v, bucket, vid(73, "vec_id")))


def vector_sql() -> str:
    t = "1000000000000"
    bits = "+".join(f"CASE WHEN embedding[{i + 1}] > 0 THEN {2**i} ELSE 0 END" for i in range(4))
    return f"""SELECT DISTINCT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM (
      WITH v AS (SELECT vec_id, label, {bits} AS b FROM embeddings)
      SELECT 0 AS src, 71*{t}+label AS dst FROM v UNION ALL SELECT 71*{t}+label, 72*{t}+label*100+b FROM v UNION ALL SELECT 72*{t}+label*100+b, 73*{t}+vec_id FROM v)"""
