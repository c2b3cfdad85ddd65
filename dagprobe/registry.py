"""The engine's queries over the given tables, each with SQL that says the same wherever SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dagprobe.assist import assisted as A
from dagprobe.bench import tree_costs as TC
from dagprobe.bench import workloads as W
from dagprobe.hierarchy import synthetic as S
from dagprobe.hierarchy import tables as T
from dagprobe.io.lineage import cut, ship_by_value
from dagprobe.metrics import bisect
from dagprobe.metrics import summary as M
from dagprobe.model.graph import DagFrame, violations
from dagprobe.oracle import answers as O
from dagprobe.order import heavy_dfs as H
from dagprobe.reach import closure as C
from dagprobe.relational import joins as J
from dagprobe.search import bulk, lockstep
from dagprobe.sql import views
from dagprobe.streaming import sessions as ST
from dagprobe.structure import bridges as B
from dagprobe.structure import levels as L
from dagprobe.tree import relations as R

ship_by_value()

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
BIG = "1000000000000"


def query(name: str, sql: str | None = None):
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def flat(df: DataFrame) -> DataFrame:
    return df.drop("graph_id")


# ---- hierarchies -------------------------------------------------------------------------------------------------

EDGES = {
    "geo": (lambda s, d: T.geo_tree(s, d, 5), T.geo_sql(5)),
    "catalog": (T.catalog_dag, T.catalog_sql(2)),
    "catalog_s10": (lambda s, d: T.catalog_dag(s, d, 10), T.catalog_sql(10)),
    "supply": (T.supply_dag, T.supply_sql(False)),
    "supply_rich": (lambda s, d: T.supply_dag(s, d, True), T.supply_sql(True)),
    "doc": (T.doc_dag, T.doc_sql()),
    "url": (T.url_tree, T.url_sql()),
    "time": (T.time_tree, T.time_sql()),
    "thread": (T.thread_tree, T.thread_sql()),
    "vector": (T.vector_tree, T.vector_sql()),
}
for _name, (_make, _sql) in EDGES.items():
    query(f"{_name}_edges", _sql)(lambda s, d, f=_make: flat(f(s, d).edges))

GEO, GEO3, CATALOG, SUPPLY = T.geo_sql(5), T.geo_sql(3), T.catalog_sql(2), T.supply_sql(False)
THREE = {"geo": GEO, "catalog": CATALOG, "supply": SUPPLY}


def walk_sql(edges: str) -> str:
    return f"e AS ({edges}), walk AS (SELECT DISTINCT src AS v, 0 AS level FROM e WHERE src NOT IN (SELECT dst FROM e) UNION SELECT e.dst, w.level + 1 FROM walk w JOIN e ON e.src = w.v), lev AS (SELECT v, min(level) AS level FROM walk GROUP BY v)"


def closure_sql(edges: str, seeds: str = "SELECT src AS v FROM e UNION SELECT dst FROM e") -> str:
    return f"e AS ({edges}), reach AS (SELECT v AS u, v AS target FROM ({seeds}) UNION SELECT e.src, r.target FROM reach r JOIN e ON e.dst = r.u)"


for _name, _sql in THREE.items():
    query(f"{_name}_levels", f"WITH RECURSIVE {walk_sql(_sql)} SELECT v, CAST(level AS INT) AS level FROM lev")(lambda s, d, n=_name: flat(L.levels(W.GRAPHS[n](s, d))))
    query(
        f"degree_by_level_{_name}",
        f"WITH RECURSIVE {walk_sql(_sql)}, o AS (SELECT src, count(*) AS d FROM e GROUP BY src) SELECT CAST(level AS INT) AS level, count(*) AS n, avg(coalesce(d, 0)) AS avg_out, max(coalesce(d, 0)) AS max_out FROM lev LEFT JOIN o ON src = v GROUP BY level",
    )(lambda s, d, n=_name: flat(L.degree_by_level(W.GRAPHS[n](s, d))).withColumn("avg_out", F.col("avg_out")))
    query(f"leaf_workload_{_name}", f"WITH e AS ({_sql}) SELECT DISTINCT dst AS target FROM e WHERE dst NOT IN (SELECT src FROM e)")(lambda s, d, n=_name: flat(W.workload(W.GRAPHS[n](s, d))))
    query(f"search_{_name}", f"WITH e AS ({_sql}) SELECT DISTINCT dst AS target, dst AS found FROM e WHERE dst NOT IN (SELECT src FROM e)")(lambda s, d, n=_name: W.leaf_costs(W.GRAPHS[n](s, d), n, (5,)).select("target", "found"))
    if _name != "geo":  # of geo with SQL below
        query(f"queries_vs_k_{_name}")(lambda s, d, n=_name: W.width_sweep(s, d, n))
        query(f"cost_by_level_{_name}")(lambda s, d, n=_name: W.level_costs(s, d, n))

# What every search of the whole pure tree costs, counted by SQL from sizes and ranks, for the methods but the reconstructed one.
GEO_COSTS = TC.tree_costs_sql(GEO, W.KS, 5)
GEO_COSTS_5 = TC.tree_costs_sql(GEO, (5,), 5)
TALL = "tall AS MATERIALIZED (SELECT c.k, c.target, u.method, u.cost FROM costs c, LATERAL (VALUES ('first_yes', first_yes_queries), ('any_yes', any_yes_queries), ('multi_bit_clicks', multi_bit_clicks), ('naive_clicks', multi_bit_tests), ('tests', first_yes_tests)) u(method, cost))"
BY_K = "SELECT k, method, avg(cost) AS avg_cost, max(cost) AS max_cost FROM tall GROUP BY GROUPING SETS ((k, method), (method))"
_ints = ", ".join(f"CAST({c} AS INT) AS {c}" for c in ("k", "levels", *TC.COSTS))


def geo_sweep(s: SparkSession, d: str, ks=W.KS) -> DataFrame:
    return M.by_width(geo_costs(s, d, ks))


def geo_costs(s: SparkSession, d: str, ks=W.KS) -> DataFrame:
    return W.leaf_costs(T.geo_tree(s, d), "geo", ks).drop("baseline_queries")


query("search_costs_geo", f"{GEO_COSTS} SELECT target, found, {_ints} FROM costs")(lambda s, d: flat(geo_costs(s, d)))
query("queries_vs_k_geo", f"{GEO_COSTS}, {TALL} {BY_K}")(lambda s, d: flat(geo_sweep(s, d)))
query("cost_by_level_geo", f"{GEO_COSTS_5}, {TALL} SELECT CAST(5 AS INT) AS k, CAST(a.d AS INT) AS level, method, avg(cost) AS avg_cost, max(cost) AS max_cost, count(*) AS targets FROM tall JOIN anc a ON a.v = tall.target AND a.u = tall.target GROUP BY a.d, method")(lambda s, d: flat(M.by_level(geo_costs(s, d, (5,)), L.levels(T.geo_tree(s, d)))))
query("geo_click_saving", f"{GEO_COSTS}, {TALL}, b AS ({BY_K}) SELECT x.k, (y.avg_cost - x.avg_cost) / y.avg_cost AS saving FROM b x JOIN b y ON x.k IS NOT DISTINCT FROM y.k WHERE x.method = 'first_yes' AND y.method = 'multi_bit_clicks'")(lambda s, d: flat(M.improvement(geo_sweep(s, d), "first_yes", "multi_bit_clicks")))
query("geo_growth_in_k", f"{GEO_COSTS}, {TALL}, b AS ({BY_K}) SELECT method, round(regr_slope(avg_cost, k), 9) AS slope, round(corr(max_cost, 1.0 / k), 9) AS corr_inverse FROM b WHERE k IS NOT NULL GROUP BY method")(lambda s, d: flat(M.growth(geo_sweep(s, d))).select("method", F.round("slope", 9).alias("slope"), F.round("corr_inverse", 9).alias("corr_inverse")))
query("geo_fanout_residual", f"{GEO_COSTS}, {TALL}, b AS ({BY_K}), o AS (SELECT max(c) AS most FROM (SELECT count(*) AS c FROM e GROUP BY src)) SELECT k, method, max_cost - CAST(ceil(most / k) AS BIGINT) AS residual FROM b, o WHERE k IS NOT NULL")(lambda s, d: flat(M.fanout_residual(geo_sweep(s, d), T.geo_tree(s, d).edges.groupBy("graph_id", "src").agg(F.count("*").alias("o")).groupBy("graph_id").agg(F.max("o").alias("max_out")))))
query("geo_without_outlier", f"{GEO_COSTS_5}, w AS (SELECT arg_max(target, (first_yes_tests, target)) AS worst FROM costs) SELECT CAST(5 AS INT) AS k, avg(first_yes_tests) AS avg_cost FROM costs, w WHERE target <> worst")(lambda s, d: flat(M.without_outlier(geo_costs(s, d, (5,)))))

query("random_workload", f"WITH e AS ({CATALOG}), v AS (SELECT DISTINCT dst AS v FROM e WHERE dst NOT IN (SELECT src FROM e)) SELECT v AS target FROM v ORDER BY ((v % 2147483648) * 48271 + 7) % 2147483647, v LIMIT 1000")(lambda s, d: flat(S.random_workload(T.catalog_dag(s, d).leaves())))
query("graph_violations", "SELECT 'x' AS kind, 1 AS n WHERE FALSE")(lambda s, d: W.union(violations(make(s, d)) for make in W.HIERARCHIES.values()).select("kind", "n"))

# ---- reach, bridges, components ----------------------------------------------------------------------------------

query("catalog_ancestors", f"WITH RECURSIVE {closure_sql(CATALOG, 'SELECT DISTINCT dst AS v FROM e WHERE dst NOT IN (SELECT src FROM e)')} SELECT u, target FROM reach")(lambda s, d: flat(C.ancestors_of(g := T.catalog_dag(s, d), W.workload(g))))
COUNTS = f"WITH RECURSIVE {closure_sql(CATALOG)} SELECT u AS v, count(*) AS reach_cnt FROM reach GROUP BY u"
query("catalog_reach_counts", COUNTS)(lambda s, d: flat(B.reach_counts(T.catalog_dag(s, d))))
query("catalog_reach_counts_closure", COUNTS)(lambda s, d: flat(B.reach_counts(T.catalog_dag(s, d), "closure")))
# A bridge into v is the only edge that enters what v reaches.
BRIDGES = f"WITH RECURSIVE {closure_sql(CATALOG)}, cnt AS (SELECT u, count(*) AS n FROM reach GROUP BY u), enter AS (SELECT r.u AS v, count(*) AS k FROM reach r JOIN e ON e.dst = r.target WHERE NOT EXISTS (SELECT 1 FROM reach q WHERE q.u = r.u AND q.target = e.src) GROUP BY r.u), br AS (SELECT e.src, e.dst FROM e JOIN enter ON enter.v = e.dst AND enter.k = 1)"
query("catalog_bridges", f"{BRIDGES} SELECT src, dst FROM br")(lambda s, d: flat(B.bridges(T.catalog_dag(s, d))))
query("catalog_bridges_xor", f"{BRIDGES} SELECT src, dst FROM br")(lambda s, d: flat(B.bridges(T.catalog_dag(s, d), "xor")))
query("catalog_beta", f"{BRIDGES} SELECT src AS u, CAST(sum(n) AS BIGINT) AS beta FROM br JOIN cnt ON cnt.u = br.dst GROUP BY src")(lambda s, d: flat(B.beta(T.catalog_dag(s, d))))
COMPONENTS = f"{BRIDGES}, entry AS (SELECT dst AS x FROM br UNION SELECT 0), comp AS (SELECT r.target AS v, arg_min(r.u, c.n) AS comp FROM reach r JOIN entry ON entry.x = r.u JOIN cnt c ON c.u = r.u GROUP BY r.target)"
query("catalog_components", f"{COMPONENTS} SELECT v, comp FROM comp")(lambda s, d: flat(B.components(T.catalog_dag(s, d))))
query("catalog_super_tree", f"{COMPONENTS} SELECT br.dst AS comp_id, comp.comp AS parent_comp, br.src AS exit_v, br.dst AS entry_v, CAST((SELECT count(*) FROM reach r JOIN entry ON entry.x = r.u WHERE r.target = br.dst) - 1 AS INT) AS super_depth FROM br JOIN comp ON comp.v = br.src")(lambda s, d: flat(B.super_tree(T.catalog_dag(s, d))))
query("catalog_ext_out", f"{BRIDGES} SELECT src AS u, count(*) AS n, CAST(max(n) AS BIGINT) AS first_reach FROM br JOIN cnt ON cnt.u = br.dst GROUP BY src")(lambda s, d: flat(B.ext_out(T.catalog_dag(s, d))).select("u", F.size("ext_out").cast("long").alias("n"), F.get("ext_out", 0)["reach_cnt"].alias("first_reach")))
query("graph_stats_geo", f"WITH e AS ({GEO}) SELECT count(*) + 1 AS n, count(*) AS m, count(*) AS bridges, CAST(0 AS BIGINT) AS delta, (SELECT max(d) FROM (SELECT count(*) AS d FROM e GROUP BY src)) AS max_out FROM e")(lambda s, d: flat(B.graph_stats(T.geo_tree(s, d))))


def stats_sql(name: str, edges: str) -> str:
    """Size statistics of one hierarchy from closures: an edge is a bridge iff no other edge enters what its end reaches."""
    comps = f"WITH RECURSIVE {closure_sql(edges)}, cnt AS MATERIALIZED (SELECT u, count(*) AS n FROM reach GROUP BY u), cross_in AS MATERIALIZED (SELECT r.u AS v, e.src, e.dst FROM reach r JOIN e ON e.dst = r.target), enter AS (SELECT c.v, count(*) AS k FROM cross_in c ANTI JOIN reach q ON q.u = c.v AND q.target = c.src GROUP BY c.v), br AS MATERIALIZED (SELECT e.src, e.dst FROM e JOIN enter ON enter.v = e.dst AND enter.k = 1), entry AS (SELECT dst AS x FROM br UNION SELECT 0), comp AS (SELECT r.target AS v, arg_min(r.u, c.n) AS comp FROM reach r JOIN entry ON entry.x = r.u JOIN cnt c ON c.u = r.u GROUP BY r.target)"
    return f"SELECT '{name}' AS graph_id, * FROM ({comps} SELECT (SELECT count(*) FROM cnt) AS n, (SELECT count(*) FROM e) AS m, (SELECT count(*) FROM br) AS bridges, coalesce((SELECT max(k) FROM (SELECT count(*) AS k FROM e ANTI JOIN br ON br.src = e.src AND br.dst = e.dst JOIN comp ON comp.v = e.src GROUP BY comp.comp)), 0) AS delta, (SELECT max(k) FROM (SELECT count(*) AS k FROM e GROUP BY src)) AS max_out)"


query("graph_stats_all", " UNION ALL ".join(stats_sql(n, EDGES[n][1]) for n in W.HIERARCHIES))(W.statistics)
query("reach_index_catalog", f"WITH RECURSIVE {closure_sql(CATALOG, 'SELECT DISTINCT dst AS v FROM e WHERE dst NOT IN (SELECT src FROM e)')} SELECT u, target AS v FROM reach WHERE u < 13*{BIG} AND u > 0")(
    lambda s, d: flat(C.reaches((g := T.catalog_dag(s, d)).vertices.where(f"v > 0 and v < 13*{BIG}").select("graph_id", F.col("v").alias("u")).join(W.workload(g).select(F.col("graph_id").alias("graph_id"), F.col("target").alias("v")), "graph_id"), C.reach_index(g)))
)

# ---- orders ------------------------------------------------------------------------------------------------------

ORDER_OF = """WITH RECURSIVE e AS (%s), reach AS (SELECT dst AS u, dst AS t FROM e UNION ALL SELECT 0, 0 UNION ALL SELECT e.src, r.t FROM reach r JOIN e ON e.dst = r.u),
  sz AS (SELECT u AS v, count(*) AS size FROM reach GROUP BY u),
  r AS (SELECT e.src AS parent, e.dst AS v, sz.size, row_number() OVER (PARTITION BY e.src ORDER BY sz.size DESC, e.dst) AS child_rank,
    1 + coalesce(sum(sz.size) OVER (PARTITION BY e.src ORDER BY sz.size DESC, e.dst ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS off FROM e JOIN sz ON sz.v = e.dst),
  o AS (SELECT CAST(0 AS BIGINT) AS v, CAST(NULL AS BIGINT) AS parent, CAST(0 AS BIGINT) AS child_rank, CAST(1 AS BIGINT) AS pre, (SELECT size FROM sz WHERE v = 0) AS size, 0 AS depth
    UNION ALL SELECT r.v, r.parent, r.child_rank, CAST(o.pre + r.off AS BIGINT), r.size, o.depth + 1 FROM o JOIN r ON r.parent = o.v)"""
ORDER, ORDER3 = ORDER_OF % GEO, ORDER_OF % GEO3  # the whole tree, and to customers
ORDERS_OF = "SELECT v, parent, CAST(child_rank AS INT) AS child_rank, pre, CAST(pre + size - 1 - depth AS BIGINT) AS post, CAST(size AS BIGINT) AS size, CAST(depth AS INT) AS depth FROM o"
ORDERS, ORDERS3 = f"{ORDER} {ORDERS_OF}", f"{ORDER3} {ORDERS_OF}"
query("geo_tree_orders", ORDERS)(lambda s, d: flat(H.pure_tree(T.geo_tree(s, d))))
query("geo_orders_by_what_fits", ORDERS3)(lambda s, d: flat(H.heavy_tree(T.geo_tree(s, d, 3))))
query("geo_orders_component_parallel", ORDERS3)(lambda s, d: flat(H.component_parallel(T.geo_tree(s, d, 3))))
query("geo_orders_kernel", ORDERS3)(lambda s, d: flat(H.grouped(T.geo_tree(s, d, 3), "bridge")))
query("geo_subtree_sizes", f"WITH RECURSIVE {closure_sql(GEO3)} SELECT u AS v, count(*) AS size FROM reach GROUP BY u")(lambda s, d: flat(B.entry_counts(T.geo_tree(s, d, 3))))


@query("heavy_dfs_methods_agree", f"WITH e AS ({CATALOG}) SELECT m AS method, (SELECT count(*) FROM (SELECT src FROM e UNION SELECT dst FROM e)) AS same FROM (VALUES ('recompute'), ('bridge'), ('component_parallel')) t(m)")
def methods_agree(s: SparkSession, d: str) -> DataFrame:
    """Vertices whose numbers are those of the base method, by method: all."""
    g = T.catalog_dag(s, d)
    base = cut(H.grouped(g, "base"), "base")
    trees = {"recompute": H.grouped(g, "recompute"), "bridge": H.grouped(g, "bridge"), "component_parallel": H.component_parallel(g)}
    return W.union(t.join(base, [c for c in base.columns if c != "parent"]).agg(F.count("*").alias("same")).select(F.lit(m).alias("method"), "same") for m, t in trees.items())


query("heavy_dfs_work")(W.dfs_timing)
query("heavy_dfs_trace")(lambda s, d: flat(H.trace(T.supplier_dag(s, d), "bridge")))

# ---- separators, flanks, stars -----------------------------------------------------------------------------------

query(
    "geo_separator_k4",
    f"""WITH e AS ({GEO3}), lim AS (SELECT (count(*) + 1) // 4 AS l FROM e), n3 AS (SELECT src AS v, 1 + count(*) AS rest FROM e WHERE dst >= 3*{BIG} GROUP BY src),
  n2 AS (SELECT dst AS v, src AS parent, coalesce(rest, 1) AS rest FROM e LEFT JOIN n3 ON n3.v = e.dst WHERE dst >= 2*{BIG} AND dst < 3*{BIG}),
  n1 AS (SELECT e.dst AS v, 1 + coalesce((SELECT sum(rest) FROM n2, lim WHERE n2.parent = e.dst AND rest <= l), 0) AS rest FROM e WHERE src = 0)
  SELECT CAST(0 AS BIGINT) AS v UNION ALL SELECT v FROM n2, lim WHERE rest > l UNION ALL SELECT v FROM n1, lim WHERE rest > l""",
)(lambda s, d: flat(R.k_separator(cut(H.pure_tree(T.geo_tree(s, d, 3)), "tree"), 4)))
FLANK = f"{ORDER3} SELECT u.v AS u, w.v AS w FROM o u JOIN o p ON p.pre <= u.pre AND u.pre < p.pre + p.size AND p.v <> u.v JOIN o w ON w.parent = p.v AND w.pre + w.size <= u.pre WHERE u.depth <= 2"
query("geo_left_flank", FLANK)(lambda s, d: flat(R.left_flank(t := cut(H.pure_tree(T.geo_tree(s, d, 3)), "tree"), t.where("depth <= 2").select(F.col("graph_id").alias("graph_id"), F.col("v").alias("u")))))
query("geo_left_flank_range_join", FLANK)(lambda s, d: flat(R.left_flank_by_range(t := cut(H.pure_tree(T.geo_tree(s, d, 3)), "tree"), t.where("depth <= 2").select(F.col("graph_id").alias("graph_id"), F.col("v").alias("u")))))


def star_inputs(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    g = T.catalog_dag(s, d)
    tree = cut(H.grouped(g), "tree")
    reach = cut(C.ancestors_of(g, W.workload(g)), "reach")
    sep = W.union(R.k_separator(tree, k).withColumn("query_id", F.lit(k)) for k in (4, 10))
    return cut(sep, "members"), reach, tree


@query("star_by_post_geo", f"SELECT 3*{BIG}+c_custkey AS target, 2*{BIG}+CAST(c_nationkey AS BIGINT) AS star FROM customer")
def star_geo(s: SparkSession, d: str) -> DataFrame:
    """The star of all regions and nations is the target's nation."""
    g = T.geo_tree(s, d, 3)
    tree = cut(H.pure_tree(g), "tree")
    members = tree.where("depth <= 2").select(F.col("graph_id").alias("graph_id"), F.lit(1).alias("query_id"), F.col("v").alias("v"))
    return R.star_by_post(members, cut(C.ancestors_of(g, W.workload(g)), "reach"), tree).select("target", "star")


@query("star_lemma_violations", "SELECT CAST(0 AS BIGINT) AS target WHERE FALSE")
def star_lemma(s: SparkSession, d: str) -> DataFrame:
    members, reach, tree = star_inputs(s, d)
    a, b = R.star_by_post(members, reach, tree), R.star_by_definition(members, reach, tree).withColumnRenamed("star", "other")
    return a.join(b, ["graph_id", "query_id", "target"], "full").where("not star <=> other").select("target")


@query("star_of_all_is_target", f"WITH e AS ({CATALOG}) SELECT DISTINCT dst AS target, dst AS star FROM e WHERE dst NOT IN (SELECT src FROM e)")
def star_of_all(s: SparkSession, d: str) -> DataFrame:
    g = T.catalog_dag(s, d)
    tree = cut(H.grouped(g), "tree")
    members = tree.select(F.col("graph_id").alias("graph_id"), F.lit(1).alias("query_id"), F.col("v").alias("v"))
    return R.star_by_post(members, cut(C.ancestors_of(g, W.workload(g)), "reach"), tree).select("target", "star")


query("dfs_property_violations", "SELECT CAST(0 AS BIGINT) AS a, CAST(0 AS BIGINT) AS b WHERE FALSE")(lambda s, d: flat(R.dfs_violations(cut(H.grouped(g := T.catalog_dag(s, d)), "tree"), cut(C.ancestors_of(g, W.workload(g)), "reach"))))


@query("flank_bound_violations", "SELECT 4 AS k, CAST(0 AS BIGINT) AS u WHERE FALSE")
def flank_bound(s: SparkSession, d: str) -> DataFrame:
    """Separator members with k or more vertices in their left flank, and separators of more than k members: none."""
    tree = cut(H.grouped(T.supply_dag(s, d)), "tree")
    out = []
    for k in (4, 10):
        sep = cut(R.k_separator(tree, k), "separator")
        wide = R.left_flank(tree, sep.select(F.col("graph_id").alias("graph_id"), F.col("v").alias("u"))).groupBy("u").agg(F.count("*").alias("n")).where(F.col("n") >= k).select(F.lit(k).alias("k"), "u")
        many = sep.groupBy("graph_id").agg(F.count("*").alias("n")).where(F.col("n") > k).select(F.lit(k).alias("k"), F.lit(-1).cast("long").alias("u"))
        out += [wide, many]
    return W.union(out)


@query("child_probe_geo", f"{ORDER3} SELECT p.v AS p, c.v AS target, c.child_rank AS x, CAST(ceil(c.child_rank / 5) AS BIGINT) AS groups FROM o p JOIN o c ON c.parent = p.v WHERE p.depth = 2")
def probe(s: SparkSession, d: str) -> DataFrame:
    g = T.geo_tree(s, d, 3)
    tree = cut(H.pure_tree(g), "tree")
    reach = cut(C.ancestors_of(g, W.workload(g)), "reach")
    of = tree.where("depth = 3").select(F.col("graph_id").alias("graph_id"), F.col("parent").alias("p"), F.col("v").alias("target"))
    return R.child_probe(tree, reach, of, 5).select("p", "target", F.col("x").cast("long").alias("x"), "groups")


query("recurse_bound_violations", "SELECT CAST(0 AS BIGINT) AS s, CAST(0 AS BIGINT) AS n WHERE FALSE")(
    lambda s, d: R.recurse_vertices(t := cut(H.grouped(T.catalog_dag(s, d)), "tree"), sep := cut(R.k_separator(t, 10), "separator"), t.join(sep, ["graph_id", "v"], "left_anti").select(F.col("graph_id").alias("graph_id"), F.col("v").alias("s"))).groupBy("s").agg(F.count("*").alias("n")).where(F.col("n") > t.count() // 10)
)

# ---- searches ----------------------------------------------------------------------------------------------------

query("search_lockstep_catalog", f"WITH e AS ({CATALOG}) SELECT DISTINCT dst AS target, dst AS found FROM e WHERE dst NOT IN (SELECT src FROM e)")(lambda s, d: lockstep.search(g := T.catalog_dag(s, d), W.workload(g), 5).select("target", "found"))
query("search_multibit_reference", f"WITH e AS ({CATALOG}) SELECT DISTINCT dst AS target, dst AS found FROM e WHERE dst NOT IN (SELECT src FROM e)")(lambda s, d: bulk.search(g := T.catalog_dag(s, d), W.workload(g), (5,), reference=True).select("target", "found"))


@query("executors_agree", f"WITH e AS ({CATALOG}) SELECT count(DISTINCT dst) AS same FROM e WHERE dst NOT IN (SELECT src FROM e)")
def executors_agree(s: SparkSession, d: str) -> DataFrame:
    """Targets for which the lock-step joins and the kernel count the same: all."""
    g = T.catalog_dag(s, d)
    a, b = bulk.search(g, W.workload(g), (5,)).drop("baseline_queries"), lockstep.search(g, W.workload(g), 5)
    return a.join(b, [c for c in b.columns]).agg(F.count("*").alias("same"))


K1_OF = ", path AS (SELECT v AS target, v, parent, child_rank AS cost FROM o WHERE v NOT IN (SELECT src FROM e) UNION ALL SELECT p.target, o.v, o.parent, p.cost + o.child_rank FROM path p JOIN o ON o.v = p.parent)"
K1, K1_3 = ORDER + K1_OF, ORDER3 + K1_OF
query("k1_cost_geo", f"{K1} SELECT target, CAST(cost AS INT) AS first_yes_queries, CAST(cost AS INT) AS any_yes_queries, CAST(cost AS INT) AS baseline_queries, CAST(cost AS INT) AS multi_bit_clicks FROM path WHERE parent IS NULL")(
    lambda s, d: W.leaf_costs(T.geo_tree(s, d), "geo", (1,)).select("target", "first_yes_queries", "any_yes_queries", "baseline_queries", "multi_bit_clicks")
)
query("descend_k1_geo", f"{K1_3} SELECT target, CAST(cost AS BIGINT) AS queries FROM path WHERE parent IS NULL")(
    lambda s, d: cut(C.ancestors_of(g := T.geo_tree(s, d, 3), W.workload(g)), "reach").join(H.pure_tree(g).select("graph_id", F.col("v").alias("u"), "child_rank"), ["graph_id", "u"]).groupBy("target").agg(F.sum("child_rank").alias("queries"))
)
query("smallgraph_cost", f"SELECT 1*{BIG}+CAST(r_regionkey AS BIGINT) AS target, 1 AS first_yes_queries, CAST(row_number() OVER (ORDER BY r_regionkey) AS INT) AS first_yes_tests FROM region")(lambda s, d: bulk.search(g := T.geo_tree(s, d, 1), W.workload(g), (10,)).select("target", "first_yes_queries", "first_yes_tests"))
query("equal_query_invariant", "SELECT CAST(0 AS BIGINT) AS target WHERE FALSE")(
    lambda s, d: bulk.search(g := T.supply_dag(s, d), W.workload(g), (1, 5)).where("first_yes_queries <> multi_bit_queries or first_yes_queries > any_yes_queries or found <> target or (k = 1 and (any_yes_queries <> first_yes_queries or baseline_queries <> first_yes_queries or multi_bit_clicks <> first_yes_queries))").select("target")
)
query("bound_violations", "SELECT 1 AS k, CAST(0 AS BIGINT) AS target WHERE FALSE")(lambda s, d: M.within_bound(bulk.search(g := T.catalog_dag(s, d), W.workload(g), (2, 5, 10)), g.vertices.count(), g.edges.groupBy("src").count().agg(F.max("count")).first()[0]).select("k", "target"))
query("search_policies_example")(W.policies)


@query("search_transcript_example", TC.tree_transcript_sql(T.supplier_tree_sql(), 4, 3))
def search_transcript(s: SparkSession, d: str) -> DataFrame:
    """The searches for every leaf of the suppliers' tree at k = 4, question by question with the answers."""
    g = DagFrame(cut(T.supplier_tree(s, d).edges, "edges"))
    flags = F.array_join(F.transform("flags", lambda b: F.when(b, "1").otherwise("0")), "").alias("flags")
    return bulk.transcript(g, W.workload(g), 4).select("target", "level", "step", "phase", "kind", F.array_join("asked", ",").alias("asked"), flags)


#: Averages and maxima over the customers by k, for first-yes, any-yes, clicks and tests, also at widths over those of the sweeps.
WIDTHS = (1, 2, 4, 5, 8, 23)
EXAMPLE_COSTS = f"{TC.tree_costs_sql(GEO3, WIDTHS, 3)}, {TALL} SELECT CAST(k AS INT) AS k, method, avg(cost) AS avg_cost, max(cost) AS max_cost FROM tall WHERE method <> 'naive_clicks' GROUP BY k, method"
query("example_costs", EXAMPLE_COSTS)(lambda s, d: M.tall(bulk.search(g := T.geo_tree(s, d, 3), W.workload(g), WIDTHS)).where("method not in ('naive_clicks', 'baseline')").groupBy("k", "method").agg(F.avg("cost").alias("avg_cost"), F.max("cost").alias("max_cost")))
query("method_savings")(lambda s, d: (t := cut(W.union(W.width_sweep(s, d, n) for n in W.GRAPHS), "sweep")) and M.improvement(t, "first_yes", "multi_bit_clicks").withColumn("pair", F.lit("clicks")).unionByName(M.improvement(t, "any_yes", "baseline").withColumn("pair", F.lit("one bit"))))
HUB = f"SELECT src AS target FROM e WHERE src >= 2 * {BIG} GROUP BY src ORDER BY count(*) DESC, src LIMIT 1"
query("fanout_case", f"{TC.tree_costs_sql(GEO3, (5,), 3, HUB)} SELECT target, (SELECT count(*) FROM e WHERE src = target) AS kids, CAST(5 AS INT) AS k, CAST(first_yes_queries AS INT) AS first_yes_queries, CAST(first_yes_tests AS INT) AS first_yes_tests, CAST(ceil((SELECT count(*) FROM e WHERE src = target) / 5) AS BIGINT) AS groups FROM costs")(W.fanout_case)


@query("search_with_votes")
def search_with_votes(s: SparkSession, d: str) -> DataFrame:
    """Share of the leaves that searches find, by the number of workers who vote on every answer, each right nine times in ten."""
    g = DagFrame(cut(T.catalog_dag(s, d).edges, "edges"))
    targets, shared = cut(W.workload(g), "targets"), bulk.prepared(g, bulk.ASK_ALL)
    right = F.avg((F.col("found") == F.col("target")).cast("int")).alias("found_share")
    return W.union(bulk.search(g, targets, (5,), votes=(w, 0.9), shared=shared).agg(right, F.avg("first_yes_queries").alias("avg_queries")).select(F.lit(w).alias("workers"), "found_share", "avg_queries") for w in (1, 3, 5, 9))


@query("exists_by_first_yes", f"WITH RECURSIVE {closure_sql(CATALOG, 'SELECT DISTINCT dst AS v FROM e WHERE dst NOT IN (SELECT src FROM e)')}, b AS (SELECT DISTINCT dst AS v FROM e WHERE src = 0 AND dst % 2 = 0) SELECT t.target, EXISTS (SELECT 1 FROM reach r JOIN b ON b.v = r.u WHERE r.target = t.target) AS any_yes FROM (SELECT DISTINCT target FROM reach) t")
def exists_by_first_yes(s: SparkSession, d: str) -> DataFrame:
    """Existence questions put to a first-yes oracle: the set in an arbitrary order; yes if it names any."""
    g = T.catalog_dag(s, d)
    targets = W.workload(g)
    asked = targets.join(g.edges.where("src = 0 and dst % 2 = 0").select("graph_id", F.col("dst").alias("v")), "graph_id").withColumn("query_id", F.lit(1))
    return O.exists_by_first_yes(cut(asked, "questions"), cut(C.ancestors_of(g, targets), "reach")).select("target", "any_yes")


query("synthetic_sweep")(W.table_sweep)
query("growth_synthetic")(lambda s, d: W.growth_synthetic(W.table_sweep(s, d)))
query("synthetic_trend_violations", "SELECT 'x' AS dial WHERE FALSE")(lambda s, d: W.trend_violations(W.table_sweep(s, d)))
query("synthetic_dfs_work")(lambda s, d: W.dfs_synthetic(s, sorted(rows := W.table_rows(s, d)), rows=rows))

ANSWERS = f"WITH RECURSIVE {closure_sql(CATALOG, 'SELECT DISTINCT dst AS v FROM e WHERE dst NOT IN (SELECT src FROM e)')}, q AS (SELECT t.target, b.v, row_number() OVER (PARTITION BY t.target ORDER BY b.v) AS pos FROM (SELECT DISTINCT target FROM reach) t, (SELECT DISTINCT dst AS v FROM e WHERE src = 0) b), h AS (SELECT q.*, EXISTS (SELECT 1 FROM reach r WHERE r.u = q.v AND r.target = q.target) AS hit FROM q)"


@query("oracle_three_answers", f"{ANSWERS} SELECT target, array_to_string(list(CASE WHEN hit THEN '1' ELSE '0' END ORDER BY pos), '') AS bits, bool_or(hit) AS any_yes, min(CASE WHEN hit THEN v END) AS first_yes FROM h GROUP BY target")
def three_answers(s: SparkSession, d: str) -> DataFrame:
    """The answers of the three oracles to one question (the root's children) for every leaf."""
    g = T.catalog_dag(s, d)
    targets = W.workload(g)
    asked = g.edges.where("src = 0").select(F.col("graph_id").alias("graph_id"), F.col("dst").alias("v"), F.row_number().over(Window.partitionBy("graph_id").orderBy("dst")).alias("pos"))
    q = cut(targets.join(asked, "graph_id").withColumn("query_id", F.lit(1)), "questions")
    reach = cut(C.ancestors_of(g, targets), "reach")
    bits = O.answer(q, reach, "multi_bit").select("target", F.array_join(F.transform("bits", lambda b: F.when(b, "1").otherwise("0")), "").alias("bits"))
    return bits.join(O.answer(q, reach, "any_yes").select("target", F.col("any").alias("any_yes")), "target").join(O.answer(q, reach, "first_yes").select("target", F.col("first").alias("first_yes")), "target")


query("bisect_cost_table", bisect.BISECT_SQL)(lambda s, d: bisect.bisect_of_orders(T.read(s, d, "orders")))
@query("click_cost", f"WITH RECURSIVE {closure_sql(CATALOG, f'SELECT DISTINCT dst AS v FROM e WHERE dst > 13*{BIG} AND dst < 14*{BIG}')} SELECT target, CAST(least(10, count(*) + 1) AS INT) AS clicks FROM reach WHERE u > 0 AND u < 13*{BIG} GROUP BY target")
def click_cost(s: SparkSession, d: str) -> DataFrame:
    """Clicks for a question of ten of which all inner ancestors but the root reach, by the SQL function."""
    views.register(s)
    g = T.catalog_dag(s, d)
    C.ancestors_of(g, g.vertices.where(f"v > 13*{BIG} and v < 14*{BIG}").select(F.col("graph_id").alias("graph_id"), F.col("v").alias("target"))).where(f"u > 0 and u < 13*{BIG}").createOrReplaceTempView("dag_reach")
    return s.sql("SELECT target, click_cost(10, n) AS clicks FROM (SELECT target, CAST(count(*) AS INT) AS n FROM dag_reach GROUP BY target)")


@query("levels_by_recursive_sql", f"WITH RECURSIVE {walk_sql(CATALOG)} SELECT v, CAST(level AS INT) AS level FROM lev")
def recursive_levels(s: SparkSession, d: str) -> DataFrame:
    views.register(s, edges=cut(T.catalog_dag(s, d).edges, "edges"))
    with views.recursion_of_any_size(s):
        return cut(s.sql(views.LEVELS_SQL), "levels")


EXPANDED = """WITH RECURSIVE o AS (SELECT o_custkey, list(o_orderkey ORDER BY o_orderkey) AS seq, arg_max(o_orderkey, (o_totalprice, -o_orderkey)) AS top FROM orders GROUP BY o_custkey),
w AS (SELECT o_custkey, seq, CAST(list_position(seq, top) AS BIGINT) AS rank, FALSE AS known, 0 AS step, CAST(NULL AS BIGINT[]) AS asked, FALSE AS answer FROM o
  UNION ALL SELECT o_custkey, CASE WHEN rank <= len(seq) // 2 THEN seq[1:len(seq) // 2] ELSE seq[len(seq) // 2 + 1:] END, CASE WHEN rank <= len(seq) // 2 THEN rank ELSE rank - len(seq) // 2 END, known OR rank <= len(seq) // 2, step + 1, seq[1:len(seq) // 2], rank <= len(seq) // 2 FROM w WHERE len(seq) > 1),
x AS (SELECT o_custkey, step, asked, answer FROM w WHERE step > 0 UNION ALL SELECT o_custkey, step + 1, seq, TRUE FROM w WHERE len(seq) = 1 AND NOT known)
SELECT o_custkey, CAST(step AS INT) AS step, array_to_string(asked, ',') AS asked, answer FROM x"""


@query("bisect_expanded", EXPANDED)
def bisect_expanded(s: SparkSession, d: str) -> DataFrame:
    """The halves asked until the dearest of a customer's orders is isolated among them, by key."""
    views.register(s)
    orders = T.read(s, d, "orders").groupBy("o_custkey").agg(F.sort_array(F.collect_list("o_orderkey")).alias("seq"), F.max_by("o_orderkey", F.struct("o_totalprice", -F.col("o_orderkey"))).alias("top"))
    orders.select("o_custkey", "seq", F.array_position("seq", F.col("top")).cast("int").alias("rank")).createOrReplaceTempView("dag_sequence")
    return s.sql("SELECT t.o_custkey, x.step, array_join(x.asked, ',') AS asked, x.answer FROM dag_sequence t, LATERAL expand_bisect(t.seq, t.rank, false) x")


# ---- noise, judges, hold-outs ------------------------------------------------------------------------------------

_X = "((query_id * 1000 + worker) % 2147483647)"
_H = f"(({_X} * 48271 + 23757) % 2147483647)"
HASH = f"((({_H} * {_H} + {_X}) % 2147483647) * 69621 + 3) % 2147483647"
query("majority_vote", f"WITH a AS (SELECT o_orderkey AS query_id, w.worker, CASE WHEN {HASH.replace('query_id', 'o_orderkey')} < 1932735282 THEN o_totalprice > 200000 ELSE NOT o_totalprice > 200000 END AS answer FROM orders, range(1, 6) w(worker)) SELECT query_id, 2 * count(*) FILTER (answer) > count(*) AS answer, count(*) AS votes FROM a GROUP BY query_id")(
    lambda s, d: O.majority(O.noisy(T.read(s, d, "orders").select(F.col("o_orderkey").alias("query_id"), (F.col("o_totalprice") > 200000).alias("answer")), 5, 0.9))
)
VOTE_SQL = """WITH w AS (SELECT CAST(2 * i + 1 AS INT) AS workers FROM range(0, 40) t(i)),
err AS (SELECT workers, (SELECT sum(exp(lgamma(workers + 1) - lgamma(i + 1) - lgamma(workers - i + 1)) * power(0.9, i) * power(0.1, workers - i)) FROM range(0, workers // 2 + 1) r(i)) AS error FROM w)
SELECT workers, round(error, 9) AS error, (SELECT min(workers) FROM err WHERE 1 - error >= 0.999) AS needed FROM err WHERE workers < 10"""
query("vote_error_by_workers", VOTE_SQL)(lambda s, d: s.createDataFrame([(w, O.vote_error(w, 0.9), O.workers_needed(0.9)) for w in (1, 3, 5, 7, 9)], "workers int, error double, needed int").withColumn("error", F.round("error", 9)))
query("answer_entropy", f"{ANSWERS}, f AS (SELECT target, min(CASE WHEN hit THEN v END) AS first_yes FROM h GROUP BY target), p AS (SELECT count(*) / (SELECT count(*) FROM f) AS p FROM f GROUP BY first_yes) SELECT round(-sum(p * log2(p)), 9) AS bits FROM p")(lambda s, d: O.answer_entropy(three_answers(s, d), "first_yes").select(F.round("bits", 9).alias("bits")))
HOLDOUT = f"WITH e AS ({T.doc_sql()}), one AS (SELECT dst AS z, min(src) AS truth FROM e GROUP BY dst HAVING count(*) = 1), leaf AS (SELECT * FROM one WHERE z NOT IN (SELECT src FROM e)), c AS (SELECT z, truth, ((z % 2147483648) * 48271 + 7) % 2147483647 AS h FROM leaf ORDER BY h, z LIMIT 30)"
query("holdout_cases", f"{HOLDOUT} SELECT CAST(row_number() OVER (ORDER BY h, z) AS INT) AS case_id, z, truth FROM c")(lambda s, d: flat(A.holdout_cases(T.doc_dag(s, d))))
query("holdout_detail")(W.insertion_detail)
query("assisted_summary")(W.insertion_summary)
query("assisted_human_always_right", f"{HOLDOUT} SELECT CAST(row_number() OVER (ORDER BY h, z) AS INT) AS case_id, truth AS found FROM c")(lambda s, d: A.holdout_detail(g := T.doc_dag(s, d), A.holdout_cases(g), A.HashNoiseJudge(), 5, ("human",)).select("case_id", "found"))


def knn_sql(k: int) -> str:
    """Nearest neighbours by cosine from the definition: means over what lies below an inner vertex, z left out."""
    cases = HOLDOUT.replace(T.doc_sql(), T.vector_sql())
    return f"""{cases}, cs AS MATERIALIZED (SELECT CAST(row_number() OVER (ORDER BY h, z) AS INT) AS case_id, z, truth FROM c),
  x AS MATERIALIZED (SELECT 73*{BIG}+vec_id AS v, unnest(generate_series(1, len(embedding))) AS i, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings),
  member AS MATERIALIZED (SELECT dst AS leaf, src AS a FROM e WHERE dst >= 73*{BIG} UNION ALL SELECT l.dst, u.src FROM e l JOIN e u ON u.dst = l.src WHERE l.dst >= 73*{BIG}),
  cand AS MATERIALIZED (SELECT cs.case_id, x.v, x.i, x.x FROM cs JOIN x ON x.v <> cs.z UNION ALL SELECT cs.case_id, m.a, x.i, avg(x.x) FROM cs JOIN member m ON m.leaf <> cs.z JOIN x ON x.v = m.leaf GROUP BY cs.case_id, m.a, x.i),
  cosine AS (SELECT d.case_id, d.v, sum(d.x * q.x) / (sqrt(sum(d.x * d.x)) * sqrt(sum(q.x * q.x))) AS cos FROM cand d JOIN cs ON cs.case_id = d.case_id JOIN x q ON q.v = cs.z AND q.i = d.i GROUP BY d.case_id, d.v),
  top AS (SELECT *, row_number() OVER (PARTITION BY case_id ORDER BY round(cos, 9) DESC, v) AS r FROM cosine)
  SELECT cs.case_id, cs.truth, bool_or(top.v = cs.truth) AS success, CAST({k} AS INT) AS tests FROM top JOIN cs USING (case_id) WHERE r <= {k} GROUP BY cs.case_id, cs.truth"""


for _k in (1, 10, 100):
    query(f"vector_knn_{_k}", knn_sql(_k))(lambda s, d, k=_k: W.neighbours(s, d, k))

# ---- synthetic graphs --------------------------------------------------------------------------------------------

query("synthetic_shape", "SELECT * FROM (VALUES (0, 1), (1, 10), (2, 90), (3, 810), (4, 89)) t(level, n)")(lambda s, d: L.levels(S.synthetic_dag(s, 1000, 10, 0.1)).groupBy("level").agg(F.count("*").cast("int").alias("n")))
query("synthetic_violations", "SELECT 'x' AS kind, 1 AS n WHERE FALSE")(lambda s, d: violations(S.synthetic_dag(s, 3000, 10, 0.3)).select("kind", "n"))
#: Out-degrees of the synthetic graph over the parts, d = 10 and r = 0.3: from the sizes of its levels and the places of the rows.
OUT_DEGREES = """WITH RECURSIVE c AS (SELECT count(*) + 1 AS n FROM part),
lv AS (SELECT 0 AS level, CAST(0 AS BIGINT) AS start, CAST(1 AS BIGINT) AS size UNION ALL SELECT level + 1, start + size, least(CASE WHEN level = 0 THEN 10 ELSE size * 7 END, n - start - size) FROM lv, c WHERE start + size < n),
v AS (SELECT row_number() OVER (ORDER BY p_partkey) AS v FROM part UNION ALL SELECT 0),
x AS (SELECT v.v, v.v - a.start AS j, b.size FROM v JOIN lv a ON v.v >= a.start AND v.v < a.start + a.size JOIN lv b ON b.level = a.level + 1),
o AS (SELECT v, size, CASE WHEN v = 0 THEN size ELSE greatest(least(size - j * 7, 7), 0) END AS own FROM x)
SELECT CAST(own + CASE WHEN v = 0 THEN 0 ELSE least(3, size - own) END AS INT) AS d, CAST(count(*) AS INT) AS n FROM o WHERE own > 0 GROUP BY 1"""


@query("synthetic_out_degrees", OUT_DEGREES)
def out_degrees(s: SparkSession, d: str) -> DataFrame:
    n, rows = S.numbered_rows(s, d, "part")
    return S.synthetic_dag(s, n, 10, 0.3, rows=rows).edges.groupBy("src").agg(F.count("*").cast("int").alias("d")).groupBy("d").agg(F.count("*").cast("int").alias("n"))

# ---- the surrounding operators -----------------------------------------------------------------------------------

query("session_windows", ST.SESSION_SQL)(lambda s, d: ST.session_windows(T.read(s, d, "events")))
query("sliding_rate", "WITH e AS (SELECT user_id, ts, time_bucket(INTERVAL 15 MINUTE, ts) AS b FROM events), x AS (SELECT user_id, b - i.i * INTERVAL 15 MINUTE AS start FROM e, range(0, 4) i(i)) SELECT start, user_id, count(*) AS n FROM x GROUP BY start, user_id")(lambda s, d: ST.sliding_rate(T.read(s, d, "events")))
query("cube_of_orders", "SELECT o_orderstatus, o_orderpriority, count(*) AS n, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")(lambda s, d: T.read(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.countDistinct("o_custkey").alias("customers")))
query("rollup_of_parts", "SELECT p_brand, p_type, count(*) AS n, max(p_size) AS largest FROM part GROUP BY ROLLUP (p_brand, p_type)")(lambda s, d: T.read(s, d, "part").rollup("p_brand", "p_type").agg(F.count("*").alias("n"), F.max("p_size").alias("largest")))
query("pivot_of_events", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY user_id")(lambda s, d: T.read(s, d, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "click").alias("click"), F.count_if(F.col("event_type") == "view").alias("view")))
query("asof_last_view", "SELECT l.event_id, (SELECT arg_max(r.event_id, (r.ts, r.event_id)) FROM events r WHERE r.user_id = l.user_id AND r.event_type = 'view' AND r.ts <= l.ts) AS asof_view_id FROM events l WHERE l.event_type = 'click'")(
    lambda s, d: J.asof_join((e := T.read(s, d, "events")).where("event_type = 'click'").select("event_id", "user_id", "ts"), e.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("event_id").alias("view_id")), "user_id", "ts", "ts", "view_id").select("event_id", "asof_view_id")
)
query("range_join_sizes", "SELECT p.p_partkey, n.n_nationkey FROM part p JOIN nation n ON p.p_size >= n.n_nationkey * 2 AND p.p_size < n.n_nationkey * 2 + 3")(
    lambda s, d: J.range_join(T.read(s, d, "part").select("p_partkey", F.col("p_size").cast("long").alias("at"), F.lit(1).alias("key")), T.read(s, d, "nation").select("n_nationkey", F.lit(1).alias("key"), (F.col("n_nationkey") * 2).cast("long").alias("start"), (F.col("n_nationkey") * 2 + 3).cast("long").alias("end")), "key", "at", "start", "end", 4).select("p_partkey", "n_nationkey")
)
query("top_customers_by_nation", "SELECT c_nationkey, c_custkey FROM customer QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) <= 3")(lambda s, d: J.first_of_each(T.read(s, d, "customer"), ["c_nationkey"], [F.col("c_acctbal").desc(), F.col("c_custkey")], 3).select("c_nationkey", "c_custkey"))
query("salted_lines_by_part", "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")(lambda s, d: J.salted_join(T.read(s, d, "lineitem").select(F.col("l_partkey").alias("p_partkey")), T.read(s, d, "part").select("p_partkey", "p_brand"), "p_partkey").groupBy("p_brand").agg(F.count("*").alias("n")))
query("json_props", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")(lambda s, d: T.read(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")))
query("set_operations", "(SELECT o_custkey AS k FROM orders EXCEPT SELECT c_custkey FROM customer WHERE c_acctbal < 0) INTERSECT SELECT c_custkey FROM customer WHERE c_nationkey < 10")(
    lambda s, d: (c := T.read(s, d, "customer")) and T.read(s, d, "orders").select(F.col("o_custkey").alias("k")).subtract(c.where("c_acctbal < 0").select("c_custkey")).intersect(c.where("c_nationkey < 10").select("c_custkey"))
)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First-yes search for every leaf of the catalogue at k = 5: one row of metrics for each."""
    g = T.catalog_dag(spark, sf_dir)
    return bulk.search(g, W.workload(g), (5,))
