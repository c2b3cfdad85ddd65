"""Searches for all leaves of pure trees, counted as columns: every level of recursion is one pass over arrays.

On a tree what reaches a target are its ancestors. So the star is the deepest separator member above it, nothing else of
its flank reaches it, and one child of the star does. Subtrees of at most UNIT vertices are units: as long as a k-th of a
subgraph is no less than its largest unit, nothing in a unit is chosen, so the plan above needs the units' sizes alone.
Searches go on in every unit apart, or in a whole subgraph where units got too large for it.
"""

from __future__ import annotations

from collections.abc import Iterator
from types import SimpleNamespace
from typing import Any

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagprobe.io import lineage
from dagprobe.io.lineage import cut
from dagprobe.metrics.cost import bisect_cost
from dagprobe.model.graph import DagFrame
from dagprobe.order.kernels import LocalDag
from dagprobe.search.bulk import KERNEL_EDGES, SCHEMA
from dagprobe.search.kernel import NAMES, Searcher, baseline_star_cost

POLICY = "skip_known_singleton"
#: Vertices of a unit at most, and of the units that one task takes together (about).
UNIT, TOGETHER = 20_000, 25_000
#: Rows of a side of a join that is broadcast, at most.
SENT = 100_000
#: Rows that the plan above the units gives out at once.
PIECE = 50_000
#: A separator's shape is told by one 64-bit number up to this width.
WIDEST = 15
BASE = ", ".join(f"b{i} long" for i in range(10))


def halving(k: int) -> np.ndarray:
    """[known][length][rank]: existence questions."""
    return np.array([[[bisect_cost(n, r, known) if 0 < r <= n else 0 for r in range(k + 1)] for n in range(k + 1)] for known in (False, True)])


def first_costs(length, rank, yes, bis) -> np.ndarray:
    """Rows of the nine costs of a sequence asked for its first yes; alone, it is not asked."""
    one = np.ones_like(length)
    n = bis[0][length, rank]
    return np.where(length == 1, 0, np.stack([one, one, rank, n, n, rank, one, np.minimum(length, yes + 1), length]))


def group_costs(x, kids, k: int, bis) -> np.ndarray:
    """Rows of the nine costs of asking children in groups of k, the x-th of which alone reaches, and the earlier method's."""
    missed = (x - 1) // k
    group = np.minimum(k, kids - missed * k)
    more = missed + 1 + np.where(group == 1, 0, bis[1][group, x - missed * k])
    return np.stack([missed + 1, missed + 1, x, more, more, x, missed + 1, missed + np.minimum(group, 2), missed * k + group, more])


def earlier_costs(code: int, m: int, base: int) -> list[int]:
    """The earlier one-bit method's questions for each star, from the members' parents by post (the last has none)."""
    up = [code // base**i % base for i in range(m - 1)] + [-1]
    kids: list[list[int]] = [[] for _ in up]
    for v, p in enumerate(up[:-1]):
        kids[p].append(v)
    pre, stack = [0] * m, [m - 1]
    for i in range(m):
        v = stack.pop()
        pre[v] = i
        stack += reversed(kids[v])
    tree, out = SimpleNamespace(pre=pre, parent=up), []
    for v in range(m):
        above, x = set(), v
        while x >= 0:
            above.add(x)
            x = up[x]
        out.append(baseline_star_cost(tree, list(range(m)), above, POLICY))
    return out


def within(start: np.ndarray) -> np.ndarray:
    """Places from 0 in runs that begin where `start` holds."""
    at = np.arange(len(start))
    return at - np.maximum.accumulate(np.where(start, at, 0))


def forest_costs(ids: np.ndarray, parent: np.ndarray, depth: np.ndarray, k: int, known: dict) -> tuple[np.ndarray, np.ndarray]:
    """For every vertex of a forest (parents by position, -1 at roots; rows by depth): ten rows of costs and the levels, right for
    leaves. known: the earlier method's costs by shape, kept from call to call."""
    n = len(ids)
    cost, levels, bis = np.zeros((10, n), np.int32), np.zeros(n, np.int32), halving(k)
    leaf = np.ones(n, bool)
    leaf[parent[parent >= 0]] = False
    here, par, level = np.arange(n), parent.copy(), 0
    while len(here):
        level += 1
        m, name, deep = len(here), ids[here], depth[here]
        cuts = np.flatnonzero(np.r_[True, deep[1:] != deep[:-1], True])
        steps = [slice(a, b) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
        top = par < 0
        up = np.where(top, np.arange(m), par)  # roots stand above themselves
        size = np.ones(m, np.int64)
        for s in reversed(steps):
            x = ~top[s]
            np.add.at(size, par[s][x], size[s][x])
        order = np.lexsort((name, -size, par))
        start = np.r_[True, par[order][1:] != par[order][:-1]] | top[order]
        rank, off = np.empty(m, np.int64), np.empty(m, np.int64)
        place = within(start)
        rank[order] = place + 1
        total = np.cumsum(size[order]) - size[order]
        off[order] = total - total[np.arange(m) - place] + 1
        rank[top], off[top] = 0, 1
        kids = np.bincount(par[~top], minlength=m)
        root, pre, low, lefts = np.arange(m), off.copy(), np.zeros(m, np.int64), np.maximum(rank - 1, 0)
        for s in steps:
            u, x = up[s], ~top[s]
            root[s] = np.where(x, root[u], root[s])
            pre[s] += np.where(x, pre[u], 0)
            low[s] = np.where(x, low[u] + 1, 0)
            lefts[s] += np.where(x, lefts[u], 0)
        many = size[root]
        post = pre + size - 1 - low
        rest, chosen, limit = np.ones(m, np.int64), top.copy(), many // k
        for s in reversed(steps):
            chosen[s] |= rest[s] > limit[s]
            x = ~chosen[s]
            np.add.at(rest, par[s][x], rest[s][x])
        small = many <= k
        chosen |= small  # small graphs are asked whole
        star, child, yes = np.arange(m), np.full(m, -1), chosen.astype(np.int64)
        for s in steps:
            u, x = up[s], ~top[s]
            star[s] = np.where(chosen[s], star[s], star[u])
            child[s] = np.where(chosen[s], -1, np.where(chosen[u], np.arange(s.start, s.stop), child[u]))
            yes[s] += np.where(x, yes[u], 0)
        # Members by post in each subgraph, and the shape of their tree.
        members = np.flatnonzero(chosen)
        members = members[np.lexsort((post[members], root[members]))]
        start = np.r_[True, root[members][1:] != root[members][:-1]]
        place = within(start)
        at = np.full(m, -1)
        at[members] = place
        owner = np.cumsum(start) - 1
        length = np.bincount(owner)
        above = np.where(top[members], 0, at[star[up[members]]])
        power = (k + 1) ** np.arange(k + 1, dtype=np.int64)[place] if k <= WIDEST else None
        code = np.zeros(len(length), np.int64)
        np.add.at(code, owner, np.where(top[members], 0, above * power))
        shapes, which = np.unique(np.stack([length, code]), axis=1, return_inverse=True)
        table = np.zeros((shapes.shape[1], k + 1), np.int32)
        for i, (c, shape) in enumerate(shapes.T.tolist()):
            if (k, c, shape) not in known:
                known[k, c, shape] = earlier_costs(shape, c, k + 1)
            table[i, :c] = known[k, c, shape]
        earlier = np.zeros(m, np.int32)
        earlier[members] = table[np.ravel(which)[owner], place]
        sep = np.zeros(m, np.int64)
        sep[members] = length[owner]

        done = np.flatnonzero(small & leaf[here])
        cost[:9, here[done]] += first_costs(many[done], at[done] + 1, yes[done], bis)
        cost[9, here[done]] += earlier[done]
        levels[here[done]] = level
        on = np.flatnonzero(~small & leaf[here])
        s, c = star[on], child[on]
        cost[:9, here[on]] += first_costs(sep[s], at[s] + 1, yes[on], bis)
        flank = lefts[s] + 1
        asked = first_costs(flank, flank, np.ones_like(flank), bis)
        cost[:9, here[on]] += asked
        cost[:, here[on]] += group_costs(rank[c], kids[s], k, bis)
        cost[9, here[on]] += earlier[s] + asked[3]
        stay = np.flatnonzero(child >= 0)
        moved = np.full(m, -1)
        moved[stay] = np.arange(len(stay))
        par = np.where(child[stay] == stay, -1, moved[up[stay]])
        here = here[stay]
    return cost, levels


class TopSearcher(Searcher):
    """Plans above the units: vertices over UNIT, weighing what their units below them weigh too. Its walks end at a unit, or at a
    subgraph whose k-th part is smaller than a unit of it."""

    def __init__(self, pairs, root: int, k: int, units: dict[int, tuple[np.ndarray, np.ndarray]]):
        self.units, self.most = units, {p: int(sizes[0]) for p, (sizes, _) in units.items()}
        super().__init__(LocalDag.of(pairs, root, {p: 1 + int(sizes.sum()) for p, (sizes, _) in units.items()}, list(units)), k, "base", None)

    def check(self, dag: LocalDag) -> None:
        """Units may be fewer than k below one vertex: what they are too large for is not searched here."""

    def stops(self, node) -> bool:
        return node.n <= self.k or max((self.most.get(v, 0) for v in node.dag.ids), default=0) > node.n // self.k

    def under(self, node, s: int) -> int:
        return len(self.units[node.dag.ids[s]][0]) if node.dag.ids[s] in self.units else 0

    def rank(self, node, s: int, v: int) -> int:
        sizes, names = self.units.get(node.dag.ids[s], (np.empty(0, np.int64),) * 2)
        size, name = node.tree.size[v], node.dag.ids[v]
        return node.tree.rank[v] + int(((sizes > size) | ((sizes == size) & (names < name))).sum())

    def units_of(self, p: int):
        """sub (None: each unit apart), its vertices with their parents, costs, levels of the units below p, by size, then id."""
        cost, (node, s), level = self.walk(self.ancestors(p), POLICY, False, p)
        sizes, names = self.units[p]
        if s < 0:
            t, ids = node.tree, node.dag.ids
            return ids[node.dag.root], [(ids[v], ids[t.parent[v]] if t.parent[v] >= 0 else None) for v in range(len(ids))], np.repeat(np.array(cost)[:, None], len(sizes), 1), level
        t, ids = node.tree, node.dag.ids
        x = np.arange(1, len(sizes) + 1)
        for v in node.kids[s]:
            x += (sizes < t.size[v]) | ((sizes == t.size[v]) & (names > ids[v]))
        each = group_costs(x, np.full(len(x), len(sizes) + len(node.kids[s])), self.k, halving(self.k))
        return None, [], np.array(cost)[:, None] + each, level + 1


def side(df: DataFrame, rows: int) -> DataFrame:
    """A side of a join by the rows that it has: broadcast or shuffled. Left to the planner, which knows sizes on disk or in a
    shuffle, a side of few bytes a row goes through the driver with millions of rows."""
    return F.broadcast(df) if rows <= SENT else lineage.apart(df)


def layers(g: DagFrame) -> tuple[list[DataFrame], list[int]]:
    """v, parent by depth, from the root down, and how many there are."""
    out = [cut(g.roots().select("v", F.lit(None).cast("long").alias("parent")), "layer")]
    many = [out[0].count()]
    while True:
        down = g.edges.join(side(out[-1].select(F.col("v").alias("src")), many[-1]), "src").select(F.col("dst").alias("v"), F.col("src").alias("parent"))
        down = cut(down, "layer")
        n = down.count()
        if not n:
            return out, many
        out.append(down)
        many.append(n)


def search(g: DagFrame, ks=(5,), unit: int = UNIT, together: int = TOGETHER) -> DataFrame:
    """The rows of search.bulk for all leaves of one pure tree, whatever its size; what stands over the units, and the units
    themselves, may be KERNEL_EDGES at most."""
    spark, ks = g.edges.sparkSession, [int(k) for k in ks]
    if max(ks) > WIDEST:
        raise ValueError(f"widths over {WIDEST} are for search.bulk")
    g = DagFrame(cut(g.edges, "edges"))
    name = g.edges.select("graph_id").first()[0]
    tree, many = layers(g)
    sized, below = [], None
    for layer, n in zip(reversed(tree), reversed(many), strict=True):
        here = layer.withColumn("size", F.lit(1).cast("long")) if below is None else layer.join(side(below, n), "v", "left").select("v", "parent", (1 + F.coalesce("add", F.lit(0))).alias("size"))
        sized.append(cut(here, "sized"))
        below = sized[-1].groupBy(F.col("parent").alias("v")).agg(F.sum("size").alias("add"))
    sized.reverse()
    # Units begin where sizes fall to `unit`; their vertices are dealt out by unit.
    parts, begins, tops, above = [], [], [], None
    for d, layer in enumerate(sized):
        begin = layer.where(F.col("size") <= unit)
        if d:
            large = sized[d - 1].where(F.col("size") > unit).select(F.col("v").alias("parent"))
            begin = begin.join(side(large, large.count()), "parent", "left_semi")
        begins.append(begin.select("v", "parent", "size"))
        tops.append(layer.where(F.col("size") > unit).select("v", "parent"))
        own = begin.select(F.col("v").alias("unit"), "v", "parent", F.lit(d).alias("depth"))
        if above is not None:
            own = own.unionByName(layer.join(side(above.select("unit", F.col("v").alias("parent")), above.count()), "parent").select("unit", "v", "parent", F.lit(d).alias("depth")))
        above = cut(own, "units")
        parts.append(above)

    def all_of(frames):
        out = frames[0]
        for f in frames[1:]:
            out = out.unionByName(f)
        return out

    vertices, units = all_of(parts), cut(all_of(begins), "begins")
    top = [(r["v"], r["parent"]) for r in all_of(tops).limit(KERNEL_EDGES + 1).collect()]
    if len(top) + units.limit(KERNEL_EDGES + 1).count() > KERNEL_EDGES:
        raise ValueError(f"over {KERNEL_EDGES} units, or vertices over them: take larger units")
    zero = [F.lit(0).cast("long").alias(f"b{i}") for i in range(10)]
    if not top:
        plan = units.select(F.explode(F.array(*map(F.lit, ks))).alias("k"), F.col("v").alias("unit"), F.lit(None).cast("long").alias("sub"), F.lit(None).cast("long").alias("v"), F.lit(None).cast("long").alias("parent"), F.lit(0).alias("level"), *zero)
    else:
        pairs, root, most = [(p, v) for v, p in top if p is not None], next(v for v, p in top if p is None), PIECE

        def planned(key: tuple[Any, ...], batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            """In pieces: all units with their costs at once take more than a task's share of memory."""
            parent, size, v = (np.concatenate(x) for x in zip(*(tuple(rows[c].to_numpy(np.int64) for c in ("parent", "size", "v")) for rows in batches), strict=True))
            order = np.lexsort((v, -size, parent))
            parent, size, v = parent[order], size[order], v[order]
            begin = np.flatnonzero(np.r_[True, parent[1:] != parent[:-1]])
            by = dict(zip(parent[begin].tolist(), zip(np.split(size, begin[1:]), np.split(v, begin[1:]), strict=True), strict=True))
            searcher, seen = TopSearcher(pairs, root, int(key[0]), by), set()

            def piece(rows: dict, cost: np.ndarray, level: int) -> pd.DataFrame:
                out = pd.DataFrame({c: pd.array(rows[c], "Int64") if c in rows else pd.array([None] * cost.shape[1], "Int64") for c in ("unit", "sub", "v", "parent")})
                out.insert(0, "k", int(key[0]))
                return out.assign(level=level, **{f"b{i}": x for i, x in enumerate(cost)})

            for p, (_, names) in by.items():
                sub, inner, cost, level = searcher.units_of(p)
                for i in range(0, len(names), most):
                    here = names[i : i + most]
                    yield piece({"unit": here} | ({} if sub is None else {"sub": [sub] * len(here), "parent": [p] * len(here)}), cost[:, i : i + most], level)
                if sub is not None and sub not in seen:
                    seen.add(sub)
                    for i in range(0, len(inner), most):
                        here = inner[i : i + most]
                        yield piece({"sub": [sub] * len(here), "v": [v for v, _ in here], "parent": [u for _, u in here]}, np.repeat(cost[:, :1], len(here), 1), level)

        plan = units.withColumn("k", F.explode(F.array(*map(F.lit, ks)))).groupBy("k").applyInPandas(planned, f"k int, unit long, sub long, v long, parent long, level int, {BASE}")
    plan = cut(plan, "plan")
    columns = [c.split()[0] for c in SCHEMA.split(", ")]

    def costs_of(rows: pd.DataFrame, k: int, base: np.ndarray, level: np.ndarray, known: dict) -> pd.DataFrame:
        """rows by depth, and for each what its unit's searches have cost so far."""
        v = rows["v"].to_numpy(np.int64)
        up = rows["parent"].fillna(-1).to_numpy(np.int64)
        order = np.argsort(v)
        at = np.minimum(np.searchsorted(v[order], up), len(v) - 1)
        par = np.where(v[order][at] == up, order[at], -1)
        cost, levels = forest_costs(v, par, rows["depth"].to_numpy(), k, known)
        leaf = np.ones(len(v), bool)
        leaf[par[par >= 0]] = False
        if "inner" in rows:  # above units, where what is below may have been cut off
            leaf &= ~rows["inner"].to_numpy(bool)
        out = pd.DataFrame((cost[:, leaf] + base[:, leaf]).astype(np.int32).T, columns=NAMES)
        return out.assign(graph_id=name, k=k, target=v[leaf], found=v[leaf], levels=(levels + level)[leaf])[columns]

    def apart(key, rows: pd.DataFrame, plans: pd.DataFrame) -> pd.DataFrame:
        if not len(rows) or not len(plans):
            return pd.DataFrame(columns=columns)
        rows, known, out = rows.sort_values("depth", kind="stable"), {}, []
        for k, mine in plans.groupby("k"):
            mine = mine.set_index("unit").loc[rows["unit"].unique()] if len(mine) == rows["unit"].nunique() else mine.set_index("unit")
            here = rows[rows["unit"].isin(mine.index)]
            at = mine.index.get_indexer(here["unit"])
            out.append(costs_of(here, int(k), mine[[f"b{i}" for i in range(10)]].to_numpy()[at].T, mine["level"].to_numpy()[at], known))
        return pd.concat(out, ignore_index=True)

    def whole(key, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("depth", kind="stable")
        return costs_of(rows, int(key[0]), rows[[f"b{i}" for i in range(10)]].to_numpy().T, rows["level"].to_numpy(), {})

    buckets = max(1, -(-sum(many) // together))
    bucket = F.pmod(F.xxhash64("unit"), F.lit(buckets)).alias("bucket")
    one = plan.where("sub is null").select("k", "unit", "level", *[f"b{i}" for i in range(10)], bucket)
    # About four buckets a task, whatever the session's partitions are: a task sorts what it takes.
    tasks = -(-buckets // 4)
    dealt = vertices.select("unit", "v", "parent", "depth", bucket).repartition(tasks, "bucket")
    out = dealt.groupBy("bucket").cogroup(one.repartition(tasks, "bucket").groupBy("bucket")).applyInPandas(apart, SCHEMA)
    rest = plan.where("sub is not null")
    if not rest.limit(1).count():
        return out
    base = [f"b{i}" for i in range(10)]
    deep = spark.createDataFrame([(v, d) for v, d in depths_of(top).items()], "v long, depth int") if top else None
    inner = rest.where("unit is null").select("k", "sub", "v", "parent", "level", *base).join(F.broadcast(deep), "v").withColumn("inner", F.lit(True))
    held = vertices.join(rest.where("unit is not null").select("k", "unit", "sub", "level", *base), "unit").select("k", "sub", "v", "parent", "depth", "level", *base, F.lit(False).alias("inner"))
    return out.unionByName(held.unionByName(inner.select(*held.columns)).groupBy("k", "sub").applyInPandas(whole, SCHEMA))


def depths_of(top) -> dict[int, int]:
    up, out = dict(top), {}
    for v in up:
        d, x = 0, v
        while up[x] is not None:
            d, x = d + 1, up[x]
        out[v] = d
    return out
