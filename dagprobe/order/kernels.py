"""Heavy depth-first search of one graph in one task: the three ways of keeping the white-reach counts.

The search enters the white out-neighbour of the stack's top that reaches most white vertices (ties: smaller id).
Vertices are positions 0..n-1 in ascending order of id. A vertex may weigh more than one: that is how a whole subtree
behind a bridge stands in for itself when the components of a graph are searched apart.
"""

from __future__ import annotations

import heapq
import random
from dataclasses import dataclass, field
from itertools import pairwise

import numpy as np


@dataclass
class LocalDag:
    ids: list[int]
    out: list[list[int]]
    root: int = 0
    weight: list[int] = field(default_factory=list)

    @classmethod
    def of(cls, pairs, root: int | None = None, weight: dict[int, int] | None = None, vertices=()) -> LocalDag:
        ids = sorted({x for p in pairs for x in p} | set(vertices) | ({root} if root is not None else set()))
        at = {v: i for i, v in enumerate(ids)}
        out: list[list[int]] = [[] for _ in ids]
        below = set()
        for u, v in sorted(pairs):
            out[at[u]].append(at[v])
            below.add(v)
        top = root if root is not None else next(v for v in ids if v not in below)
        return cls(ids, out, at[top], [1] * len(ids) if not weight else [weight.get(v, 1) for v in ids])

    @classmethod
    def of_arrays(cls, src: np.ndarray, dst: np.ndarray, root: int) -> LocalDag:
        """`of` for the ends of edges as arrays: no pairs are made, and leaves share one empty list (no list of `out` is ever changed)."""
        ids = np.unique(np.concatenate([src, dst, np.array([root], np.int64)]))
        order = np.lexsort((dst, src))
        ends = np.searchsorted(ids, dst[order]).tolist()
        starts = np.searchsorted(src[order], ids).tolist() + [len(ends)]
        none: list[int] = []
        out = [ends[a:b] if a < b else none for a, b in pairwise(starts)]
        return cls(ids.tolist(), out, int(np.searchsorted(ids, root)), [1] * len(ids))

    @property
    def back(self) -> list[list[int]]:
        into: list[list[int]] = [[] for _ in self.ids]
        for u, vs in enumerate(self.out):
            for v in vs:
                into[v].append(u)
        return into


@dataclass
class Tree:
    """parent (-1 at the root), child_rank (1-based), pre and post (1-based, by weight), size (by weight), depth; order of discovery."""

    dag: LocalDag
    parent: list[int]
    rank: list[int]
    pre: list[int]
    post: list[int]
    size: list[int]
    depth: list[int]
    order: list[int]
    work: dict[str, int]

    def children(self) -> list[list[int]]:
        kids: list[list[int]] = [[] for _ in self.parent]
        for v in self.order:
            if self.parent[v] >= 0:
                kids[self.parent[v]].append(v)
        return kids


def upward(into: list[list[int]], v: int, work: dict[str, int]) -> list[int]:
    """All vertices that reach v over the given in-neighbours, v included."""
    out, i = [v], 0
    seen = {v}
    for x in out:
        i += len(into[x])
        for u in into[x]:
            if u not in seen:
                seen.add(u)
                out.append(u)
    work["edges"] += i
    return out


def bridges_of(dag: LocalDag) -> set[tuple[int, int]]:
    """Edges whose removal cuts the underlying undirected graph, by low numbers over an iterative search."""
    n = len(dag.ids)
    near: list[list[tuple[int, int]]] = [[] for _ in range(n)]
    edges = [(u, v) for u, vs in enumerate(dag.out) for v in vs]
    for e, (u, v) in enumerate(edges):
        near[u].append((v, e))
        near[v].append((u, e))
    seen, low, found, clock = [0] * n, [0] * n, set(), 0
    for start in [dag.root]:
        stack = [(start, -1, iter(near[start]))]
        clock += 1
        seen[start] = low[start] = clock
        while stack:
            u, came, rest = stack[-1]
            for v, e in rest:
                if e == came:
                    continue
                if seen[v]:
                    low[u] = min(low[u], seen[v])
                else:
                    clock += 1
                    seen[v] = low[v] = clock
                    stack.append((v, e, iter(near[v])))
                    break
            else:
                stack.pop()
                if stack:
                    p = stack[-1][0]
                    low[p] = min(low[p], low[u])
                    if low[u] > seen[p]:
                        found.add(edges[came])
    return found


def components_of(dag: LocalDag, bridges: set[tuple[int, int]]) -> list[int]:
    """Component of each vertex, named by its entry (the root, or the far end of the bridge that leads in)."""
    comp, stack = [-1] * len(dag.ids), [(dag.root, dag.root)]
    while stack:
        v, c = stack.pop()
        if comp[v] >= 0:
            continue
        comp[v] = c
        for w in dag.out[v]:
            if comp[w] < 0:
                stack.append((w, w if (v, w) in bridges else c))
    return comp


def reach_counts(dag: LocalDag, work: dict[str, int] | None = None) -> list[int]:
    """Weight that each vertex reaches, itself included."""
    work = work if work is not None else {"edges": 0}
    into, count = dag.back, [0] * len(dag.ids)
    for v in range(len(dag.ids)):
        for x in upward(into, v, work):
            count[x] += dag.weight[v]
    return count


@dataclass
class Split:
    """A graph cut at its bridges: the component of each vertex, named by its entry vertex; out-neighbours inside the component;
    those behind bridges, by weight reached, then id; in-neighbours inside; whether a component has one vertex."""

    comp: list[int]
    inner: list[list[int]]
    outer: list[list[int]]
    into: list[list[int]]
    alone: list[bool]
    reach: list[int]  # by component rules, exact at the start


def split_at_bridges(dag: LocalDag, work: dict[str, int], seed: int = 1) -> Split:
    """Bridges by random words: each edge off a breadth-first tree puts one on both its ends, and a tree edge is a bridge where
    all words below it cancel out (a false one once in 2^64). Entry vertices reach just their subtree of that tree, so one pass
    upwards gives what lies behind every bridge; what a vertex reaches inside is counted in its component alone."""
    n, out = len(dag.ids), dag.out
    parent, order = [-1] * n, [dag.root]
    word, draw = [0] * n, random.Random(seed).getrandbits
    seen = [False] * n
    seen[dag.root] = True
    for u in order:
        for v in out[u]:
            if seen[v]:
                w = draw(64)
                word[u] ^= w
                word[v] ^= w
            else:
                seen[v] = True
                parent[v] = u
                order.append(v)
    size = list(dag.weight)
    for v in reversed(order):
        p = parent[v]
        if p >= 0:
            word[p] ^= word[v]
            size[p] += size[v]
    comp = [0] * n
    members = [0] * n
    for v in order:
        comp[v] = v if parent[v] < 0 or not word[v] else comp[parent[v]]
        members[comp[v]] += 1
    alone = [members[comp[v]] == 1 for v in range(n)]
    none: list[int] = []  # of all that stand alone, and never changed
    inner: list[list[int]] = [none if x else [] for x in alone]
    outer: list[list[int]] = [none if x else [] for x in alone]
    into: list[list[int]] = [none if x else [] for x in alone]
    mass = list(dag.weight)
    for u in range(n):
        if not out[u]:
            continue
        if alone[u]:  # every way out is a bridge
            outer[u] = sorted(out[u], key=lambda v: (-size[v], v)) if len(out[u]) > 1 else out[u]
            continue
        c = comp[u]
        for v in out[u]:
            if comp[v] == c:
                inner[u].append(v)
                into[v].append(u)
            else:
                outer[u].append(v)
                mass[u] += size[v]
        if len(outer[u]) > 1:
            outer[u].sort(key=lambda v: (-size[v], v))
    work["edges"] += 2 * sum(map(len, out))
    reach = [size[v] if alone[v] else 0 for v in range(n)]
    for v in range(n):
        if not alone[v]:
            for x in upward(into, v, work):
                reach[x] += mass[v]
    return Split(comp, inner, outer, into, alone, reach)


def heavy_dfs(dag: LocalDag, method: str = "base", trace: list | None = None) -> Tree:
    """method: 'recompute' counts anew at every step, 'base' keeps upper bounds that blackening lowers upwards, 'bridge'
    lowers them within the component only, and there once for a whole subtree when it returns over a bridge; out-neighbours
    behind bridges keep their counts till they are entered, so they stand in an ordered list of their own."""
    n = len(dag.ids)
    work = {"edges": 0, "updates": 0, "aggregates": 0}
    out, weight, ids = dag.out, dag.weight, dag.ids
    white = [True] * n
    parent, rank, depth, size, pre, post = [-1] * n, [0] * n, [0] * n, list(weight), [0] * n, [0] * n
    order: list[int] = []
    split = split_at_bridges(dag, work) if method == "bridge" else None
    if split:
        alpha, total, inner, outer, into, alone = split.reach, list(split.reach), split.inner, split.outer, split.into, split.alone
        at = [0] * n  # place in the ordered list of those behind bridges
    else:
        inner, into = out, dag.back
        alpha = reach_counts(dag, work) if method == "base" else []
    heaps: list[list[tuple[int, int]] | None] = [None] * n

    def white_reach(v: int) -> int:
        seen, stack, total = {v}, [v], 0
        while stack:
            x = stack.pop()
            total += weight[x]
            for y in out[x]:
                work["edges"] += 1
                if white[y] and y not in seen:
                    seen.add(y)
                    stack.append(y)
        return total

    def recounted(u: int) -> int:
        most = max(((white_reach(c), -c) for c in out[u] if white[c]), default=None)
        return -1 if most is None else -most[1]

    def best_inside(u: int) -> int:
        heap = heaps[u]
        if heap is None:
            heap = heaps[u] = [(-alpha[c], c) for c in inner[u] if white[c]]
            heapq.heapify(heap)
        while heap:
            a, c = heap[0]
            if not white[c]:
                heapq.heappop(heap)
            elif -a != alpha[c]:  # lowered since: an upper bound goes back in at its present value
                heapq.heapreplace(heap, (-alpha[c], c))
            else:
                return c
        return -1

    def best_of_both(u: int) -> int:
        c = best_inside(u) if inner[u] else -1
        if at[u] == len(outer[u]):
            return c
        e = outer[u][at[u]]
        if c >= 0 and (alpha[c], -c) > (total[e], -e):
            return c
        at[u] += 1
        return e

    best = recounted if method == "recompute" else best_of_both if split else best_inside

    def lower(v: int, by: int, kind: str) -> None:
        for x in upward(into, v, work):
            alpha[x] -= by
            if trace is not None:
                trace.append((len(trace), kind, ids[v], ids[x], alpha[x]))

    clock, finished = 1, 0
    stack = [dag.root]
    white[dag.root] = False
    kids = [0] * n
    pre[dag.root] = clock
    order.append(dag.root)
    clock += weight[dag.root]
    if trace is not None:
        trace.append((0, "enter", ids[dag.root], ids[dag.root], alpha[dag.root] if alpha else 0))
    while stack:
        u = stack[-1]
        c = best(u)
        if c >= 0:
            white[c] = False
            parent[c], depth[c] = u, depth[u] + 1
            kids[u] += 1
            rank[c] = kids[u]
            pre[c] = clock
            clock += weight[c]
            order.append(c)
            stack.append(c)
            if trace is not None:
                trace.append((len(trace), "enter", ids[u], ids[c], alpha[c] if alpha else 0))
            continue
        stack.pop()
        finished += weight[u]
        post[u] = finished
        if stack:
            size[stack[-1]] += size[u]
        if method == "base":
            work["updates"] += 1
            lower(u, weight[u], "black")
        elif split:
            work["updates"] += 1
            if not alone[u] or trace is not None:
                lower(u, weight[u], "black")
            p = stack[-1] if stack else -1
            if p >= 0 and split.comp[p] != split.comp[u]:
                work["aggregates"] += 1
                if not alone[p] or trace is not None:
                    lower(p, total[u], "return")
    return Tree(dag, parent, rank, pre, post, size, depth, order, work)


def k_separator(tree: Tree, k: int) -> list[bool]:
    """The root, and from below each vertex whose subtree without the chosen ones under it has over n/k vertices: at most k in all."""
    rest, chosen = list(tree.dag.weight), [False] * len(tree.parent)
    limit = sum(rest) // k
    for v in reversed(tree.order):
        if rest[v] > limit or tree.parent[v] < 0:
            chosen[v] = True
        else:
            rest[tree.parent[v]] += rest[v]
    return chosen


def left_flank(tree: Tree, kids: list[list[int]], u: int) -> list[int]:
    """Vertices wholly left of u whose parent is a proper ancestor of u, in the order of discovery."""
    out, x = [], u
    while tree.parent[x] >= 0:
        out += [w for w in kids[tree.parent[x]][: tree.rank[x] - 1]]
        x = tree.parent[x]
    return sorted(out, key=tree.pre.__getitem__)
