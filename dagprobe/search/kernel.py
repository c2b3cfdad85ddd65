"""Guided target search inside one task, for one graph and many targets.

A plan node (a subgraph with its heavy-first tree, separator and flanks) depends on the answers so far alone, so nodes
are made once and shared by all targets, oracles and policies that come through them.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np

from dagprobe.metrics.cost import ORACLES, bisect_cost, step_cost
from dagprobe.order.kernels import LocalDag, Tree, heavy_dfs, k_separator, left_flank

#: Costs of one search, in the order in which walks count them.
NAMES = [*(f"{o}_{m}" for o in ORACLES for m in ("queries", "clicks", "tests")), "baseline_queries"]


def voted(truth: bool, key: tuple[int, ...], workers: int, correct: float) -> bool:
    """The majority of workers who are each right with a chance, by a 64-bit hash (public constants) of the question and the worker."""
    right, whole = 0, (1 << 64) - 1
    for w in range(workers):
        h = 0
        for x in (*key, w):
            h = (h + x + 0x9E3779B97F4A7C15) & whole
            h = (h ^ h >> 30) * 0xBF58476D1CE4E5B9 & whole
            h = (h ^ h >> 27) * 0x94D049BB133111EB & whole
            h ^= h >> 31
        right += h < correct * whole
    return truth if 2 * right > workers else not truth


def wrong_votes(targets: np.ndarray, ids: np.ndarray, asked: np.ndarray, workers: int, correct: float) -> np.ndarray:
    """Where the majority is wrong, as in `voted`: rows by target and its question's number (one, or one a column), columns by id."""
    most = math.ceil(correct * ((1 << 64) - 1))

    def mixed(h, x) -> np.ndarray:
        h = h + x + np.uint64(0x9E3779B97F4A7C15)
        h = (h ^ h >> np.uint64(30)) * np.uint64(0xBF58476D1CE4E5B9)
        h = (h ^ h >> np.uint64(27)) * np.uint64(0x94D049BB133111EB)
        return h ^ h >> np.uint64(31)

    key = mixed(np.zeros((len(targets), 1), np.uint64), targets.astype(np.uint64)[:, None])
    key = mixed(mixed(key, ids.astype(np.uint64)[None, :]), asked.astype(np.uint64))
    right = sum((mixed(key, np.uint64(w)) < np.uint64(most) if most < 1 << 64 else np.ones(key.shape, bool)).astype(np.int32) for w in range(workers))
    return 2 * right <= workers


@dataclass
class Node:
    dag: LocalDag
    tree: Tree
    kids: list[list[int]]
    separator: list[int] = field(default_factory=list)  # by post
    chosen: list[bool] = field(default_factory=list)
    flanks: dict[int, list[int]] = field(default_factory=dict)
    below: dict[int, Node] = field(default_factory=dict)
    at: dict[int, int] = field(default_factory=dict)  # id -> position
    n: int = 0  # vertices, lone leaves included
    place: dict[int, int] = field(default_factory=dict)  # of separator members, or of all vertices of a small graph, by post
    known: dict = field(default_factory=dict)  # costs of the earlier method by who reaches; places in flanks


#: Nodes that one node keeps for later targets; they are made anew when they are needed again.
KEPT_NODES = 512


def make_node(dag: LocalDag, k: int, method: str) -> Node:
    tree = heavy_dfs(dag, method)
    node = Node(dag, tree, tree.children(), at={v: i for i, v in enumerate(dag.ids)})
    node.chosen = k_separator(tree, k)
    node.separator = sorted((v for v in range(len(dag.ids)) if node.chosen[v]), key=tree.post.__getitem__)
    node.n = sum(dag.weight)
    asked = node.separator if node.n > k else sorted(range(len(dag.ids)), key=tree.post.__getitem__)
    node.place = {v: i for i, v in enumerate(asked)}
    return node


def remaining(node: Node, s: int) -> LocalDag:
    """The graph induced by the subtree of s without the subtrees of separator members in it."""
    keep, stack = [], [s]
    while stack:
        v = stack.pop()
        keep.append(v)
        stack += [c for c in node.kids[v] if not node.chosen[c]]
    inside = set(keep)
    ids, weight = node.dag.ids, node.dag.weight
    return LocalDag.of([(ids[u], ids[v]) for u in keep for v in node.dag.out[u] if v in inside], ids[s], {ids[v]: weight[v] for v in keep if weight[v] > 1}, [ids[v] for v in keep])


def star_by_definition(node: Node, members: list[int], reaching: set[int]) -> int:
    """Of the members that reach, those without a reaching member below them in the tree; the first of these in discovery."""
    t = node.tree
    hit = [v for v in members if v in reaching]
    low = [v for v in hit if not any(w != v and t.pre[v] <= t.pre[w] < t.pre[v] + t.size[v] for w in hit)]
    return min(low, key=t.pre.__getitem__)


def baseline_star_cost(tree: Tree, members: list[int], reaching: set[int], policy: str) -> int:
    """Existence questions of the earlier one-bit way to the star of `members` (by post, the last is above all others).

    Along heavy paths of the members' own tree the last vertex of the descent is found by halving, at most two questions
    a step (the vertex; what lies left of the path); then the child at which the descent leaves the path, by a question
    over all children and halving. Our reconstruction from the stated bound.
    """
    if len(members) == 1:
        return 0 if policy != "literal" else 1
    chosen, kids, count = set(members), {v: [] for v in members}, {}
    for v in sorted(members, key=tree.pre.__getitem__):
        p = tree.parent[v]
        while p >= 0 and p not in chosen:
            p = tree.parent[p]
        if p >= 0:
            kids[p].append(v)
    for v in members:  # by post: children first
        count[v] = 1 + sum(count[c] for c in kids[v])
    asked, top = 0, members[-1]
    while True:
        path, lefts = [top], [[]]
        while kids[path[-1]]:
            heavy = max(kids[path[-1]], key=lambda c: (count[c], -tree.pre[c]))
            lefts.append([c for c in kids[path[-1]] if tree.pre[c] < tree.pre[heavy]])
            path.append(heavy)
        low, high = 0, len(path) - 1
        while low < high:
            mid = (low + high + 1) // 2
            asked += 1
            on = path[mid] in reaching
            left = [c for i in range(low + 1, mid + 1) for c in lefts[i]]
            if on and left:
                asked += 1
                on = not any(c in reaching for c in left)
            low, high = (mid, high) if on else (low, mid - 1)
        below = kids[path[low]]
        if not below:
            return asked
        asked += 1
        first = next((i for i, c in enumerate(below, 1) if c in reaching), 0)
        if not first:
            return asked
        asked += bisect_cost(len(below), first, True)
        top = below[first - 1]


class Searcher:
    """Searches in one graph for one k; plan nodes are kept.

    A vertex of weight 1 + m stands for itself and m lone leaves, whose only in-neighbour it is. Lone leaves have no place in
    the graph: they come last among their siblings, are never chosen and lie in no flank, as long as m >= k for all such
    vertices, so that no graph of at most k vertices holds one. `before` has, for a vertex and an out-neighbour of it, how many
    of the vertex's lone leaves have smaller ids."""

    def __init__(self, dag: LocalDag, k: int, method: str = "base", before: dict[tuple[int, int], int] | None = None):
        self.k, self.method, self.before = k, method, before or {}
        self.tables: dict[str, np.ndarray] = {}
        self.check(dag)
        self.root = make_node(dag, k, method)
        self.back = dag.back
        self.at = self.root.at
        self.ids = dag.ids

    def check(self, dag: LocalDag) -> None:
        if any(1 < w <= self.k for w in dag.weight):
            raise ValueError(f"vertices that stand for lone leaves need {self.k} of them at least")

    def stops(self, node: Node) -> bool:
        """Whether walks end at this subgraph, unsearched."""
        return False

    def under(self, node: Node, s: int) -> int:
        """How many children the vertex has besides those in the graph."""
        return node.dag.weight[s] - 1

    def rank(self, node: Node, s: int, v: int) -> int:
        """The rank of v among all children of s."""
        return node.tree.rank[v] + (self.before.get((node.dag.ids[s], node.dag.ids[v]), 0) if node.tree.size[v] == 1 else 0)

    def ancestors(self, target: int) -> set[int]:
        """Ids of all vertices that reach the target."""
        seen, stack = {self.at[target]}, [self.at[target]]
        while stack:
            for u in self.back[stack.pop()]:
                if u not in seen:
                    seen.add(u)
                    stack.append(u)
        return {self.ids[i] for i in seen}

    def steps(self, answers, reference: bool = False):
        """Walks the plan; answers(ids in order) tells which of them reach the target. Yields (level, phase, kind, ids,
        flags, node, star); the last has kind 'found' and the found id. `reference`: the star by its definition."""
        node, level = self.root, 0
        while True:
            dag, t = node.dag, node.tree
            ids = dag.ids
            if len(ids) <= self.k:
                seq = sorted(range(len(ids)), key=t.post.__getitem__)
                flags = answers(level, "small", [ids[v] for v in seq])
                yield level, "small", "first", [ids[v] for v in seq], flags, node, None
                yield level, "small", "found", [ids[seq[flags.index(True)]]], [], node, None
                return
            flags = answers(level, "separator", [ids[v] for v in node.separator])
            s1 = star_by_definition(node, node.separator, {v for v, f in zip(node.separator, flags, strict=True) if f}) if reference else node.separator[flags.index(True)]
            yield level, "separator", "first", [ids[v] for v in node.separator], flags, node, s1
            flank = node.flanks.get(s1)
            if flank is None:
                flank = node.flanks[s1] = [*left_flank(t, node.kids, s1), s1]
            flags = answers(level, "flank", [ids[v] for v in flank])
            s2 = flank[flags.index(True)]
            yield level, "flank", "first", [ids[v] for v in flank], flags, node, s2
            if node.chosen[s2]:
                kids, s2_child = node.kids[s2], -1
                for i in range(0, len(kids), self.k):
                    group = kids[i : i + self.k]
                    flags = answers(level, "children", [ids[v] for v in group])
                    hit = True in flags
                    yield level, "children", "group" if hit else "miss", [ids[v] for v in group], flags, node, s2
                    if hit:
                        s2_child = group[flags.index(True)]
                        break
                if s2_child < 0:
                    yield level, "children", "found", [ids[s2]], [], node, None
                    return
                s2 = s2_child
            if s2 not in node.below:
                node.below[s2] = make_node(remaining(node, s2), self.k, self.method)
            node, level = node.below[s2], level + 1

    def search(self, target: int, policy: str = "skip_known_singleton", reference: bool = False, votes: tuple[int, float] | None = None) -> dict:
        """found, levels, and queries, clicks and tests of every oracle; 'baseline' are the earlier one-bit method's queries.

        votes (workers, chance): each bit is the vote of so many workers who err by hash; then found may not be the target."""
        if votes:
            return self.voted_search(target, policy, reference, votes)
        cost, found, level = self.walk(self.ancestors(target), policy, reference)
        return dict(zip(NAMES, cost, strict=True)) | {"target": target, "found": found, "levels": level}

    def walk(self, reach: set[int], policy: str, reference: bool = False, lone: int | None = None):
        """The costs in the order of NAMES, what is found and the levels, for a target that `reach` (ids) reaches. Who answers
        yes is read off the few vertices that reach; runs of groups without a yes are counted, not asked one by one.

        lone: a lone leaf of this vertex is searched; ends where only the leaf's rank is open, with its node and position in
        place of the found id."""
        k, node, level, out = self.k, self.root, 0, [0] * len(NAMES)

        def add(kind: str, length: int, rank: int, yes: int, baseline: bool) -> None:
            cost = step_cost(kind, length, rank, yes, policy)
            for i, o in enumerate(ORACLES):
                for j in range(3):
                    out[3 * i + j] += cost[o][j]
            out[9] += cost["any_yes"][0] if baseline else 0

        def earlier(members: list[int], hit: list[int]) -> None:
            key = tuple(sorted(hit)), policy
            if key not in node.known:
                node.known[key] = baseline_star_cost(node.tree, members, set(hit), policy)
            out[9] += node.known[key]

        while True:
            at, t, ids = node.at, node.tree, node.dag.ids
            hit = [at[u] for u in reach if u in at]
            if self.stops(node):
                return out, (node, -1), level
            if node.n <= k:
                first = min(hit, key=t.post.__getitem__)
                add("first", len(ids), node.place[first] + 1, len(hit), False)
                earlier(list(node.place), hit)
                return out, ids[first], level + 1
            members = [v for v in hit if node.chosen[v]]
            s1 = star_by_definition(node, node.separator, set(members)) if reference else min(members, key=t.post.__getitem__)
            add("first", len(node.separator), min(node.place[v] for v in members) + 1, len(members), False)
            earlier(node.separator, members)
            if s1 not in node.known:
                node.flanks[s1] = [*left_flank(t, node.kids, s1), s1]
                node.known[s1] = {v: i for i, v in enumerate(node.flanks[s1])}
            flank, order = node.flanks[s1], node.known[s1]
            places = [order[v] for v in hit if v in order]
            add("first", len(flank), min(places) + 1, len(places), True)
            s = flank[min(places)]
            if node.chosen[s]:
                kids = len(node.kids[s]) + self.under(node, s)
                ranks = {self.rank(node, s, v): v for v in hit if t.parent[v] == s}
                if not ranks:
                    if lone == ids[s]:
                        return out, (node, s), level
                    groups = -(-kids // k)
                    for i, c in enumerate((groups, groups, kids) * 3):
                        out[i] += c
                    out[9] += groups
                    return out, ids[s], level + 1
                x = min(ranks)
                missed = (x - 1) // k
                for i, c in enumerate((missed, missed, missed * k) * 3):
                    out[i] += c
                out[9] += missed
                add("group", min(k, kids - missed * k), x - missed * k, sum(r <= (missed + 1) * k for r in ranks), True)
                s = ranks[x]
            if not node.kids[s] and node.dag.weight[s] == 1:  # alone
                add("first", 1, 1, 1, False)
                out[9] += policy == "literal"
                return out, ids[s], level + 2
            if s not in node.below:
                if len(node.below) >= KEPT_NODES:
                    node.below.clear()
                node.below[s] = make_node(remaining(node, s), k, self.method)
            node, level = node.below[s], level + 1

    def lone_costs(self, p: int, place: np.ndarray, policy: str, reference: bool = False) -> tuple[np.ndarray, int]:
        """Costs (one row each, in the order of NAMES) and levels of the searches for the lone leaves of p at these places (from 1, by id)."""
        k = self.k
        cost, (node, s), level = self.walk(self.ancestors(p), policy, reference, p)
        t, ids = node.tree, node.dag.ids
        same = [v for v in node.kids[s] if t.size[v] == 1]  # among these and the lone leaves the smaller id is first
        before = np.sort(np.array([self.before[ids[s], ids[v]] for v in same], dtype=np.int64))
        kids = len(node.kids[s]) + node.dag.weight[s] - 1
        x = len(node.kids[s]) - len(same) + place + np.searchsorted(before, place - 1, side="right")
        missed = (x - 1) // k
        group = np.minimum(k, kids - missed * k)
        more = missed + 1 + self.halving(policy)[group, x - missed * k]
        each = [missed + 1, missed + 1, x, more, more, x, missed + 1, missed + np.minimum(group, 2), missed * k + group, more]
        alone = step_cost("first", 1, 1, 1, policy)
        last = [c for o in ORACLES for c in alone[o]] + [int(policy == "literal")]
        return np.stack([e + a + b for e, a, b in zip(each, cost, last, strict=True)], axis=1), level + 2

    def halving(self, policy: str) -> np.ndarray:
        """Existence questions inside a group that holds a yes, by its length and the yes's rank."""
        if policy not in self.tables:
            sizes = range(self.k + 1)
            self.tables[policy] = np.array([[bisect_cost(n, r, True) if 0 < r <= n and (n > 1 or policy == "literal") else 0 for r in sizes] for n in sizes])
        return self.tables[policy]

    def voted_search(self, target: int, policy: str, reference: bool, votes: tuple[int, float]) -> dict:
        """As search, question by question."""
        reach = self.ancestors(target)
        out = {f"{o}_{m}": 0 for o in ORACLES for m in ("queries", "clicks", "tests")} | {"baseline_queries": 0}
        asked = [0]

        def told(level: int, phase: str, ids: list[int]) -> list[bool]:
            flags = [v in reach for v in ids]
            asked[0] += 1
            flags = [voted(f, (target, v, asked[0]), *votes) for v, f in zip(ids, flags, strict=True)]
            if phase != "children" and not any(flags):  # one of them is known to reach: the last
                flags[-1] = True
            return flags

        for level, phase, kind, seq, flags, _, _ in self.steps(told, reference):
            if kind == "found":
                return out | {"target": target, "found": seq[0], "levels": level + 1}
            rank = flags.index(True) + 1 if True in flags else 0
            cost = step_cost(kind, len(seq), rank, sum(flags), policy)
            for o, values in cost.items():
                for m, v in zip(("queries", "clicks", "tests"), values, strict=True):
                    out[f"{o}_{m}"] += v * votes[0]
        raise AssertionError("the plan ends with a found vertex")

    def voted_searches(self, targets: np.ndarray, policy: str, reference: bool, votes: tuple[int, float], together: int = 20_000) -> list[dict]:
        """voted_search for many targets at once: those at one plan node are asked together, and children in runs of groups that
        grow, until each target has its yes."""
        parts = [self.voted_block(targets[i : i + together], policy, reference, votes) for i in range(0, len(targets), together)]
        return [row for part in parts for row in part]

    def voted_block(self, targets: np.ndarray, policy: str, reference: bool, votes: tuple[int, float]) -> list[dict]:
        k, n = self.k, len(targets)
        above = [sorted(self.ancestors(int(t))) for t in targets]
        owner, reach = np.repeat(np.arange(n), [len(x) for x in above]), np.array([v for x in above for v in x], np.int64)
        starts = np.r_[0, np.cumsum([len(x) for x in above])]
        out, found, levels = np.zeros((n, 9), np.int64), np.zeros(n, np.int64), np.zeros(n, np.int64)
        asked, known = np.zeros(n, np.int64), {}

        def charge(who: np.ndarray, kind: str, length: int, rank, yes) -> None:
            for code in np.unique(codes := np.broadcast_to(rank * (length + 1) + yes, who.shape)).tolist():
                if (kind, length, code) not in known:
                    known[kind, length, code] = [c * votes[0] for o in step_cost(kind, length, *divmod(code, length + 1), policy).values() for c in o]
                out[who[codes == code]] += known[kind, length, code]

        def truly(who: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            """Row and column of the ids that reach the targets."""
            many = starts[who + 1] - starts[who]
            row = np.repeat(np.arange(len(who)), many)
            mine = reach[np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many) + starts[who][row]]
            order = np.argsort(ids)
            at = np.minimum(np.searchsorted(ids[order], mine), len(ids) - 1)
            hit = ids[order][at] == mine
            return row[hit], order[at[hit]]

        def first(who: np.ndarray, ids: np.ndarray) -> np.ndarray:
            """Flags of one question of which an id is known to reach, the last where no vote says which."""
            asked[who] += 1
            flags = wrong_votes(targets[who], ids, asked[who][:, None], *votes)
            row, column = truly(who, ids)
            flags[row, column] ^= True
            flags[~flags.any(1), -1] = True
            return flags

        def child_of(who: np.ndarray, ids: np.ndarray) -> np.ndarray:
            """Positions of the children told first, -1 where none is; costs and questions are counted."""
            child, live, at, groups = np.full(len(who), -1), np.arange(len(who)), 0, 4
            row, column = truly(who, ids)
            while at < len(ids) and len(live):
                part = ids[at : at + groups * k]
                group = np.arange(len(part)) // k
                flags = wrong_votes(targets[who[live]], part, asked[who[live]][:, None] + 1 + group, *votes)
                place = np.full(len(who), -1)
                place[live] = np.arange(len(live))
                here = (column >= at) & (column < at + len(part)) & (place[row] >= 0)
                flags[place[row[here]], column[here] - at] ^= True
                hit, where = flags.any(1), flags.argmax(1)
                whole, rest = divmod(len(part), k)
                missed = np.where(hit, group[where], whole)
                out[who[live]] += missed[:, None] * np.array([c * votes[0] for o in step_cost("miss", k, 0, 0, policy).values() for c in o])
                if rest:
                    charge(who[live[~hit]], "miss", rest, 0, 0)
                asked[who[live]] += np.where(hit, missed + 1, whole + (rest > 0))
                for g in np.unique(group[where[hit]]).tolist():
                    mine = hit & (group[where] == g)
                    said = flags[mine, g * k : (g + 1) * k]
                    charge(who[live[mine]], "group", said.shape[1], said.argmax(1) + 1, said.sum(1))
                child[live[hit]] = at + where[hit]
                live, at, groups = live[~hit], at + len(part), max(4, min(2 * groups, 400_000 // (k * max(1, len(live)))))
            return child

        todo = [(self.root, 0, np.arange(n))]
        while todo:
            node, level, who = todo.pop()
            ids, t = np.array(node.dag.ids, np.int64), node.tree
            if len(ids) <= k:
                seq = ids[sorted(range(len(ids)), key=t.post.__getitem__)]
                flags = first(who, seq)
                charge(who, "first", len(seq), flags.argmax(1) + 1, flags.sum(1))
                found[who], levels[who] = seq[flags.argmax(1)], level + 1
                continue
            sep = np.array(node.separator)
            flags = first(who, ids[sep])
            charge(who, "first", len(sep), flags.argmax(1) + 1, flags.sum(1))
            stars = np.array([star_by_definition(node, node.separator, set(sep[f].tolist())) for f in flags]) if reference else sep[flags.argmax(1)]
            for s1 in np.unique(stars).tolist():
                mine = who[stars == s1]
                if s1 not in node.flanks:
                    node.flanks[s1] = [*left_flank(t, node.kids, s1), s1]
                flank = np.array(node.flanks[s1])
                flags = first(mine, ids[flank])
                charge(mine, "first", len(flank), flags.argmax(1) + 1, flags.sum(1))
                seconds = flank[flags.argmax(1)]
                for s2 in np.unique(seconds).tolist():
                    went = mine[seconds == s2]
                    goals = np.full(len(went), s2)
                    if node.chosen[s2]:
                        kids = np.array(node.kids[s2], np.int64)
                        told = child_of(went, ids[kids]) if len(kids) else np.full(len(went), -1)
                        found[went[told < 0]], levels[went[told < 0]] = ids[s2], level + 1
                        went, goals = went[told >= 0], kids[told[told >= 0]] if len(kids) else goals[:0]
                    alone = np.array([not node.kids[s] for s in goals.tolist()], bool)
                    charge(went[alone], "first", 1, 1, 1)
                    found[went[alone]], levels[went[alone]] = ids[goals[alone]], level + 2
                    went, goals = went[~alone], goals[~alone]
                    for s in np.unique(goals).tolist():
                        if s not in node.below:
                            node.below[s] = make_node(remaining(node, s), k, self.method)
                        todo.append((node.below[s], level + 1, went[goals == s]))
        names = [f"{o}_{m}" for o in ORACLES for m in ("queries", "clicks", "tests")]
        return [dict(zip(names, row, strict=True)) | {"baseline_queries": 0, "target": int(x), "found": f, "levels": d} for row, x, f, d in zip(out.tolist(), targets, found.tolist(), levels.tolist(), strict=True)]


def lone_rows(searcher: Searcher, p: np.ndarray, place: np.ndarray, policy: str, reference: bool = False) -> np.ndarray:
    """Costs and levels, one row each, of the searches for lone leaves: the vertices that have them, in runs, and their places."""
    starts = np.flatnonzero(np.r_[True, p[1:] != p[:-1]])
    parts = [searcher.lone_costs(int(x[0]), y, policy, reference) for x, y in zip(np.split(p, starts[1:]), np.split(place, starts[1:]), strict=True)]
    return np.concatenate([np.c_[cost, np.full(len(cost), levels)] for cost, levels in parts])


def local_costs(src: np.ndarray, dst: np.ndarray, root: int, k: int, method: str, targets: np.ndarray, policy: str) -> np.ndarray:
    """Found, levels and costs (in the order of NAMES), one row for each target in its order, of the searches in one graph of
    distinct edges; those for lone leaves are walked once a parent and counted by rank."""
    order = np.lexsort((dst, src))
    src, dst = src[order], dst[order]
    ends, entry, entries = np.unique(dst, return_inverse=True, return_counts=True)
    lone = (entries[entry] == 1) & ~np.isin(dst, src)
    first = np.r_[True, src[1:] != src[:-1]] if len(src) else np.empty(0, bool)
    run = np.cumsum(first) - 1  # edges of one source
    count = np.bincount(run, lone)[run].astype(np.int64) if len(src) else np.empty(0, np.int64)
    before = np.cumsum(lone) - lone
    before = before - before[first][run]
    many = count >= max(k, 1)
    lone &= many
    weight = {int(v): int(n) + 1 for v, n in zip(src[first & many], count[first & many], strict=True)}
    kept = ~lone
    pairs = list(zip(src[kept].tolist(), dst[kept].tolist(), strict=True))
    searcher = Searcher(LocalDag.of(pairs, root, weight, list(weight)), k, method, {e: n for e, n in zip(pairs, before[kept].tolist(), strict=True) if e[0] in weight})
    out = np.zeros((len(targets), 2 + len(NAMES)), np.int64)
    names = dst[lone]
    by = np.argsort(names)
    at = np.searchsorted(names[by], targets)
    known = np.zeros(len(targets), bool)
    known[at < len(names)] = names[by][at[at < len(names)]] == targets[at < len(names)]
    for i in np.flatnonzero(~known):
        got = searcher.search(int(targets[i]), policy)
        out[i] = [got["found"], got["levels"], *(got[n] for n in NAMES)]
    rows = np.flatnonzero(known)
    if len(rows):
        edge = np.flatnonzero(lone)[by][at[rows]]
        rows, edge = rows[np.argsort(edge, kind="stable")], np.sort(edge)
        cost = lone_rows(searcher, src[edge], before[edge] + 1, policy)
        out[rows] = np.c_[targets[rows], cost[:, -1], cost[:, :-1]]
    return out
