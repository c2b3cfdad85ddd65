"""SQL for another engine that counts, on a pure tree, what every search costs: an independent check of the walks.

Nothing is walked here. On a tree the vertices that reach a target are its ancestors, so the star is the deepest
separator member above it, no vertex of a flank but the star itself reaches it, and of the star's children one at most.
All that is asked follows from sizes, ranks and closures, level of recursion by level: every level is a round of joins
over the subgraphs that some target enters, named by the vertex at which they are entered.
"""

from __future__ import annotations

#: Costs in the order of search.bulk: first-yes, any-yes and multi-bit by queries, clicks and tests.
COSTS = tuple(f"{o}_{m}" for o in ("first_yes", "any_yes", "multi_bit") for m in ("queries", "clicks", "tests"))


def first_costs(length: str, rank: str, yes: str, asked: str) -> list[str]:
    """A sequence asked for its first yes; alone and known, it is not asked."""
    costs = ["1", "1", rank, asked, asked, rank, "1", f"least({length}, {yes} + 1)", length]
    return [f"CASE WHEN {length} = 1 THEN 0 ELSE {c} END" for c in costs]


def level_sql(i: int, depth: int) -> str:
    """The tables of recursion level i, from the vertices node{i}(k, sub, v, parent, d) and the targets live{i}(k, target, sub)."""
    none = "CAST(NULL AS BIGINT)"
    out = [
        # Rows with their ancestors, apart, so that no plan meets subgraphs with themselves by (k, sub) alone.
        f"up{i} AS MATERIALIZED (SELECT b.k, b.sub, b.v, anc.u, anc.ud FROM node{i} b JOIN anc ON anc.v = b.v)",
        f"mine{i} AS MATERIALIZED (SELECT l.k, l.target, l.sub, anc.u FROM live{i} l JOIN anc ON anc.v = l.target)",
        f"cnt{i} AS MATERIALIZED (SELECT k, sub, count(*) AS n FROM node{i} GROUP BY k, sub)",
        f"size{i} AS MATERIALIZED (SELECT a.k, a.sub, a.v, a.parent, a.d, count(*) AS size FROM up{i} b JOIN node{i} a ON a.k = b.k AND a.sub = b.sub AND a.v = b.u GROUP BY a.k, a.sub, a.v, a.parent, a.d)",
        f"rank{i} AS MATERIALIZED (SELECT *, CASE WHEN parent IS NULL THEN 0 ELSE row_number() OVER s END AS r, 1 + CASE WHEN parent IS NULL THEN 0 ELSE coalesce(sum(size) OVER (s ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) END AS off FROM size{i} WINDOW s AS (PARTITION BY k, sub, parent ORDER BY size DESC, v))",
        f"place{i} AS MATERIALIZED (SELECT b.k, b.sub, b.v, b.parent, b.d, b.size, b.r, o.pre, o.pre + b.size - o.above AS post, o.lefts FROM rank{i} b JOIN (SELECT w.k, w.sub, w.v, sum(a.off) AS pre, count(*) AS above, sum(greatest(a.r - 1, 0)) AS lefts FROM up{i} w JOIN rank{i} a ON a.k = w.k AND a.sub = w.sub AND a.v = w.u GROUP BY w.k, w.sub, w.v) o USING (k, sub, v))",
    ]
    for d in range(depth, -1, -1):  # from the leaves up: what is left below without the chosen ones
        under = f"LEFT JOIN (SELECT k, sub, parent AS v, sum(rest) AS more FROM rest{i}_{d + 1} WHERE NOT chosen GROUP BY k, sub, parent) x USING (k, sub, v)" if d < depth else ""
        rest = "1 + coalesce(x.more, 0)" if d < depth else "1"
        out.append(f"rest{i}_{d} AS MATERIALIZED (SELECT p.k, p.sub, p.v, p.parent, {rest} AS rest, p.parent IS NULL OR {rest} > c.n // p.k AS chosen FROM place{i} p JOIN cnt{i} c USING (k, sub) {under} WHERE p.d = {d})")
    union = " UNION ALL ".join(f"SELECT k, sub, v, chosen FROM rest{i}_{d}" for d in range(depth + 1))
    out += [
        f"all{i} AS MATERIALIZED (SELECT p.*, c.chosen, count(*) FILTER (c.chosen) OVER (PARTITION BY p.k, p.sub ORDER BY p.post) AS sep_rank, count(*) FILTER (c.chosen) OVER (PARTITION BY p.k, p.sub) AS sep_size, n.n FROM place{i} p JOIN ({union}) c USING (k, sub, v) JOIN cnt{i} n USING (k, sub))",
        f"kids{i} AS MATERIALIZED (SELECT k, sub, parent AS v, count(*) AS kids FROM place{i} WHERE parent IS NOT NULL GROUP BY k, sub, parent)",
        # Targets in small graphs are isolated at once: all vertices by post.
        f"end{i} AS MATERIALIZED (SELECT l.k, l.target, l.target AS found, max(a.n) AS length, min(a.post) AS rank, count(*) AS yes FROM mine{i} l JOIN all{i} a ON a.k = l.k AND a.sub = l.sub AND a.v = l.u WHERE a.n <= a.k GROUP BY l.k, l.target)",
        f"star{i} AS MATERIALIZED (SELECT l.k, l.target, l.sub, arg_max(a.v, a.d) AS s1, arg_max(a.sep_rank, a.d) AS sep_rank, max(a.sep_size) AS sep_size, count(*) AS sep_yes, arg_max(a.lefts, a.d) + 1 AS flank FROM mine{i} l JOIN all{i} a ON a.k = l.k AND a.sub = l.sub AND a.v = l.u WHERE a.n > a.k AND a.chosen GROUP BY l.k, l.target, l.sub)",
        f"step{i} AS MATERIALIZED (SELECT s.*, coalesce(y.kids, 0) AS kids, c.v AS child, c.r AS x, CASE WHEN c.r IS NULL THEN NULL ELSE (c.r - 1) // s.k END AS before FROM star{i} s LEFT JOIN kids{i} y ON y.k = s.k AND y.sub = s.sub AND y.v = s.s1 LEFT JOIN (SELECT l.k, l.target, a.parent, a.v, a.r FROM mine{i} l JOIN all{i} a ON a.k = l.k AND a.sub = l.sub AND a.v = l.u) c ON c.k = s.k AND c.target = s.target AND c.parent = s.s1)",
    ]
    asked = "b.asked"
    small = ", ".join(f"CAST({c} AS BIGINT) AS {n}" for n, c in zip(COSTS, first_costs("e.length", "e.rank", "e.yes", asked), strict=True))
    out.append(f"cost{i}_small AS (SELECT e.k, e.target, e.found, {i + 1} AS levels, {small} FROM end{i} e JOIN bis b ON b.length = e.length AND b.rank = e.rank AND NOT b.known)")
    a = first_costs("s.sep_size", "s.sep_rank", "s.sep_yes", "b1.asked")
    b = first_costs("s.flank", "s.flank", "1", "b2.asked")
    group, at, groups = "least(s.k, s.kids - s.before * s.k)", "(s.x - s.before * s.k)", "CAST(ceil(s.kids / s.k) AS BIGINT)"
    more = f"s.before + 1 + CASE WHEN {group} = 1 THEN 0 ELSE b3.asked END"
    hit = ["s.before + 1", "s.before + 1", "s.x", more, more, "s.x", "s.before + 1", f"s.before + least({group}, 2)", f"s.before * s.k + {group}"]
    miss = [groups, groups, "s.kids", groups, groups, "s.kids", groups, groups, "s.kids"]
    large = ", ".join(f"CAST({p} + {q} + CASE WHEN s.x IS NULL THEN {m} ELSE {h} END AS BIGINT) AS {n}" for n, p, q, h, m in zip(COSTS, a, b, hit, miss, strict=True))
    out.append(
        f"cost{i} AS MATERIALIZED (SELECT s.k, s.target, CASE WHEN s.child IS NULL THEN s.s1 END AS found, {i + 1} AS levels, {large} FROM step{i} s JOIN bis b1 ON b1.length = s.sep_size AND b1.rank = s.sep_rank AND NOT b1.known JOIN bis b2 ON b2.length = s.flank AND b2.rank = s.flank AND NOT b2.known LEFT JOIN bis b3 ON b3.length = {group} AND b3.rank = {at} AND b3.known UNION ALL SELECT * FROM cost{i}_small)"
    )
    j = i + 1
    out += [
        f"live{j} AS MATERIALIZED (SELECT k, target, child AS sub FROM step{i} WHERE child IS NOT NULL)",
        # A vertex goes on with the child of the deepest chosen vertex above it, if a target enters there.
        f"under{i} AS MATERIALIZED (SELECT w.k, w.sub, w.v, max(a.d) AS d, bool_or(a.chosen AND a.v = w.v) AS itself FROM up{i} w JOIN all{i} a ON a.k = w.k AND a.sub = w.sub AND a.v = w.u AND a.chosen GROUP BY w.k, w.sub, w.v)",
        f"node{j} AS MATERIALIZED (SELECT b.k, t.u AS sub, b.v, CASE WHEN b.v = t.u THEN {none} ELSE b.parent END AS parent, b.d FROM node{i} b JOIN (SELECT p.k, p.sub, p.v, p.u FROM up{i} p JOIN under{i} w ON w.k = p.k AND w.sub = p.sub AND w.v = p.v AND p.ud = w.d + 1 WHERE NOT w.itself) t ON t.k = b.k AND t.sub = b.sub AND t.v = b.v JOIN (SELECT DISTINCT k, sub FROM live{j}) l ON l.k = t.k AND l.sub = t.u)",
    ]
    return ",\n".join(out)


def tree_costs_sql(edges: str, ks: tuple[int, ...], depth: int, targets: str = "SELECT DISTINCT dst AS target FROM e WHERE dst NOT IN (SELECT src FROM e)", levels: int = 18) -> str:
    """WITH ... up to the table costs(k, target, found, levels, the nine costs), for a tree below vertex 0 of at most 2^levels vertices."""
    most = max(ks)
    lists = ", ".join(f"({k})" for k in ks)
    head = f"""WITH RECURSIVE e AS ({edges}),
anc AS (SELECT v, v AS u, d AS ud, d FROM (SELECT CAST(0 AS BIGINT) AS v, 0 AS d) UNION ALL SELECT * FROM (WITH RECURSIVE t AS (SELECT CAST(0 AS BIGINT) AS v, CAST(NULL AS BIGINT) AS parent, 0 AS d UNION ALL SELECT e.dst, e.src, t.d + 1 FROM t JOIN e ON e.src = t.v), w AS (SELECT v, v AS u, d AS ud, d, parent AS up FROM t WHERE v <> 0 UNION ALL SELECT w.v, t.v, t.d, w.d, t.parent FROM w JOIN t ON t.v = w.up) SELECT v, u, ud, d FROM w)),
bis AS (WITH RECURSIVE g AS (SELECT l AS length, r AS rank, kn AS known FROM range(1, {most + 1}) a(l), range(1, {most + 1}) b(r), (VALUES (FALSE), (TRUE)) c(kn) WHERE r <= l), w AS (SELECT length, rank, known, length AS n, rank AS r, known AS kn, 0 AS asked FROM g UNION ALL SELECT length, rank, known, CASE WHEN r <= n // 2 THEN n // 2 ELSE n - n // 2 END, CASE WHEN r <= n // 2 THEN r ELSE r - n // 2 END, kn OR r <= n // 2, asked + 1 FROM w WHERE n > 1) SELECT length, rank, known, asked + CASE WHEN kn THEN 0 ELSE 1 END AS asked FROM w WHERE n = 1),
ks AS (SELECT * FROM (VALUES {lists}) t(k)),
node0 AS MATERIALIZED (SELECT ks.k, CAST(0 AS BIGINT) AS sub, a.v, e.src AS parent, a.d FROM ks, (SELECT v, d FROM anc WHERE v = u) a LEFT JOIN e ON e.dst = a.v),
live0 AS MATERIALIZED (SELECT ks.k, t.target, CAST(0 AS BIGINT) AS sub FROM ks, ({targets}) t),
"""
    body = ",\n".join(level_sql(i, depth) for i in range(levels))
    every = " UNION ALL ".join(f"SELECT * FROM cost{i}" for i in range(levels))
    sums = ", ".join(f"CAST(sum({c}) AS BIGINT) AS {c}" for c in COSTS)
    return f"{head}{body},\ncosts AS MATERIALIZED (SELECT k, target, max(found) AS found, max(levels) AS levels, {sums} FROM ({every}) GROUP BY k, target)"


def asked_sql(i: int) -> str:
    """The questions of recursion level i: rows{i}(target, level, part, g, phase, kind, asked, flags), in order of part, then g."""
    in_sub = "a.k = l.k AND a.sub = l.sub"
    return f"""seq{i} AS MATERIALIZED (SELECT l.target, 0 AS part, 0 AS g, CASE WHEN a.n <= a.k THEN 'small' ELSE 'separator' END AS phase, a.post AS pos, a.v FROM live{i} l JOIN all{i} a ON {in_sub} WHERE a.n <= a.k OR a.chosen
  UNION ALL SELECT l.target, 1, 0, 'flank', w.pre, w.v FROM star{i} l JOIN all{i} a ON {in_sub} AND a.v = l.s1 JOIN up{i} u ON u.k = l.k AND u.sub = l.sub AND u.v = l.s1 AND u.u <> l.s1 JOIN all{i} w ON w.k = l.k AND w.sub = l.sub AND w.parent = u.u WHERE w.pre + w.size <= a.pre
  UNION ALL SELECT l.target, 1, 0, 'flank', a.pre, a.v FROM star{i} l JOIN all{i} a ON {in_sub} AND a.v = l.s1
  UNION ALL SELECT l.target, 2, (a.r - 1) // l.k, 'children', a.r, a.v FROM step{i} l JOIN all{i} a ON {in_sub} AND a.parent = l.s1 WHERE l.before IS NULL OR (a.r - 1) // l.k <= l.before),
rows{i} AS (SELECT q.target, {i} AS level, q.part, q.g, q.phase, CASE WHEN q.phase <> 'children' THEN 'first' WHEN count(h.u) > 0 THEN 'group' ELSE 'miss' END AS kind, string_agg(CAST(q.v AS VARCHAR), ',' ORDER BY q.pos) AS asked, string_agg(CASE WHEN h.u IS NULL THEN '0' ELSE '1' END, '' ORDER BY q.pos) AS flags FROM seq{i} q LEFT JOIN anc h ON h.v = q.target AND h.u = q.v GROUP BY q.target, q.part, q.g, q.phase
  UNION ALL SELECT target, {i}, 3, 0, 'small', 'found', CAST(found AS VARCHAR), '' FROM end{i} UNION ALL SELECT target, {i}, 3, 0, 'children', 'found', CAST(s1 AS VARCHAR), '' FROM step{i} WHERE child IS NULL)"""


def tree_transcript_sql(edges: str, k: int, depth: int, levels: int = 18) -> str:
    """Every question of the searches for all leaves of such a tree, with its answers."""
    body = ",\n".join(asked_sql(i) for i in range(levels))
    every = " UNION ALL ".join(f"SELECT * FROM rows{i}" for i in range(levels))
    return f"{tree_costs_sql(edges, (k,), depth, levels=levels)},\n{body}\nSELECT target, CAST(level AS INT) AS level, CAST(row_number() OVER (PARTITION BY target ORDER BY level, part, g) - 1 AS INT) AS step, phase, kind, asked, flags FROM ({every})"
