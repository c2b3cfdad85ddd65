"""What a search step costs under each oracle, from positions alone.

A step asks a sequence of `len` vertices of which `yes` reach the target, the first at `rank` (0: none). `kind` is
'first' (find the first that reaches; the last one is known to), or 'group' (a group of children that holds the first
reaching child), or 'miss' (a group without any).
"""

from __future__ import annotations

ORACLES = ("first_yes", "any_yes", "multi_bit")
POLICIES = ("skip_known_singleton", "literal", "lean")


def bisect_cost(length: int, rank: int, known: bool) -> int:
    """Existence questions until the first yes is isolated: always the first half (rounded down) of what is left.

    Not cached: a cached function travels by its name, which executors without the package cannot import.
    """
    asked = 0
    while length > 1:
        half = length // 2
        asked += 1
        if rank <= half:
            length, known = half, True
        else:
            length, rank = length - half, rank - half
    return asked if known else asked + 1


def step_cost(kind: str, length: int, rank: int, yes: int, policy: str = "skip_known_singleton") -> dict[str, tuple[int, int, int]]:
    """oracle -> (queries, clicks, tests) of one step."""
    none = {o: (0, 0, 0) for o in ORACLES}
    if kind == "miss":
        return {"first_yes": (1, 1, length), "any_yes": (1, 1, length), "multi_bit": (1, min(length, 1), length)}
    if kind == "group":
        more = 0 if length == 1 and policy != "literal" else bisect_cost(length, rank, True)
        return {"first_yes": (1, 1, rank), "any_yes": (1 + more, 1 + more, rank), "multi_bit": (1, min(length, yes + 1), length)}
    if policy == "literal":
        n = bisect_cost(length, rank, False)
        return {"first_yes": (1, 1, rank), "any_yes": (n, n, rank), "multi_bit": (1, min(length, yes + 1), length)}
    if length == 1:
        return none
    if policy == "lean":  # the last is known to reach: it is neither shown nor asked
        n = bisect_cost(length, rank, True)
        return {"first_yes": (1, 1, min(rank, length - 1)), "any_yes": (n, n, min(rank, length - 1)), "multi_bit": (1, min(length - 1, yes), length - 1)}
    n = bisect_cost(length, rank, False)
    return {"first_yes": (1, 1, rank), "any_yes": (n, n, rank), "multi_bit": (1, min(length, yes + 1), length)}
