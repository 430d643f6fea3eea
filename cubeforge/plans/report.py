"""What a trace tells: increments, advised limits, skipped limits, pruning, true changes, the tree of merges."""

from __future__ import annotations

import itertools
import math

from cubeforge.plans.search import State, Step


def curve(steps: list[Step], top: int) -> dict[int, int]:
    """Query cost at each limit on the number of cubes: that of the first schema within it."""
    return {m: next(s.cost for s in steps if len(s.cubes) <= m) for m in range(top, 0, -1) if any(len(s.cubes) <= m for s in steps)}


def increments(costs: dict[int, int]) -> dict[int, int]:
    return {m: costs[m] - costs[m + 1] for m in sorted(costs, reverse=True) if m + 1 in costs}


def recommend_limits(costs: dict[int, int], jump: float = 1.5) -> list[int]:
    """Limits after which the cost increase for one more merge jumps by the given factor."""
    rise = increments(costs)
    return [p for p, m in itertools.pairwise(sorted(rise, reverse=True)) if rise[p] > 0 and rise[m] >= jump * rise[p]]


def skipped(steps: list[Step]) -> list[int]:
    counts = {len(s.cubes) for s in steps}
    return [m for m in range(max(counts), min(counts), -1) if m not in counts]


def pruning(steps: list[Step], r: int | None = None) -> list[tuple]:
    """(cubes, cubes without ancestor, scored, exits, not extended, visited, rate over all sets, rate over sets of at most r)."""
    out = []
    for s in steps:
        if s.choice:
            n = len(s.cubes)
            by = [sum(v.action == a for v in s.log) for a in ("SCORED", "EXIT", "NO_EXTEND")]
            capped = sum(math.comb(n, k) for k in range(1, min(r or n, n) + 1))
            out.append((n, s.free, *by, s.visited, s.rate, 1 - s.visited / capped))
    return out


def true_changes(state: State, steps: list[Step]) -> list[tuple[int, int, int]]:
    """(cubes before, the score's denominator, the true change of query cost); they differ where third queries gain."""
    return [(len(a.cubes), a.choice.increase, b.cost - a.cost) for a, b in itertools.pairwise(steps)]


def merge_tree(state: State, steps: list[Step]) -> list[tuple[int, str, str]]:
    """(step, child, parent): removed cubes below the cube that takes their queries over; early merges are close relatives."""
    out, key = [], state.lattice.key
    for i, s in enumerate(steps):
        if s.choice:
            now = State(state.lattice, state.size, state.queries, s.cubes, state.kind)
            parent = s.choice.added if s.choice.added is not None else now.next_up(s.choice.members[0])
            out += [(i, key(m), key(parent)) for m in sorted(s.choice.members, key=key)]
    return out
