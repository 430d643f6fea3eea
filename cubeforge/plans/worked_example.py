"""The published worked example: three chains of three cubes, searched with up to three removed at once."""

from __future__ import annotations

from cubeforge.plans.lattice import CoordinateLattice
from cubeforge.plans.search import State

# Sizes as printed.
PRINTED = {
    (1, 0, 0): 20, (2, 0, 0): 150, (3, 0, 0): 500, (0, 1, 0): 50, (0, 2, 0): 200, (0, 3, 0): 1000,
    (0, 0, 1): 40, (0, 0, 2): 300, (0, 0, 3): 600, (1, 1, 0): 90, (1, 2, 0): 200, (2, 1, 0): 150,
    (2, 2, 0): 300, (2, 3, 0): 1200, (3, 3, 0): 1500, (1, 0, 1): 150, (1, 0, 2): 800, (0, 1, 1): 100,
    (0, 1, 2): 400, (0, 2, 2): 700, (0, 3, 3): 1800, (1, 1, 1): 200, (2, 2, 2): 2000, (3, 3, 3): 2000,
}
#: Sizes that print leaves out, filled in by us so that all sizes grow along derivation.
FILLED = {
    (2, 1, 1): 250, (2, 2, 1): 400, (2, 0, 1): 180, (2, 0, 2): 900, (3, 1, 0): 510, (3, 2, 0): 700,
    (3, 2, 1): 800, (3, 2, 2): 2000, (3, 3, 1): 1600, (3, 3, 2): 2000, (3, 0, 1): 520, (3, 0, 2): 950,
    (3, 0, 3): 1000, (0, 2, 1): 220, (0, 2, 3): 900, (0, 3, 1): 1050, (0, 3, 2): 1100,
}
SIZES = PRINTED | FILLED
PATHS = [[tuple(h if i == p else 0 for i in range(3)) for h in (1, 2, 3)] for p in range(3)]


def size(node: tuple[int, ...]) -> int:
    """The listed size; a node without one is as large as the largest listed node below it, which keeps sizes monotone."""
    if node not in SIZES:
        return max(s for n, s in SIZES.items() if CoordinateLattice().derives(n, node))
    return SIZES[node]


def state(kind: str = "count") -> State:
    bases = [n for path in PATHS for n in path]
    return State(CoordinateLattice(), size, [(b, 1) for b in bases], frozenset(bases), kind)
