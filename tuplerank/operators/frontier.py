"""Block combinations in order of falling bound, generated on demand.

The combinations form a lattice of block numbers in which bounds fall along every
axis. A heap holds the open ones. A combination is reached from one parent only: the
one whose last advanced axis is stepped back, so no visited set is needed.
"""

from __future__ import annotations

import heapq
from itertools import product
from math import prod


class BlockFrontier:
    """``maxima``: per mode, the block maxima in falling order.

    ``symmetric`` keeps only combinations with j1 <= ... <= jN (one entity list for all
    modes). ``lazy=False`` sorts all combinations up front, as small cases may.
    """

    def __init__(self, maxima: list[list[float]], lazy: bool = True, symmetric: bool = False):
        self.maxima, self.symmetric = maxima, symmetric
        self.taken = 0
        n = len(maxima)
        self.heap: list[tuple[float, tuple[int, ...]]] = []
        self.lazy = lazy
        if not all(maxima):
            return
        if lazy:
            self.heap = [(-self.bound((0,) * n), (0,) * n)]
        else:
            grid = product(*(range(len(m)) for m in maxima))
            keep = (j for j in grid if not symmetric or all(a <= b for a, b in zip(j, j[1:])))
            self.heap = sorted((-self.bound(j), j) for j in keep)

    def bound(self, j: tuple[int, ...]) -> float:
        return prod(m[k] for m, k in zip(self.maxima, j))

    @property
    def combinations(self) -> int:
        """How many combinations there are in all."""
        return prod(len(m) for m in self.maxima)

    def head(self) -> float | None:
        """Largest bound that is still open."""
        return -self.heap[0][0] if self.heap else None

    def take(self) -> tuple[float, tuple[int, ...]]:
        bound, j = heapq.heappop(self.heap)
        self.taken += 1
        if self.lazy:
            for child in self.successors(j):
                heapq.heappush(self.heap, (-self.bound(child), child))
        return -bound, j

    def successors(self, j: tuple[int, ...]):
        """Children of which j is the only parent.

        Free lattice: an axis may advance only if all later axes stand at 0. Symmetric
        lattice: an axis may advance only if all earlier axes stand at 0 and it stays
        at or below the next one, so the last axis is raised first.
        """
        n = len(j)
        if self.symmetric:
            for axis in range(n):
                fits = axis == n - 1 or j[axis] < j[axis + 1]
                if fits and j[axis] + 1 < len(self.maxima[axis]):
                    yield j[:axis] + (j[axis] + 1,) + j[axis + 1 :]
                if j[axis]:
                    break
            return
        for axis in range(n - 1, -1, -1):
            if j[axis] + 1 < len(self.maxima[axis]):
                yield j[:axis] + (j[axis] + 1,) + j[axis + 1 :]
            if j[axis]:
                break
