"""What retrieval needs of a scorer.

A score is rewritten as (product of per-entity potentials g >= 0) x (interaction).
Where the interaction never exceeds 1 the product is an upper bound of the score and
pruning below it is safe. ``certificate`` tells how far that is known: ``proved``
(an inequality), ``audited`` (checked on data) or ``heuristic`` (only trained for).
"""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Bounds are widened by this factor, so rounding can never hide a tuple.
SLACK = 1.0 + 1e-9


class Scorer:
    certificate = "heuristic"

    def __init__(self, factors: list[DataFrame], rank: int):
        self.factors, self.rank = factors, rank

    @property
    def arity(self) -> int:
        return len(self.factors)

    def potentials(self, n: int) -> DataFrame:
        """(idx, vec, g) of mode n; vec is what ``score_block`` expects."""
        raise NotImplementedError

    def kernel(self):
        """A function of aligned row blocks [(n, R)] * N that returns n scores; shipped to workers."""
        raise NotImplementedError

    def grid_kernel(self):
        """A function of N blocks [(b_n, R)] that returns all b_1 x ... x b_N scores, or None."""
        return None

    def prefix_bound(self):
        """A function (N blocks [(b_n, R)], depth) -> upper bounds, shape (b_1, .., b_depth), of all scores that a prefix
        of rows has with any rows of the other blocks; None as function or value: no such bound. It may be tighter
        than the potentials' and is widened for rounding."""
        return None

    def folded(self, mid: int, small: int, item: int):
        """How two of three modes fold into rows that meet those of the third (``Folding``); None: not known."""
        return None

    def score_column(self, vectors: list[str]) -> Column | None:
        """The score as a Catalyst expression over vector columns, where it has one."""
        return None

    def signed_score_type(self) -> str:
        return "double"


def bound_column(potentials: list[str]) -> Column:
    """Upper bound of a tuple: the product of its potentials."""
    return reduce(lambda a, b: a * b, (F.col(p) for p in potentials))


def prune(cells: DataFrame, tau: float, bound: str = "bound") -> DataFrame:
    """Rows whose bound still reaches tau."""
    return cells.where(F.col(bound) * F.lit(SLACK) >= F.lit(tau))


def interaction(score: np.ndarray, bound: np.ndarray) -> np.ndarray:
    """score / bound, 0 where the bound is 0."""
    out = np.zeros_like(score, dtype=np.float64)
    np.divide(score, bound, out=out, where=bound > 0)
    return out


def outer_sum(parts: list[np.ndarray]) -> np.ndarray:
    """Sums of one row of each part, shape (b_1, .., b_n, width)."""
    out = parts[0]
    for p in parts[1:]:
        out = out[..., None, :] + p
    return out


def linear_bound(head: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Largest head @ x over low <= x <= high, widened for rounding."""
    room = (SLACK - 1) * (np.abs(head) @ np.maximum(np.abs(low), np.abs(high)))
    return np.maximum(head, 0) @ high + np.minimum(head, 0) @ low + room


class Folding:
    """Scores of three modes as a function of two rows: one of a mode's entities, and one of a pair of the other two.

    ``width`` numbers are formed for a pair of boxes besides its bound.
    """

    width = 1

    def query(self, mid: np.ndarray, small: np.ndarray) -> np.ndarray:
        """Rows of a mode (n, r) folded with one row (r,) of another: (n, d)."""
        raise NotImplementedError

    def item(self, rows: np.ndarray) -> np.ndarray:
        """Rows of the third mode as the folded rows meet them: (n, d)."""
        raise NotImplementedError

    def cells(self, q: np.ndarray, p: np.ndarray) -> np.ndarray:
        """All scores of folded rows and items, but for rounding."""
        raise NotImplementedError

    def bound(self, q_low, q_high, p_low, p_high) -> np.ndarray:
        """Upper bounds of all scores within pairs of boxes, widened for rounding."""
        raise NotImplementedError

    def room(self, q: np.ndarray, p: np.ndarray) -> float:
        """How far ``cells`` may lie below the scorer's score."""
        raise NotImplementedError


class RoundedFolding(Folding):
    """Scores that are rounded afterwards, by at most ``digits`` places."""

    def __init__(self, inner: Folding, digits: int):
        self.inner, self.h, self.width = inner, 10.0**-digits, inner.width
        self.query, self.item, self.cells = inner.query, inner.item, inner.cells

    def bound(self, q_low, q_high, p_low, p_high):
        return self.inner.bound(q_low, q_high, p_low, p_high) + self.h

    def room(self, q, p):
        return self.inner.room(q, p) + self.h


def round_places(x, digits: int):
    """Rounded as SQL engines round doubles: scaled first, halves away from zero."""
    scaled = np.asarray(x, float) * 10.0**digits
    whole = np.trunc(scaled)
    half = np.abs(scaled - whole) == 0.5
    return np.where(half, whole + np.copysign(1.0, scaled), np.rint(scaled)) / 10.0**digits


class RoundedScorer(Scorer):
    """Another scorer's scores rounded to ``digits`` places, so that scores equal there are ties.

    A rounded score is at most h = 10**-digits above the score. With g' = (g**N + h)**(1/N) in
    each mode the product is at least the old product plus h (Hölder), so a bound stays one.
    """

    def __init__(self, inner: Scorer, digits: int):
        super().__init__(inner.factors, inner.rank)
        self.inner, self.digits, self.certificate = inner, digits, inner.certificate

    def potentials(self, n: int) -> DataFrame:
        size = float(self.arity)
        g = F.pow(F.pow("g", F.lit(size)) + F.lit(10.0**-self.digits), F.lit(1 / size))
        return self.inner.potentials(n).withColumn("g", g)

    def kernel(self):
        score, digits = self.inner.kernel(), self.digits
        return lambda rows: round_places(score(rows), digits)

    def grid_kernel(self):
        grid, digits = self.inner.grid_kernel(), self.digits
        return None if grid is None else lambda blocks: round_places(grid(blocks), digits)

    def prefix_bound(self):
        reach, room = self.inner.prefix_bound(), 10.0**-self.digits

        def bound(blocks, depth):
            got = reach(blocks, depth)
            return None if got is None else got + room

        return None if reach is None else bound

    def folded(self, mid: int, small: int, item: int):
        fold = self.inner.folded(mid, small, item)
        return None if fold is None else RoundedFolding(fold, self.digits)

    def score_column(self, vectors: list[str]) -> Column | None:
        column = self.inner.score_column(vectors)
        return None if column is None else F.round(column, self.digits)
