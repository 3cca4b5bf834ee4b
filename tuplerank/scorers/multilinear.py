"""CP, Tucker and deep Tucker scorers with norm potentials."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplerank.functions.vectors import unrolled_cp, unrolled_norm
from tuplerank.scorers.base import SLACK, Folding, Scorer, linear_bound


def _letters(n: int) -> str:
    return "abcdefghij"[:n]


class ProductFolding(Folding):
    """Scores that are inner products of a folded row and an item."""

    def item(self, rows):
        return rows

    def cells(self, q, p):
        return q @ p.T

    def bound(self, q_low, q_high, p_low, p_high):
        qc, qd, pc, pd = (q_low + q_high) / 2, (q_high - q_low) / 2, (p_low + p_high) / 2, (p_high - p_low) / 2
        size, other = np.abs(qc) + qd, np.abs(pc)
        left = np.concatenate([qc, size, qd], axis=1)
        return left @ np.concatenate([pc, pd + (SLACK - 1) * (other + pd), other], axis=1).T

    def room(self, q, p):
        return (SLACK - 1) * float(np.abs(q).max(axis=0) @ np.abs(p).max(axis=0))


class CPFolding(ProductFolding):
    def query(self, mid, small):
        return mid * small


class TuckerFolding(ProductFolding):
    """``core`` with the modes in the order folded first, folded second, item."""

    def __init__(self, core: np.ndarray):
        self.core = core

    def query(self, mid, small):
        return mid @ np.einsum("abc,b->ac", self.core, small)


class CPScorer(Scorer):
    """Sum over components of products.

    ``norm``: ``l2`` (Cauchy-Schwarz; needs two modes or more), ``holder`` (p = N, the
    tightest of equal exponents) or a number p with N / p >= 1. Integer vectors give
    exact integer scores up to 2**53 in blocks and 64 bits in columns.
    """

    certificate = "proved"

    def __init__(self, factors: list[DataFrame], rank: int, norm: str | float = "l2", exact: bool = False):
        super().__init__(factors, rank)
        self.p = {"l2": 2.0, "holder": float(len(factors))}.get(norm, norm) if isinstance(norm, str) else float(norm)
        if len(factors) / self.p < 1 - 1e-12:
            raise ValueError(f"p = {self.p} is no upper bound for {len(factors)} modes")
        self.exact = exact

    def potentials(self, n: int) -> DataFrame:
        g = unrolled_norm("vec", self.rank, self.p)
        return self.factors[n].select("idx", "vec", g.alias("g"))

    def kernel(self):
        def score(rows: list[np.ndarray]) -> np.ndarray:
            out = rows[0]
            for r in rows[1:]:
                out = out * r
            return out.sum(axis=1)

        return score

    def grid_kernel(self):
        def grid(blocks: list[np.ndarray]) -> np.ndarray:
            head = blocks[0]
            for b in blocks[1:-1]:
                head = (head[:, None, :] * b[None, :, :]).reshape(-1, b.shape[1])
            return (head @ blocks[-1].T).reshape([len(b) for b in blocks])

        return grid

    def prefix_bound(self):
        def bound(blocks: list[np.ndarray], depth: int) -> np.ndarray:
            head = blocks[0]
            for b in blocks[1:depth]:
                head = head[..., None, :] * b
            low = high = np.ones(head.shape[-1])
            for b in blocks[depth:]:
                ends = np.stack([x * y for x in (low, high) for y in (b.min(axis=0), b.max(axis=0))])
                low, high = ends.min(axis=0), ends.max(axis=0)
            return linear_bound(head, low, high)

        return bound

    def folded(self, mid: int, small: int, item: int) -> Folding:
        return CPFolding()

    def score_column(self, vectors: list[str]) -> Column:
        return unrolled_cp(vectors, self.rank)


def core_constant(core: np.ndarray, kind: str) -> float:
    """A constant c with score <= c * product of L2 norms: Frobenius or least unfolding norm."""
    if kind == "fro":
        return float(np.sqrt((np.asarray(core, float) ** 2).sum()))
    sides = [np.moveaxis(core, n, 0).reshape(core.shape[n], -1) for n in range(core.ndim)]
    return min(float(np.linalg.norm(s.astype(float), 2)) for s in sides)


class TuckerScorer(Scorer):
    """Core contracted with one row per mode; the core's norm is spread over the potentials."""

    certificate = "proved"

    def __init__(self, factors: list[DataFrame], core: np.ndarray, core_norm: str = "unfold"):
        super().__init__(factors, core.shape[0])
        self.core, self.core_norm = np.asarray(core), core_norm
        self.c = core_constant(self.core, core_norm)

    def potentials(self, n: int) -> DataFrame:
        g = unrolled_norm("vec", self.core.shape[n], 2) * F.lit(self.c ** (1.0 / self.arity))
        return self.factors[n].select("idx", "vec", g.alias("g"))

    def kernel(self):
        core, n = self.core, self.arity
        spec = _letters(n) + "," + ",".join("z" + c for c in _letters(n)) + "->z"

        def score(rows: list[np.ndarray]) -> np.ndarray:
            return np.einsum(spec, core, *rows, optimize=True)

        return score

    def grid_kernel(self):
        core, n = self.core, self.arity
        low, high = _letters(n), "pqrstuvwxy"[:n]
        spec = low + "," + ",".join(h + c for h, c in zip(high, low)) + "->" + high

        def grid(blocks: list[np.ndarray]) -> np.ndarray:
            return np.einsum(spec, core, *blocks, optimize=True)

        return grid

    def prefix_bound(self):
        core, n = self.core, self.arity

        def bound(blocks: list[np.ndarray], depth: int) -> np.ndarray | None:
            if depth < n - 1:
                return None
            head = np.asarray(core, float)
            for b in blocks[:-1]:  # modes that are contracted go to the end
                head = np.tensordot(head, b, (0, 1))
            last = blocks[-1]
            return linear_bound(np.moveaxis(head, 0, -1), last.min(axis=0), last.max(axis=0))

        return bound

    def folded(self, mid: int, small: int, item: int) -> Folding:
        return TuckerFolding(np.transpose(np.asarray(self.core, float), (mid, small, item)))

    def score_column(self, vectors: list[str]) -> Column:
        total = None
        for at in np.argwhere(self.core != 0):
            value = self.core[tuple(at)]
            term = F.lit(value.item())
            for v, r in zip(vectors, at):
                term = term * F.col(v)[int(r)]
            total = term if total is None else total + term
        return total if total is not None else F.lit(0.0)


class DeepTuckerScorer(TuckerScorer):
    """Tucker over rows that a small network per mode has transformed, once per entity.

    ``nets``: per mode (W1, b1, W2, b2); a row is W2 tanh(W1 z + b1) + b2.
    """

    def __init__(self, latent: list[DataFrame], nets: list[tuple[np.ndarray, ...]], core: np.ndarray, core_norm: str = "unfold"):
        super().__init__([transform_rows(f, net) for f, net in zip(latent, nets)], core, core_norm)
        self.latent, self.nets = latent, nets


def transform_rows(factors: DataFrame, net: tuple[np.ndarray, ...]) -> DataFrame:
    w1, b1, w2, b2 = net

    def apply(batches):
        for pdf in batches:
            z = np.array(pdf["vec"].tolist(), dtype=np.float64).reshape(len(pdf), -1)
            x = np.tanh(z @ w1 + b1) @ w2 + b2
            yield pd.DataFrame({"idx": pdf["idx"], "vec": list(x)})

    return factors.select("idx", "vec").mapInPandas(apply, "idx long, vec array<double>")
