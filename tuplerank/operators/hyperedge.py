"""Retrieval of unseen hyperedges: encoders over incidences, max-pool scorer, one node list."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplerank.operators.blockwise import Report, block_topk
from tuplerank.scorers.base import Scorer
from tuplerank.space import TensorSpace, tuple_columns
from tuplerank.storage import cut

ENCODERS = ("hg_conv", "hg_spectral", "hg_two_way")


def degrees(incidence: DataFrame) -> DataFrame:
    """incidence with deg (edges of the node) and size (nodes of the edge)."""
    d = incidence.groupBy("node").agg(F.count("*").alias("deg"))
    s = incidence.groupBy("edge").agg(F.count("*").alias("size"))
    return incidence.join(d, "node").join(s, "edge")


def _sum_by(rows: DataFrame, key: str, width: int, weight) -> DataFrame:
    """Weighted vector sums per key, one generated-code aggregate per component."""
    parts = [F.sum(F.col("vec")[r] * weight).alias(f"s{r}") for r in range(width)]
    out = rows.groupBy(key).agg(*parts)
    return out.select(key, F.array(*[F.col(f"s{r}") for r in range(width)]).alias("vec"))


def _apply(rows: DataFrame, key: str, theta: np.ndarray, nonlinear: bool) -> DataFrame:
    def run(batches):
        for pdf in batches:
            x = np.array(pdf["vec"].tolist(), float).reshape(len(pdf), -1) @ theta
            yield pd.DataFrame({key: pdf[key], "vec": list(np.maximum(x, 0.0) if nonlinear else x)})

    return rows.select(key, "vec").mapInPandas(run, f"{key} long, vec array<double>")


def encode(incidence: DataFrame, features: DataFrame, thetas: list, kind: str = "hg_conv", alpha: float = 0.0, beta: float = 0.0) -> DataFrame:
    """(node, vec) after one layer per element of ``thetas``.

    hg_conv: mean over edges of edge means. hg_spectral: the symmetric normalisation, degree
    to the power -1/2 on both sides. hg_two_way: non-linear at edges (theta a pair) and at
    nodes, means weighted by degree**beta and size**alpha. The last layer is linear.
    """
    if kind not in ENCODERS:
        raise ValueError(kind)
    h, x = cut(degrees(incidence)), features.select("node", "vec")
    for layer, theta in enumerate(thetas):
        last = layer == len(thetas) - 1
        theta_e, theta_v = theta if kind == "hg_two_way" else (None, theta)
        width = int(theta_e.shape[0] if theta_e is not None else theta_v.shape[0])
        at = h.join(x, "node")
        if kind == "hg_two_way":
            w = F.pow(F.col("deg").cast("double"), F.lit(beta))
            norm = h.groupBy("edge").agg(F.sum(w).alias("z"))
            e = _sum_by(at.join(norm, "edge"), "edge", width, w / F.col("z"))
            e = _apply(e, "edge", theta_e, True)
            w = F.pow(F.col("size").cast("double"), F.lit(alpha))
            norm = h.groupBy("node").agg(F.sum(w).alias("z"))
            v = _sum_by(h.join(e, "edge").join(norm, "node"), "node", int(theta_v.shape[0]), w / F.col("z"))
        else:
            half = kind == "hg_spectral"
            w = F.pow(F.col("deg").cast("double"), F.lit(-0.5)) if half else F.lit(1.0)
            e = _sum_by(at, "edge", width, w / F.col("size"))
            w = F.pow(F.col("deg").cast("double"), F.lit(-0.5)) if half else 1.0 / F.col("deg")
            v = _sum_by(h.join(e, "edge"), "node", width, w)
        x = cut(_apply(v, "node", theta_v, not last))
    return x


def size_three(incidence: DataFrame, size: int = 3) -> DataFrame:
    """Edges with exactly ``size`` nodes as rising tuples i1 < i2 < ..."""
    rows = incidence.groupBy("edge").agg(F.sort_array(F.collect_set("node")).alias("t")).where(F.size("t") == size)
    return rows.select(*[F.col("t")[k].alias(c) for k, c in enumerate(tuple_columns(size))]).distinct()


def hyperedge_topk(nodes: DataFrame, observed: DataFrame, scorer: Scorer, k: int, tuple_space: str = "unordered_distinct", b: int = 200, **options) -> Report:
    """The k best unseen node sets of the size of ``observed``'s tuples (rising order).

    ``nodes`` has idx. ``unordered_distinct`` visits every set once; ``ordered`` visits all
    tuples, repeats included, and masks every permutation of an observed set.
    """
    n = len(observed.columns)
    if tuple_space == "ordered":
        from itertools import permutations

        cols = tuple_columns(n)
        turned = [observed.select(*[F.col(cols[p]).alias(c) for c, p in zip(cols, perm)]) for perm in permutations(range(n))]
        mask = turned[0]
        for t in turned[1:]:
            mask = mask.unionByName(t)
        space = TensorSpace([nodes] * n, mask)
        return block_topk(space, scorer, k, b, **options)
    space = TensorSpace([nodes] * n, observed)
    return block_topk(space, scorer, k, b, symmetric=True, **options)


def hyperedge_enumeration(nodes: DataFrame, observed: DataFrame, scorer: Scorer, k: int) -> DataFrame:
    """The same by scoring every set: the network without the engine."""
    from tuplerank.operators.enumeration import number_rows

    cols = tuple_columns(len(observed.columns))
    table = scorer.factors[0].join(nodes.select("idx"), "idx", "left_semi")
    cells = None
    for j, c in enumerate(cols):
        part = table.select(F.col("idx").alias(c), F.col("vec").alias(f"v{j}"))
        cells = part if cells is None else cells.join(part, F.col(cols[j - 1]) < F.col(c))
    kernel = scorer.kernel()

    def run(batches):
        for pdf in batches:
            rows = [np.array(pdf[f"v{j}"].tolist(), float).reshape(len(pdf), -1) for j in range(len(cols))]
            yield pdf[cols].assign(score=kernel(rows))

    scored = cells.mapInPandas(run, ", ".join(f"{c} long" for c in cols) + ", score double")
    best = scored.join(observed, cols, "left_anti").orderBy(F.desc("score"), *cols).limit(k)
    return number_rows(best, cols)


class IntegerMaxPool(Scorer):
    """Weighted maximum of non-negative integer rows: exact, symmetric and with a proved bound.

    s = sum over r of w_r * max over members; with w >= 0 and rows >= 0 every maximum is at most
    the sum of the members' values, so 1 + (w . x) per member gives a product above s.
    """

    certificate = "proved"

    def __init__(self, table: DataFrame, weights: list[int], n: int = 3):
        super().__init__([table] * n, len(weights))
        self.weights = np.asarray(weights, float)

    def potentials(self, n: int) -> DataFrame:
        mass = F.lit(0.0)
        for r, w in enumerate(self.weights):
            mass = mass + F.lit(float(w)) * F.col("vec")[r]
        return self.factors[n].select("idx", "vec", (1.0 + mass).alias("g"))

    def kernel(self):
        weights = self.weights

        def score(rows):
            out = rows[0]
            for x in rows[1:]:
                out = np.maximum(out, x)
            return out @ weights

        return score

    def score_column(self, vectors):
        out = F.lit(0.0)
        for r, w in enumerate(self.weights):
            out = out + F.lit(float(w)) * F.greatest(*[F.col(v)[r] for v in vectors])
        return out
