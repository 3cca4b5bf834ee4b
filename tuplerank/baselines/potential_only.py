"""Ranking by the product of potentials alone, and rank aggregation over sorted lists."""

from __future__ import annotations

from math import prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplerank.functions.vectors import unrolled_norm
from tuplerank.operators.blockwise import block_topk
from tuplerank.operators.boxes import BoxSearch
from tuplerank.operators.enumeration import number_rows
from tuplerank.scorers.base import Folding, Scorer
from tuplerank.scorers.multilinear import CPFolding
from tuplerank.space import TensorSpace
from tuplerank.storage import cut


class _PotentialScorer(Scorer):
    """Scores a tuple by its bound: rows are the potentials themselves (R = 1)."""

    certificate = "proved"

    def __init__(self, tables: list[DataFrame]):
        super().__init__([t.select("idx", F.array("g").alias("vec")) for t in tables], 1)

    def potentials(self, n: int) -> DataFrame:
        return self.factors[n].select("idx", "vec", F.col("vec")[0].alias("g"))

    def kernel(self):
        def score(rows):
            out = rows[0][:, 0]
            for r in rows[1:]:
                out = out * r[:, 0]
            return out

        return score

    def folded(self, mid: int, small: int, item: int) -> Folding:
        return CPFolding()

    def score_column(self, vectors):
        out = F.col(vectors[0])[0]
        for v in vectors[1:]:
            out = out * F.col(v)[0]
        return out


def potential_scorer(scorer: Scorer, variant: str = "l2") -> Scorer:
    """``l2``: norms of the rows; ``learned``: the scorer's own (learned, shared) potentials."""
    if variant == "l2":
        tables = [f.select("idx", unrolled_norm("vec", scorer.rank, 2).alias("g")) for f in scorer.factors]
    else:
        tables = [scorer.potentials(n).select("idx", "g") for n in range(scorer.arity)]
    return _PotentialScorer(tables)


def potential_only_topk(space: TensorSpace, scorer: Scorer, k: int, variant: str = "l2", b: int = 200, search: BoxSearch | None = None) -> DataFrame:
    """The k best unmasked tuples by the product of potentials; the interaction is dropped.

    ``search``: the space's box search, where its masked tuples are placed already.
    """
    if search is not None:
        return search.topk(potential_scorer(scorer, variant), k)
    return block_topk(space, potential_scorer(scorer, variant), k, b).topk.select("rank", *space.columns, "score")


def rank_aggregate(space: TensorSpace, scorer: Scorer, k: int, depth: int = 16) -> DataFrame:
    """Threshold-style aggregation of the sorted potential lists, product as aggregate.

    The threshold of a depth is the largest product with one list at that place and the
    others at their heads: every tuple above it lies within the prefixes. Those tuples are
    read by ranked access (``bounded_cells``), so no product of prefixes is formed; the depth
    doubles until k unmasked tuples reach its threshold.
    """
    from tuplerank.operators.blockwise import rank_modes
    from tuplerank.operators.threshold import bounded_cells

    base = potential_scorer(scorer)
    ranked = rank_modes(space, base, 200)
    sizes = [r.count() for r in ranked]
    while True:
        tops, nexts = [], []
        for r in ranked:
            by = {x["rank"]: x["g"] for x in r.where(F.col("rank").isin(1, depth + 1)).select("rank", "g").collect()}
            tops.append(by.get(1, 0.0))
            nexts.append(by.get(depth + 1))
        limit = max((prod(t for m, t in enumerate(tops) if m != n) * g for n, g in enumerate(nexts) if g is not None), default=0.0)
        if limit <= 0 or all(depth >= s for s in sizes):  # zeros or everything: nothing left to cut by
            return block_topk(space, base, k).topk.select("rank", *space.columns, "score")
        cells = bounded_cells(space, ranked, limit, with_vectors=False).select(*space.columns, F.col("bound").alias("score"))
        free = cells.where(F.col("score") > limit).join(space.mask.select(*space.columns), space.columns, "left_anti")
        best = cut(free.orderBy(F.desc("score"), *space.columns).limit(k))
        if best.count() >= k:
            return number_rows(best, space.columns)
        depth *= 2
