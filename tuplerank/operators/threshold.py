"""Set-at-a-time retrieval above a threshold.

A few block combinations give a k-th score tau. Every tuple of the answer then has a
bound of at least tau, so each mode, each pair of modes and each (pair, block of the
last mode) can be cut by what the rest could contribute at most. The survivors are
counted before they are enumerated: up to a limit they are scored in generated code and
anti-joined to the mask, above it block-wise retrieval goes on from the seed instead.

The first block of a mode meets every partial tuple, so it is a hot key of the join:
partial tuples are salted by their own hash and the mode's rows are repeated for each salt.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplerank.operators.blockwise import Budget, block_topk, rank_modes, resume
from tuplerank.operators.enumeration import number_rows
from tuplerank.scorers.base import SLACK, Scorer
from tuplerank.space import TensorSpace


#: Copies of a mode's rows in the join with partial tuples.
SALTS = 16
#: Survivors that are worth enumerating.
MAX_SURVIVORS = 2_000_000_000


@dataclass
class ThresholdResult:
    topk: DataFrame
    tau: float
    exact: bool
    survivors: DataFrame | None


def _fits(value: Column, tau: float) -> Column:
    return value * F.lit(SLACK) >= F.lit(tau)


def bounded_cells(space: TensorSpace, ranked: list[DataFrame], tau: float, with_vectors: bool = True) -> DataFrame:
    """All tuples (i1.., v1.., bound) whose bound reaches ``tau`` > 0; no cross product is formed.

    The modes are joined in turn. A partial tuple meets only those blocks of the next
    mode whose maximum, with the maxima of the modes after it, can still reach tau; the
    number of such blocks is read off the short list of block maxima, as blocks are in
    falling order.
    """
    tops = []
    for r in ranked:
        rows = r.groupBy("block").agg(F.max("g").alias("g")).collect()  # one row per block
        tops.append([x["g"] for x in sorted(rows, key=lambda x: x["block"])])
    heads = [t[0] if t else 0.0 for t in tops]
    cells = None
    for n, (c, r) in enumerate(zip(space.columns, ranked)):
        rest = prod(heads[n + 1 :])
        others = prod(heads[:n]) * rest
        mode = r.where(_fits(F.col("g") * F.lit(others), tau))
        vec = [F.col("vec").alias(f"v{n + 1}")] if with_vectors else []
        mode = mode.select("block", F.col("idx").alias(c), F.col("g").alias(f"g{n + 1}"), *vec)
        if cells is None:
            cells = mode.drop("block").withColumn("bound", F.col("g1"))
            continue
        maxima = F.array(*[F.lit(float(x)) for x in tops[n]])
        open_blocks = F.size(F.filter(maxima, lambda x: _fits(F.col("bound") * x * F.lit(rest), tau)))
        cells = (
            cells.where(_fits(F.col("bound") * F.lit(heads[n] * rest), tau))
            .withColumn("block", F.explode(F.sequence(F.lit(0), open_blocks - 1)))
            .withColumn("salt", F.pmod(F.xxhash64(*space.columns[:n]), F.lit(SALTS)).cast("int"))
            .join(mode.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))), ["block", "salt"])
            .drop("block", "salt")
            .withColumn("bound", F.col("bound") * F.col(f"g{n + 1}"))
            .where(_fits(F.col("bound") * F.lit(rest), tau))
        )
    return cells


def survivor_count(space: TensorSpace, scorer: Scorer, tau: float, b: int = 200) -> DataFrame:
    """(survivors): how many cells, masked ones included, have a bound of at least tau > 0."""
    ranked = rank_modes(space, scorer, b)
    return bounded_cells(space, ranked, tau, with_vectors=False).agg(F.count("*").alias("survivors"))


def threshold_topk(space: TensorSpace, scorer: Scorer, k: int, b: int = 200, seed_blocks: int = 4, tau: float | None = None, max_survivors: int = MAX_SURVIVORS) -> ThresholdResult:
    """The k best as a DataFrame plan above a seeded threshold.

    Without a positive threshold (fewer than k tuples in the seed blocks, or scores not
    above 0) nothing can be cut, and with more than ``max_survivors`` tuples above it too
    little is: block-wise retrieval answers instead.
    """
    if space.tuple_filter:
        raise ValueError("predicates over several modes need block_topk")
    seed = None
    if tau is None:
        seed = block_topk(space, scorer, k, b, budget=Budget(blocks=seed_blocks), wave=seed_blocks)
        tau = seed.tau
        if not tau > 0 or seed.gap is None:
            return ThresholdResult(resume(seed).topk.select("rank", *space.columns, "score"), tau, True, None)
    vectors = [f"v{n + 1}" for n in range(space.arity)]
    column = scorer.score_column(vectors)
    if column is None:
        raise ValueError("this scorer has no column form; use block_topk")
    ranked = rank_modes(space, scorer, b)
    if bounded_cells(space, ranked, tau, with_vectors=False).count() > max_survivors:
        done = resume(seed) if seed else block_topk(space, scorer, k, b)
        return ThresholdResult(done.topk.select("rank", *space.columns, "score"), tau, True, None)
    cells = bounded_cells(space, ranked, tau)
    scored = cells.select(*space.columns, "bound", column.alias("score")).where(F.col("score") >= F.lit(tau))
    free = scored.join(space.mask.select(*space.columns), space.columns, "left_anti")
    best = free.orderBy(F.desc("score"), *space.columns).limit(k)
    return ThresholdResult(number_rows(best.select(*space.columns, "score"), space.columns), tau, scorer.certificate == "proved", cells)
