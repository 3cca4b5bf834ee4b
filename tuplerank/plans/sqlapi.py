"""Retrieval from SQL: a view over a finished list, and a serial walk per partition as a UDTF."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from tuplerank.operators.blockwise import Report, block_topk
from tuplerank.scorers.base import Scorer
from tuplerank.space import TensorSpace


def create_topk_view(spark: SparkSession, name: str, space: TensorSpace, scorer: Scorer, k: int, mode: str = "exact", **options) -> Report:
    """Run block-wise retrieval and register its k rows as a temporary view."""
    report = block_topk(space, scorer, k, mode=mode, **options)
    report.topk.createOrReplaceTempView(name)
    return report


@udtf(returnType="query bigint, rank int, i bigint, j bigint, score double")
class LatticeWalk:
    """Top pairs per query key by a serial walk over two ranked lists.

    Input rows (PARTITION BY query): query, k, mode (0 or 1), idx, vec. Each partition is
    one small walk; partitions run in parallel.
    """

    def __init__(self):
        self.rows, self.query, self.k = ([], []), None, 1

    def eval(self, row):
        self.query, self.k = row["query"], row["k"]
        self.rows[row["mode"]].append((row["idx"], row["vec"]))

    def terminate(self):
        from tuplerank.operators.lattice import walk

        if all(self.rows):
            g, v, ids = [], [], []
            for part in self.rows:
                x = np.array([r[1] for r in part], float)
                norm, who = np.sqrt((x * x).sum(axis=1)), np.array([r[0] for r in part], np.int64)
                order = np.lexsort((who, -norm))
                g.append(norm[order])
                v.append(x[order])
                ids.append(who[order])
            out = walk(g, v, ids, lambda b: (b[0] * b[1]).sum(axis=1), set(), int(self.k))
            for rank, i, j, score in out.rows:
                yield self.query, rank, i, j, score


@udtf(returnType="cell bigint, i bigint, j bigint, bound double, score double")
class ExpandBlock:
    """Cells of a pair of blocks whose bound reaches tau: (combo, tau, idx1, g1, vec1, idx2, g2, vec2)."""

    def eval(self, combo: int, tau: float, idx1: list, g1: list, vec1: list, idx2: list, g2: list, vec2: list):
        a, b = np.array(vec1, float), np.array(vec2, float)
        bound = np.outer(g1, g2)
        score = a @ b.T
        for i, j in zip(*np.nonzero(bound >= tau)):
            yield int(combo), int(idx1[i]), int(idx2[j]), float(bound[i, j]), float(score[i, j])


def register_udtfs(spark: SparkSession) -> None:
    spark.udtf.register("lattice_walk", LatticeWalk)
    spark.udtf.register("expand_block", ExpandBlock)
