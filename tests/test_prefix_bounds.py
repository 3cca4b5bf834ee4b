"""Bounds of prefixes, and grids of networks, against scores of single cells."""

import numpy as np
import pytest

from tests.helpers import space_for, tables
from tuplerank.operators import block_topk, full_enumeration
from tuplerank.operators.evaluate import Evaluator, Task
from tuplerank.queries import integer_core
from tuplerank.scorers import CPScorer, RoundedScorer, TuckerScorer, fixed_deep_tucker, fixed_net

KINDS = ["cp", "tucker", "deep_tucker", "mlp", "conv", "additive"]


def scorer_of(spark, kind, arrays):
    factors, r = tables(spark, arrays), arrays[0].shape[1]
    core = integer_core()
    if kind == "cp":
        return CPScorer(factors, r)
    if kind == "tucker":
        return TuckerScorer(factors, core)
    if kind == "deep_tucker":
        return RoundedScorer(fixed_deep_tucker(factors, core, r), 6)
    return fixed_net(kind, factors, r)


@pytest.mark.parametrize("kind", KINDS)
def test_bounds_hold_and_grid_is_the_kernel(spark, kind):
    rng = np.random.default_rng(2)
    blocks = [rng.integers(-9, 10, (s, 8)).astype(float) for s in (7, 6, 5)]
    scorer = scorer_of(spark, kind, [b.astype(int) for b in blocks])
    where = np.indices((7, 6, 5)).reshape(3, -1)
    score = scorer.kernel()([b[w] for b, w in zip(blocks, where)]).reshape(7, 6, 5)
    assert np.allclose(scorer.grid_kernel()(blocks), score, rtol=1e-12)
    bound, tight = scorer.prefix_bound(), 0
    for depth, top in ((1, score.max(axis=(1, 2))), (2, score.max(axis=2))):
        got = bound(blocks, depth)
        tight += got is not None
        assert got is None or got.shape == top.shape and (got >= top).all()
    assert tight


@pytest.mark.parametrize("kind", ["mlp", "conv", "additive"])
def test_cells_out_of_reach_are_not_scored(spark, kind):
    rng = np.random.default_rng(4)
    arrays = [rng.integers(-9, 10, (s, 8)) * np.arange(1, s + 1)[:, None] for s in (40, 6, 5)]
    scorer, scored = scorer_of(spark, kind, arrays), []
    kernel = scorer.kernel()

    def count(rows):
        scored.append(len(rows[0]))
        return kernel(rows)

    cells = scorer.grid_kernel()([a.astype(float) for a in arrays])
    tau = float(np.sort(cells.ravel())[-20])
    work = Evaluator(Task(3, count, None, 10, tau, reach=scorer.prefix_bound()))
    _, survivors, _ = work.combination([np.arange(len(a)) for a in arrays], [np.full(len(a), 1e3) for a in arrays], [a.astype(float) for a in arrays], None)
    assert survivors == cells.size and sum(scored) < cells.size / 2
    assert list(work.score) == sorted(cells.ravel())[::-1][:10]


@pytest.mark.parametrize("kind", KINDS)
def test_list_is_that_of_enumeration(spark, kind):
    rng = np.random.default_rng(6)
    arrays = [rng.integers(-9, 10, (s, 8)) for s in (60, 12, 9)]
    scorer = scorer_of(spark, kind, arrays)
    space = space_for(spark, scorer.factors, {(int(a), int(b), int(c)) for a, b, c in zip(rng.integers(0, 60, 800), rng.integers(0, 12, 800), rng.integers(0, 9, 800))})
    got = block_topk(space, scorer, 40, b=5).topk
    want = full_enumeration(space, scorer, 40)
    rows = [sorted((r["rank"], r["i1"], r["i2"], r["i3"], round(r["score"], 6)) for r in x.collect()) for x in (got, want)]
    assert rows[0] == rows[1]
