import numpy as np
import pytest

from tests.helpers import brute, cp, random_case, space_for, tables
from tuplerank.operators import Budget, block_topk, full_enumeration, lattice_topk, rank_mode, resume, survivor_count, threshold_topk
from tuplerank.operators.frontier import BlockFrontier
from tuplerank.plans import plan_text
from tuplerank.scorers import CPScorer
from tuplerank.space import TensorSpace

MICRO = [[(3, 4), (1, 0), (0, 2), (-1, 1)], [(2, 1), (0, 3), (1, -1)], [(1, 2), (2, 0), (0, 1)]]
SEEN = {(0, 1, 0), (0, 0, 1), (2, 2, 2)}


def rows(df):
    return [tuple(r) for r in df.orderBy("rank").collect()]


@pytest.mark.parametrize("norm,k,pops,pushes,gap", [("l2", 1, 7, 10, 13.4164), ("l2", 3, 9, 14, 11.1803), ("holder", 1, 4, 8, 13.4938), ("holder", 3, 7, 12, 11.7879)])
def test_walk_on_the_small_example(spark, norm, k, pops, pushes, gap):
    f = tables(spark, MICRO)
    trace = []
    out = lattice_topk(space_for(spark, f, SEEN), CPScorer(f, 2, norm), k, trace=trace)
    want = [(1, 0, 0, 0, 14.0), (2, 0, 1, 2, 12.0), (3, 2, 1, 0, 12.0)][:k]
    assert out.rows == want and len(trace) == pops and out.expanded == pushes
    assert abs(out.gap + out.tau - gap) < 1e-3
    bounds = [b for _, b, _ in trace]
    assert bounds == sorted(bounds, reverse=True)


def test_visited_set_gives_the_same_list(spark):
    f = tables(spark, MICRO)
    s = space_for(spark, f, SEEN)
    assert lattice_topk(s, CPScorer(f, 2), 5, successors="all").rows == lattice_topk(s, CPScorer(f, 2), 5).rows


@pytest.mark.parametrize("sizes,b,k", [((6, 5, 4), 2, 7), ((6, 5, 4), 7, 1), ((9, 8), 3, 10), ((4, 3, 3, 3), 2, 12), ((5, 4, 3), 1, 500)])
@pytest.mark.parametrize("norm", ["l2", "holder"])
def test_exact_modes_equal_brute_force(spark, sizes, b, k, norm):
    arrays, seen = random_case(sum(sizes) + k, sizes)
    f = tables(spark, arrays)
    space, scorer = space_for(spark, f, seen), CPScorer(f, 3, norm)
    want = brute(arrays, cp, seen, k)
    for wave in (1, 8):
        got = block_topk(space, scorer, k, b=b, wave=wave)
        assert [r[: len(sizes) + 2] for r in got.rows] == want
    assert [tuple(r) for r in rows(threshold_topk(space, scorer, k, b=b).topk)] == want
    assert [tuple(r) for r in rows(full_enumeration(space, scorer, k))] == want


def test_ties_zero_rows_and_negative_scores(spark):
    cases = [
        [np.ones((4, 2), int)] * 3,
        [np.array([[0, 0], [1, 1], [0, 0]])] * 3,
        [-np.ones((3, 2), int), np.ones((3, 2), int), np.ones((3, 2), int)],
    ]
    for arrays in cases:
        f = tables(spark, arrays)
        want = brute(arrays, cp, {(0, 0, 0)}, 6)
        got = block_topk(space_for(spark, f, {(0, 0, 0)}), CPScorer(f, 2), 6, b=2)
        assert [r[:5] for r in got.rows] == want


def test_all_best_tuples_observed(spark):
    arrays, _ = random_case(3, (6, 5, 4))
    best = {r[1:4] for r in brute(arrays, cp, set(), 30)}
    f = tables(spark, arrays)
    assert [r[:5] for r in block_topk(space_for(spark, f, best), CPScorer(f, 3), 5, b=2).rows] == brute(arrays, cp, best, 5)


def test_null_and_duplicate_masks(spark):
    f = tables(spark, MICRO)
    seen = spark.createDataFrame([(0, 1, 0), (0, 1, 0), (None, 1, 1), (0, 0, 1), (2, 2, 2)], "i1 long, i2 long, i3 long")
    space = TensorSpace([x.select("idx") for x in f], seen)
    assert space.size() == 36 - 3
    assert [r[:5] for r in block_topk(space, CPScorer(f, 2), 2, b=2).rows] == [(1, 0, 0, 0, 14.0), (2, 0, 1, 2, 12.0)]
    empty = TensorSpace([x.select("idx").limit(0) if i == 1 else x.select("idx") for i, x in enumerate(f)], seen)
    assert block_topk(empty, CPScorer(f, 2), 2).rows == []


def test_predicates_and_pins(spark):
    arrays, seen = random_case(8, (7, 5, 4))
    f = tables(spark, arrays)
    space, scorer = space_for(spark, f, seen), CPScorer(f, 3)
    inside = lambda t: t[0] > 2 and t[1] == 3
    want = [r[1:] for r in brute(arrays, cp, seen, 10_000) if inside(r[1:4])][:6]
    got = block_topk(space.where(0, "idx > 2").pin(1, 3), scorer, 6, b=2)
    assert [r[1:5] for r in got.rows] == want


def test_anytime_budgets_and_resume(spark):
    arrays, seen = random_case(5, (20, 15, 10), span=9)
    f = tables(spark, arrays)
    space, scorer = space_for(spark, f, seen), CPScorer(f, 3)
    exact = block_topk(space, scorer, 5, b=4, wave=1)
    last = 0
    for alpha in (0.5, 0.9, 1.0):
        r = block_topk(space, scorer, 5, b=4, mode="anytime", alpha=alpha, wave=1)
        assert last <= r.blocks_visited <= exact.blocks_visited
        last = r.blocks_visited
    same = block_topk(space, scorer, 5, b=4, mode="anytime", alpha=1.0, m_fixed=1.0, wave=1)
    assert (same.rows, same.blocks_visited) == (exact.rows, exact.blocks_visited)
    part = block_topk(space, scorer, 5, b=4, budget=Budget(blocks=2), wave=1)
    assert part.blocks_visited == 2 and part.stop_reason == "block budget"
    assert resume(part).rows == exact.rows
    few = block_topk(space, scorer, 5, b=4, budget=Budget(candidates=10), wave=1)
    assert few.stop_reason == "candidate budget" and few.evaluated >= 10
    assert block_topk(space, scorer, 5, b=4, budget=Budget(seconds=0)).stop_reason == "time budget"


def test_strict_ties_are_a_valid_set(spark):
    arrays = [np.ones((4, 2), int)] * 3
    f = tables(spark, arrays)
    got = block_topk(space_for(spark, f, {(0, 0, 0)}), CPScorer(f, 2), 3, b=2, ties="strict")
    assert [r[4] for r in got.rows] == [2.0] * 3


def test_frontier_orders_everything_once():
    maxima = [[9.0, 5.0, 1.0], [8.0, 8.0], [3.0, 2.0, 1.0, 0.5]]
    lazy, eager = BlockFrontier(maxima), BlockFrontier(maxima, lazy=False)
    a = [lazy.take() for _ in range(24)]
    b = [eager.take() for _ in range(24)]
    assert a == b and lazy.head() is None and len({j for _, j in a}) == 24
    same = [[5.0, 3.0, 2.0, 1.0]] * 3
    sym = BlockFrontier(same, symmetric=True)
    got = []
    while sym.head() is not None:
        got.append(sym.take())
    full = BlockFrontier(same, lazy=False, symmetric=True)
    assert got == [full.take() for _ in range(20)] and full.head() is None


def test_rank_has_no_global_window(spark):
    df = spark.range(1000).selectExpr("id as idx", "cast(id % 7 as double) as g")
    got = [r["idx"] for r in rank_mode(df, 5).orderBy("rank").collect()]
    assert got == sorted(range(1000), key=lambda i: (-(i % 7), i))
    assert rank_mode(df.limit(0)).count() == 0


def test_threshold_plan_has_no_cross_product(spark):
    arrays, seen = random_case(8, (30, 20, 10))
    f = tables(spark, arrays)
    out = threshold_topk(space_for(spark, f, seen), CPScorer(f, 3), 5, b=5, seed_blocks=1)
    if out.survivors is not None:
        text = plan_text(out.topk)
        assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text


def test_survivor_count(spark):
    arrays, seen = random_case(2, (8, 7, 6))
    f = tables(spark, arrays)
    space, scorer = space_for(spark, f, seen), CPScorer(f, 3)
    norms = [np.linalg.norm(a, axis=1) for a in arrays]
    bound = np.einsum("a,b,c->abc", *norms)
    for tau in (5.0, 50.0, 150.0):
        assert survivor_count(space, scorer, tau, 3).first()[0] == int((bound * (1 + 1e-9) >= tau).sum())
