import numpy as np
import pytest

from tests.helpers import brute, cp, random_case, space_for, tables
from tuplerank.baselines import METHODS, CoupledTooLarge, couple_modes, mips_topk, potential_only_topk, rank_aggregate
from tuplerank.scorers import CPScorer, TuckerScorer


@pytest.fixture(scope="module")
def case(spark):
    arrays, seen = random_case(11, (14, 9, 8), rank=4)
    f = tables(spark, arrays)
    return arrays, seen, space_for(spark, f, seen), CPScorer(f, 4)


@pytest.mark.parametrize("method", [m for m in METHODS if m != "quantised"])
@pytest.mark.parametrize("mode", [None, 1])
def test_exact_methods(case, method, mode):
    arrays, seen, space, scorer = case
    got = [tuple(r) for r in mips_topk(space, scorer, 15, method, mode, bucket=8).orderBy("rank").collect()]
    assert got == brute(arrays, cp, seen, 15)


def test_quantised_recall(case):
    arrays, seen, space, scorer = case
    got = {tuple(r)[1:4] for r in mips_topk(space, scorer, 15, "quantised", leaf_count=8, probe=6).collect()}
    assert len(got & {r[1:4] for r in brute(arrays, cp, seen, 15)}) >= 12


def test_registered_quantised_recall(spark, sf):
    """Settings of the registered query, against the flat list of the same table."""
    from tuplerank.queries import mips_flat, mips_quantised, quantised_list

    got, want = ({tuple(r[f"i{m}"] for m in (1, 2, 3)) for r in q(spark, sf).collect()} for q in (quantised_list, mips_flat))
    assert len(want) == 100 and len(got & want) >= 95
    assert [tuple(r) for r in mips_quantised(spark, sf).collect()] == [(0.9, True, 100)]


def test_kronecker_coupling(spark):
    arrays, seen = random_case(5, (6, 5, 4), rank=2)
    core = np.arange(8).reshape(2, 2, 2) - 4
    f = tables(spark, arrays)
    got = [tuple(r) for r in mips_topk(space_for(spark, f, seen), TuckerScorer(f, core), 9).orderBy("rank").collect()]
    assert got == brute(arrays, lambda r: float(np.einsum("abc,a,b,c->", core, *r)), seen, 9)


def test_guard(case):
    _, _, space, scorer = case
    with pytest.raises(CoupledTooLarge):
        couple_modes(space, scorer, 0, max_bytes=100)
    assert couple_modes(space, scorer)[2] == 0  # the largest mode asks


def test_potential_only_and_aggregation(case):
    arrays, seen, space, scorer = case
    norm = lambda r: float(np.prod([np.linalg.norm(x) for x in r]))
    want = brute(arrays, norm, seen, 12)
    for df in (potential_only_topk(space, scorer, 12, b=4), rank_aggregate(space, scorer, 12, depth=2)):
        got = [tuple(r) for r in df.orderBy("rank").collect()]
        assert np.allclose([r[-1] for r in got], [r[-1] for r in want])


def test_blocks_of_queries_meet_their_own_masks(spark, monkeypatch):
    """With several blocks of queries the masks are dealt out among them, and the list stays the exact one."""
    from tuplerank.baselines import mips

    monkeypatch.setattr(mips, "QUERY_BLOCK", 5)
    arrays, observed = random_case(8, (17, 4, 3))
    factors = tables(spark, arrays)
    want = brute(arrays, cp, observed, 12)
    for method in ("flat", "norm_bucket"):
        got = mips.mips_topk(space_for(spark, factors, observed), CPScorer(factors, 3), 12, method, query_mode=0)
        assert [tuple(r) for r in got.orderBy("rank").collect()] == want


def test_rows_out_of_reach_are_not_ranked(monkeypatch):
    from tuplerank.baselines import mips

    rng, calls, rank = np.random.default_rng(1), [], np.argpartition
    Q, P = rng.random((30, 4)), np.concatenate([rng.random((2048, 4)) + 1, rng.random((2048, 4)) / 100])
    opts = {"leaves": P[:1], "subs": [], "books": [], "probe": 1, "rescore": 500}
    monkeypatch.setattr(mips.np, "argpartition", lambda *a: calls.append(a) or rank(*a))
    free = lambda qi, pi: np.zeros(len(qi), bool)
    lists = []
    for method in ("quantised", "flat"):
        out = mips._List(10)
        mips._SCAN[method](Q, P, out, free, 0, opts)
        lists.append(np.sort(out.shrink()[0]))
    assert len(calls) == 1 and len(lists[0]) == 10
    assert np.allclose(lists[1], np.sort((Q @ P.T).ravel())[-10:])
