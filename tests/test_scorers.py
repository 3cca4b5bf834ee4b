import numpy as np
import pytest

from tests.helpers import brute, random_case, space_for, tables
from tuplerank import measures as M
from tuplerank.operators import block_topk
from tuplerank.scorers import CPScorer, DeepTuckerScorer, TuckerScorer
from tuplerank.scorers.multilinear import core_constant
from tuplerank.training import autograd as ag
from tuplerank.training.bpr import KINDS, forward, init_model, loss


def test_core_norm_is_needed():
    core = np.zeros((2, 2, 2))
    core[0, 0, 0], core[1, 1, 1], core[0, 1, 1] = 3, 1, 2
    assert abs(core_constant(core, "fro") - 3.7417) < 1e-3
    assert abs(core_constant(core, "unfold") - 3.0) < 1e-9


@pytest.mark.parametrize("norm", ["fro", "unfold"])
def test_tucker_exact_and_admissible(spark, norm):
    arrays, seen = random_case(4, (7, 6, 5), rank=2)
    core = np.arange(8).reshape(2, 2, 2) - 3
    f = tables(spark, arrays)
    scorer, space = TuckerScorer(f, core, norm), space_for(spark, f, seen)
    score = lambda rows: float(np.einsum("abc,a,b,c->", core, *rows))
    assert [r[:5] for r in block_topk(space, scorer, 8, b=3).rows] == brute(arrays, score, seen, 8)
    assert M.audit_admissibility(space, scorer).first()["violations"] == 0


def test_unscaled_tucker_is_not_admissible(spark):
    arrays = [np.array([[1, 0]])] * 3
    core = np.zeros((2, 2, 2))
    core[0, 0, 0] = 3
    f = tables(spark, arrays)
    scorer = TuckerScorer(f, core)
    scorer.c = 1.0
    assert M.audit_admissibility(space_for(spark, f, {(0, 0, 0)}), scorer).first()["violations"] == 1


@pytest.mark.parametrize("norm", ["l2", "holder", 1.0])
def test_cp_admissible(spark, norm):
    arrays, seen = random_case(6, (6, 6, 6))
    f = tables(spark, arrays)
    assert M.audit_admissibility(space_for(spark, f, seen), CPScorer(f, 3, norm)).first()["violations"] == 0


def test_too_large_exponent_is_refused(spark):
    f = tables(spark, random_case(6, (2, 2, 2))[0])
    with pytest.raises(ValueError):
        CPScorer(f, 3, 4.0)


def test_deep_tucker_transforms_once(spark):
    arrays, seen = random_case(9, (5, 4, 3), rank=2)
    rng = np.random.default_rng(0)
    nets = [(rng.normal(size=(2, 2)), rng.normal(size=2), rng.normal(size=(2, 2)), rng.normal(size=2)) for _ in range(3)]
    core = rng.normal(size=(2, 2, 2))
    f = tables(spark, arrays, "double")
    scorer = DeepTuckerScorer(f, nets, core)
    rows = [np.tanh(a @ n[0] + n[1]) @ n[2] + n[3] for a, n in zip(arrays, nets)]
    score = lambda r: float(np.einsum("abc,a,b,c->", core, *r))
    got = block_topk(space_for(spark, f, seen), scorer, 5, b=2).rows
    want = brute(rows, score, seen, 5)
    assert [r[1:4] for r in got] == [r[1:4] for r in want]
    assert np.allclose([r[4] for r in got], [r[4] for r in want])


@pytest.mark.parametrize("kind", KINDS)
def test_rewriting_keeps_the_score(spark, kind):
    ids = [np.arange(5), np.arange(4), np.arange(3)]
    shared = kind == "maxpool"
    model = init_model(kind, [ids[0]] * 3 if shared else ids, 4, seed=3, shared=shared)
    scorer = model.scorer(spark)
    space = space_for(spark, scorer.factors, {(0, 0, 0)})
    cells = M.scored_cells(space, scorer).collect()
    at = [np.array([r[c] for r in cells]) for c in space.columns]
    want = np.asarray(ag._v(forward(kind, model.params, at, shared, False)[0]))
    assert np.allclose([r["score"] for r in cells], want, atol=1e-9)
    assert np.allclose([r["bound"] * r["interaction"] for r in cells], want, atol=1e-9)
    if kind not in ("cp", "tucker", "deep_tucker"):
        assert all(r["bound"] > 1 for r in cells)
    else:
        assert max(r["interaction"] for r in cells) <= 1 + 1e-9


@pytest.mark.parametrize("kind", KINDS)
def test_gradients_against_differences(kind):
    ids = [np.arange(4)] * 3
    shared = kind == "maxpool"
    model = init_model(kind, ids, 3, seed=5, shared=shared, width=5)
    rng = np.random.default_rng(1)
    pos, neg = ([rng.integers(0, 4, 6) for _ in range(3)] for _ in range(2))
    value = lambda p: float(ag._v(loss(kind, p, pos, neg, shared, 0.1, 2.0)))
    nodes = {k: ag.Var(v) for k, v in model.params.items()}
    ag.backward(loss(kind, nodes, pos, neg, shared, 0.1, 2.0))
    for name, v in model.params.items():
        if nodes[name].grad is None:
            continue
        spot = tuple(rng.integers(0, s) for s in v.shape)
        up, down = ({k: x.copy() for k, x in model.params.items()} for _ in range(2))
        up[name][spot] += 1e-5
        down[name][spot] -= 1e-5
        assert abs((value(up) - value(down)) / 2e-5 - nodes[name].grad[spot]) < 1e-5, name
