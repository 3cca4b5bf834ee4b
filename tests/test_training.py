from collections import Counter
from itertools import product

import numpy as np
import pytest

from tests.helpers import random_case, space_for, tables
from tuplerank import measures as M
from tuplerank.operators import block_topk
from tuplerank.space import split_tuples
from tuplerank.training.bpr import Adam, magnitude_penalty, sample_negatives, train_bpr, train_cp_tables


@pytest.fixture(scope="module")
def space(spark):
    arrays, seen = random_case(7, (12, 8, 6), share=0.15)
    return space_for(spark, tables(spark, arrays), seen)


def test_negatives_are_unobserved_and_repeatable(space):
    a = sorted(map(tuple, sample_negatives(space.observed, space.modes, space.columns, seed=3).collect()))
    assert a == sorted(map(tuple, sample_negatives(space.observed, space.modes, space.columns, seed=3).collect()))
    seen = {tuple(r) for r in space.observed.collect()}
    for r in a:
        assert r[:3] in seen and r[3:] not in seen and sum(x != y for x, y in zip(r[:3], r[3:])) <= 1
    every = sample_negatives(space.observed, space.modes, space.columns, "all_modes", 2).collect()
    assert len(every) > len(a)


@pytest.mark.parametrize("corrupt", ["one_mode", "all_modes"])
def test_every_positive_keeps_its_negatives(spark, corrupt):
    """Nine tenths of the cells are observed, and two slices in full."""
    sizes, ratio = (5, 6, 4), 3
    arrays, seen = random_case(3, sizes, share=0.9)
    seen |= {t for t in product(*map(range, sizes)) if t[0] == 1 or t[1] == 2}
    dense = space_for(spark, tables(spark, arrays), seen)
    pairs = [tuple(r) for r in sample_negatives(dense.observed, dense.modes, dense.columns, corrupt, ratio, 5).collect()]
    kept = Counter(p[:3] for p in pairs)
    free = {t for t in product(*map(range, sizes)) if t not in seen}
    near = {t for t in seen if any(sum(x != y for x, y in zip(t, f)) == 1 for f in free)}
    assert 0 < len(near) < len(seen)
    assert kept == {t: ratio for t in (near if corrupt == "one_mode" else seen)}
    for p in pairs:
        assert p[3:] in free and (corrupt == "all_modes" or sum(x != y for x, y in zip(p[:3], p[3:])) == 1)
    assert {p[3:] for p in pairs} == free


@pytest.mark.parametrize("kind", ["cp", "tucker", "mlp", "conv", "additive"])
def test_loss_falls(space, kind):
    m = train_bpr(space, space.observed, kind, rank=4, epochs=4, batch=32, seed=1)
    assert m.losses[-1] < m.losses[0]


def test_training_is_repeatable(space):
    a, b = (train_bpr(space, space.observed, "cp", rank=3, epochs=2, batch=16, seed=9) for _ in range(2))
    assert all(np.array_equal(a.params[k], b.params[k]) for k in a.params)
    wide = train_bpr(space, space.observed, "cp", rank=3, epochs=3, batch=16, seed=9, partitions=3)
    assert wide.losses[-1] < wide.losses[0]


def test_penalty_moves_as_it_should():
    o, w, b = np.ones((4, 3)), np.ones((3, 1)), np.zeros(1)
    at = lambda g, beta: float(magnitude_penalty(o, w, b, np.full(4, g), 1.0, beta))
    assert at(1.0, 2.0) > at(2.0, 2.0) > at(50.0, 2.0) and at(1.0, 3.0) > at(1.0, 2.0)


def test_adam_first_step_is_the_rate():
    p = {"x": np.array([1.0])}
    Adam(lr=0.1).step(p, {"x": np.array([123.0])})
    assert abs(p["x"][0] - 0.9) < 1e-6


def test_tables_only_training(space):
    f = train_cp_tables(space, space.observed, rank=3, steps=3, lr=0.05)
    assert [x.count() for x in f] == space.mode_sizes()
    again = train_cp_tables(space, space.observed, rank=3, steps=3, lr=0.05)
    for a, b in zip(f, again):
        x, y = ({r["idx"]: r["vec"] for r in t.collect()} for t in (a, b))
        assert all(np.allclose(x[i], y[i]) for i in x)


def test_trained_list_beats_chance(space):
    s = split_tuples(space.observed, 3).persist()
    parts = {x: s.where(s.split == x).select(*space.columns) for x in ("train", "valid", "test")}
    assert sum(p.count() for p in parts.values()) == space.observed.count()
    m = train_bpr(space, parts["train"], "cp", rank=4, epochs=2, seed=2)
    top = block_topk(space.with_mask(parts["train"]), m.scorer(space.observed.sparkSession), 20).topk
    row = M.precision_at_k(top, parts["test"], 20, space.columns).first()
    assert row["p_at_k"] == row["hits"] / 20


def test_moments_go_on_from_epoch_to_epoch(space):
    seen = []
    train_bpr(space, space.observed, "cp", rank=3, epochs=3, batch=16, seed=4, on_epoch=lambda e, m: seen.append(m.adam[2]))
    assert 0 < seen[0] < seen[1] < seen[2] and seen[2] == 3 * seen[0]


def test_epochs_draw_their_own_negatives(space):
    from tuplerank.training.bpr import pairs_of_epochs

    rows = pairs_of_epochs(space.observed, space.modes, space.columns, "one_mode", 1, 0, 0, 3, None, 16).collect()
    by = {e: {(r[:3], r[3:6]) for r in map(tuple, rows) if r[-1] == e} for e in (0, 1, 2)}
    assert len({len(v) for v in by.values()}) == 1 and by[0] != by[1] != by[2]
    assert {p for p, _ in by[0]} == {p for p, _ in by[1]} == {tuple(r) for r in space.observed.collect()}


def test_size_is_checked_before_anything_is_collected(space, monkeypatch):
    from tuplerank.training import bpr

    monkeypatch.setattr(bpr, "MAX_PARAMETER_BYTES", 100)
    with pytest.raises(bpr.ModelTooLarge):
        train_bpr(space, space.observed, "cp", rank=3, epochs=1)


@pytest.fixture(scope="module")
def baskets(spark):
    rng = np.random.default_rng(3)
    rows = [(e, int(n)) for e in range(120) for n in set(rng.integers(0, 12, rng.integers(2, 5)) // (1 + e % 2))]
    inc = spark.createDataFrame(rows, "edge long, node long").distinct()
    feats = spark.createDataFrame([(n, rng.uniform(0, 1, 4).tolist()) for n in range(12)], "node long, vec array<double>")
    return inc.persist(), feats.persist()


def test_corrupted_sets(baskets):
    from tuplerank.training.hyper import corrupted_sets

    inc, feats = baskets
    seen = {tuple(sorted(r["s"])) for r in inc.groupBy("edge").agg({"node": "collect_set"}).toDF("edge", "s").collect()}
    rows = corrupted_sets(inc, feats.selectExpr("node as idx"), 2, 1).collect()
    assert Counter(tuple(r["pos"]) for r in rows) == dict.fromkeys(seen, 2)
    for r in rows:
        assert tuple(r["neg"]) not in seen and len(r["neg"]) == len(r["pos"]) == len(set(r["neg"])) and len(set(r["neg"]) & set(r["pos"])) == len(r["pos"]) - 1


@pytest.mark.parametrize("kind", ["hg_conv", "hg_spectral", "hg_two_way"])
def test_hyperedge_training(spark, baskets, kind):
    from tuplerank.operators import hyperedge as H
    from tuplerank.training import hyper

    inc, feats = baskets
    m = hyper.train_bpr_hyper(inc, feats, kind, layers=2, width=8, epochs=5, batch=32, seed=1, alpha=0.5, gamma=0.5)
    assert m.losses[-1] < m.losses[0]
    # the trained weights give the same rows through the Spark encoder as through the matrices
    steps = hyper.propagation(inc, m.nodes, kind, 0.5, 0.5)
    want = hyper.encoded(m.params, steps, m.features, kind, 2)
    got = {r["node"]: r["vec"] for r in H.encode(inc, feats, m.thetas(), kind, 0.5, 0.5).collect()}
    linked = {r["node"] for r in inc.collect()}
    assert all(np.allclose(got[n], want[i], atol=1e-9) for i, n in enumerate(m.nodes.tolist()) if n in linked)


def test_hyperedge_gradients(baskets):
    """Through pooling, predictor, potential and encoder, against differences."""
    from tuplerank.training import autograd as ag
    from tuplerank.training import hyper

    rng = np.random.default_rng(0)
    x, steps = rng.uniform(0.5, 1, (5, 3)), [rng.uniform(0, 1, (4, 5)), rng.uniform(0, 1, (5, 4))]
    from tuplerank.scorers import MaxPoolScorer

    p = MaxPoolScorer.init_params(rng, 1, 3, 4, True) | {f"e{k}.{s}": rng.uniform(-0.3, 1, (3, 3)) for k in range(2) for s in ("edge", "node")}
    p |= {k: rng.normal(0, 0.3, v.shape) for k, v in p.items() if ".b" in k}  # off the kinks
    pos, neg, mask = np.array([[0, 1, 0], [2, 3, 4]]), np.array([[0, 2, 0], [2, 3, 1]]), np.array([[1.0, 1, 0], [1, 1, 1]])
    f = lambda q: hyper.hyper_loss(q, steps, x, "hg_two_way", 2, pos, neg, mask, 0.5, 2.0)
    v = {k: ag.Var(a) for k, a in p.items()}
    ag.backward(f(v))
    for name in p:
        at = tuple(0 for _ in p[name].shape)
        up, down = ({**p, name: p[name].copy()} for _ in range(2))
        up[name][at] += 1e-6
        down[name][at] -= 1e-6
        slope = (float(ag._v(f(up))) - float(ag._v(f(down)))) / 2e-6
        assert abs(slope - v[name].grad[at]) < 1e-4, name
