"""Brute force over small tensors."""

from __future__ import annotations

from itertools import product

import numpy as np

from tuplerank.space import TensorSpace


def tables(spark, arrays, kind="long"):
    return [
        spark.createDataFrame([(i, [int(x) if kind == "long" else float(x) for x in v]) for i, v in enumerate(a)], f"idx long, vec array<{kind}>")
        for a in arrays
    ]


def space_for(spark, factors, observed):
    n = len(factors)
    cols = ", ".join(f"i{k + 1} long" for k in range(n))
    return TensorSpace([f.select("idx") for f in factors], spark.createDataFrame(sorted(observed), cols))


def brute(arrays, score, observed, k):
    """[(rank, i.., score)] by score descending, tuple ascending."""
    cells = [(score([a[i] for a, i in zip(arrays, t)]), t) for t in product(*(range(len(a)) for a in arrays)) if t not in observed]
    cells.sort(key=lambda x: (-x[0], x[1]))
    return [(r, *t, s) for r, (s, t) in enumerate(cells[:k], 1)]


def cp(rows):
    return float(np.prod(np.array(rows, float), axis=0).sum())


def random_case(seed, sizes, rank=3, span=5, share=0.2):
    rng = np.random.default_rng(seed)
    arrays = [rng.integers(-span, span + 1, (s, rank)) for s in sizes]
    observed = {tuple(int(x) for x in t) for t in product(*map(range, sizes)) if rng.random() < share}
    return arrays, observed
