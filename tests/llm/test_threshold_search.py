import math
import random

import numpy as np
import pytest

from tuplerank.llm import threshold_search as ts


def naive(rows, queries, k):
    ok = lambda v: v is not None and all(x is not None and math.isfinite(x) for x in v)
    data = [(i, [math.floor(256 * x) for x in v]) for i, v in rows if i is not None and ok(v)]
    out = []
    for q in sorted({q for q in queries}):
        mine = [v for i, v in data if i == q]
        if not mine:
            continue
        v = min(mine)
        best = sorted((-sum(a * b for a, b in zip(v, w)), i) for i, w in data if i != q)[:k]
        out += [(q, r, i, -s) for r, (s, i) in enumerate(best, 1)]
    return sorted(out)


def table(spark, rows):
    return spark.createDataFrame([(i, v, 1) for i, v in rows], "vec_id long, embedding array<float>, score int")


def corpus(n=120, d=6, seed=1, grid=None):
    rng = random.Random(seed)
    val = (lambda: rng.choice(grid)) if grid else (lambda: float(np.float32(rng.uniform(-1, 1))))
    return [(i, [val() for _ in range(d)]) for i in range(n)]


ODD = [(200, None), (201, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (202, [float("nan")] * 6), (203, [float("inf")] * 6), (None, [1.0] * 6), (204, [0.0] * 6), (205, []), (206, [0.5, 0.5])]


@pytest.mark.parametrize("grid", [None, [-0.5, 0.0, 0.5]])
def test_brute_force(spark, monkeypatch, grid):
    rows = corpus(grid=grid) + ODD
    df = table(spark, rows).repartition(3)
    asked = [i for i, _ in rows if i is not None and (i % 20 == 0 or i > 199)]
    for block in (4096, 7):
        monkeypatch.setattr(ts, "ROW_BLOCK", 16)
        got = sorted(tuple(r) for r in ts.top_k(df, df.where(df.vec_id.isin(asked)), 5, query_block=block).collect())
        assert got == naive(rows, asked, 5)


def test_few_rows_and_repeats(spark):
    rows = [(1, [1.0, 0.0]), (2, [0.5, 0.5]), (2, [0.25, 0.5])]
    got = sorted(tuple(r) for r in ts.top_k(table(spark, rows), table(spark, rows[:1]), 5).collect())
    assert got == [(1, 1, 2, 32768), (1, 2, 2, 16384)]
    assert ts.top_k(table(spark, []), table(spark, []), 5).count() == 0


def test_stops_before_the_end():
    rng = np.random.default_rng(0)
    data = (rng.pareto(1.0, (4000, 3)) * 100).astype(np.int64)
    block = ts.Block(np.arange(4000), data)
    none = (np.empty(0, np.int64), np.empty(0, np.int64))
    _, ids, scored, depth = block.search(-1, np.array([3, 2, 1]), 5, none)
    assert scored < 1000 and depth < 4000
    want = np.lexsort((np.arange(4000), -(data @ [3, 2, 1])))[:5]
    assert ids.tolist() == want.tolist()


def test_large_components(spark, monkeypatch):
    """Rows with large finite components stay, as queries and as candidates."""
    monkeypatch.setattr(ts, "ROW_BLOCK", 16)
    big = [1e6, -1e6, 2.5e8, 1e12, -3e14, 1e25, -1e38, 3e38]
    rows = corpus(60) + [(300 + n, [x if d == n % 6 else 0.25 * d - 0.5 for d in range(6)]) for n, x in enumerate(map(float, np.float32(big)))]
    rows += [(310, [262145.0] * 6), (311, [-262145.0] * 6), (312, [1e6, 0.5])]
    df = table(spark, rows).repartition(3)
    asked = [i for i, _ in rows if i % 20 == 0 or i >= 300]
    got = sorted(tuple(r) for r in ts.top_k(df, df.where(df.vec_id.isin(asked)), 20).collect())
    fits = lambda s: s if -(2**63) <= s < 2**63 else None
    want = [(q, r, i, fits(s)) for q, r, i, s in naive(rows, asked, 20)]
    assert got == want and any(x[3] is None for x in want)
