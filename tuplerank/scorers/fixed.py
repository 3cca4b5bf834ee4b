"""Networks with small whole-number weights from a rule, and potentials that bound them.

Over integer rows their scores are exact integers, so any engine can recompute them. The
potentials have the learned form, 1 + softplus of a two-layer net, with weights for which the
product is a proved bound: with score <= a + c * (sum of the members' L1 norms), it is enough
that g = 1 + softplus(c * |x|_1 + a / N).
"""

from __future__ import annotations

from math import prod

import numpy as np
from pyspark.sql import DataFrame

from tuplerank.scorers.multilinear import DeepTuckerScorer
from tuplerank.scorers.networks import AdditiveNetScorer, ConvScorer, MLPScorer, NetScorer

NETS = {"mlp": MLPScorer, "conv": ConvScorer, "additive": AdditiveNetScorer}


def pattern(*shape: int, shift: int = 0) -> np.ndarray:
    """Whole numbers from -2 to 2 by position."""
    at = np.arange(prod(shape))
    return ((7 * at + at // 3 + shift) % 5 - 2).astype(float).reshape(shape)


def fixed_params(kind: str, n: int, r: int) -> dict[str, np.ndarray]:
    if kind == "mlp":
        p = {"body.W1": pattern(n * r, 3), "body.b1": pattern(3, shift=2)}
    elif kind == "conv":
        p = {
            "mode.W1": pattern(n, 2, shift=3), "mode.b1": np.zeros(2), "comp.W1": pattern(2 * r, 2), "comp.b1": np.zeros(2),
            "body.W1": pattern(2, 2, shift=4), "body.b1": np.zeros(2),
        }
    else:
        p = {}
        for k in range(r):
            p |= {f"u{k}.W1": pattern(n, 1, shift=k), f"u{k}.b1": pattern(1, shift=k + 1)}
    wide = {"mlp": 3, "conv": 2}.get(kind, r)
    p |= {"out.w": np.abs(pattern(wide, 1, shift=1)) + 1, "out.b": np.zeros(1)}
    a, c = reach(kind, p)
    for m in range(n):
        p |= {f"g{m}.W1": np.concatenate([np.eye(r), -np.eye(r)], axis=1), f"g{m}.b1": np.zeros(2 * r)}
        p |= {f"g{m}.W2": np.full((2 * r, 1), c), f"g{m}.b2": np.full(1, a / n)}
    return p


def reach(kind: str, p: dict) -> tuple[float, float]:
    """(a, c): the score is at most a + c * (sum of absolute inputs), along absolute weights."""
    w = np.abs(p["out.w"]).ravel()
    if kind == "mlp":
        return float(np.abs(p["body.b1"]) @ w), float((np.abs(p["body.W1"]) @ w).max())
    if kind == "conv":
        per = np.abs(p["comp.W1"]) @ np.abs(p["body.W1"]) @ w
        wide = p["mode.W1"].shape[1]
        return 0.0, float((np.abs(p["mode.W1"]) @ per.reshape(-1, wide).T).max())
    nets = sorted(k[:-3] for k in p if k.endswith(".W1"))
    order = sorted(nets, key=lambda x: int(x[1:]))
    return float(sum(np.abs(p[f"{u}.b1"]) @ w[i : i + 1] for i, u in enumerate(order))), float(max((np.abs(p[f"{u}.W1"]) * w[i]).max() for i, u in enumerate(order)))


def fixed_net(kind: str, factors: list[DataFrame], r: int) -> NetScorer:
    """A network of the given kind over integer factors, with a proved bound."""
    return NETS[kind](factors, r, fixed_params(kind, len(factors), r), certificate="proved")


def fixed_transform(r: int, m: int) -> tuple[np.ndarray, ...]:
    """(W1, b1, W2, b2) of mode m's row transform."""
    return pattern(r, r, shift=m) / 64, pattern(r, shift=m) / 8, pattern(r, r, shift=m + 1), np.zeros(r)


def fixed_deep_tucker(factors: list[DataFrame], core: np.ndarray, r: int) -> DeepTuckerScorer:
    return DeepTuckerScorer(factors, [fixed_transform(r, m) for m in range(len(factors))], core)
