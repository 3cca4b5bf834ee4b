"""Neural scorers: concatenation network, stacked convolution, additive network, max pool.

All end in an affine read-out s = w.o + b. Potentials are learned: 1 + softplus of a small
network of the entity's row, one network per mode or one for all.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from tuplerank.scorers.base import SLACK, Folding, Scorer, outer_sum
from tuplerank.training import autograd as ag


def net_params(rng: np.random.Generator, prefix: str, *sizes: int) -> dict[str, np.ndarray]:
    """Weights prefix.W1, prefix.b1, ... of a fully connected net."""
    out = {}
    for k, (a, b) in enumerate(zip(sizes, sizes[1:]), 1):
        out[f"{prefix}.W{k}"] = rng.normal(0, 1 / np.sqrt(a), (a, b))
        out[f"{prefix}.b{k}"] = np.zeros(b)
    return out


def dense(p: dict, prefix: str, k: int, x):
    return ag.add(ag.matmul(x, p[f"{prefix}.W{k}"]), p[f"{prefix}.b{k}"])


def potential(p: dict, prefix: str, x):
    """1 + softplus of a two-layer net: more than 1 by construction."""
    h = ag.relu(dense(p, prefix, 1, x))
    out = ag.softplus(dense(p, prefix, 2, h))
    return ag.add(ag.reshape(out, -1), 1.0)


class NetScorer(Scorer):
    """Base: ``hidden`` maps rows to o; the read-out weights are ``out.w`` and ``out.b``."""

    kind = "net"

    def __init__(self, factors: list[DataFrame], rank: int, params: dict[str, np.ndarray], shared: bool = False, certificate: str = "heuristic"):
        super().__init__(factors, rank)
        self.params, self.shared, self.certificate = params, shared, certificate

    @classmethod
    def init_params(cls, rng, arity: int, rank: int, width: int = 32, shared: bool = False) -> dict[str, np.ndarray]:
        p = cls.body_params(rng, arity, rank, width)
        o = cls.width_of_o(arity, rank, width)
        p |= {"out.w": rng.normal(0, 1 / np.sqrt(o), (o, 1)), "out.b": np.zeros(1)}
        for n in range(1 if shared else arity):
            p |= net_params(rng, f"g{n}", rank, 16, 1)
        return p

    @staticmethod
    def width_of_o(arity: int, rank: int, width: int) -> int:
        return width

    @classmethod
    def forward(cls, p: dict, rows: list):
        """(score, o) of aligned rows."""
        o = cls.hidden(p, rows)
        s = ag.add(ag.matmul(o, p["out.w"]), p["out.b"])
        return ag.reshape(s, -1), o

    @classmethod
    def potential_of(cls, p: dict, n: int, rows, shared: bool):
        return potential(p, "g0" if shared else f"g{n}", rows)

    def potentials(self, n: int) -> DataFrame:
        params, shared, cls = self.params, self.shared, type(self)

        def apply(batches):
            for pdf in batches:
                x = np.array(pdf["vec"].tolist(), dtype=np.float64).reshape(len(pdf), -1)
                yield pd.DataFrame({"idx": pdf["idx"], "vec": list(x), "g": cls.potential_of(params, n, x, shared)})

        return self.factors[n].select("idx", "vec").mapInPandas(apply, "idx long, vec array<double>, g double")

    def kernel(self):
        params, cls = self.params, type(self)

        def score(rows: list[np.ndarray]) -> np.ndarray:
            return np.asarray(cls.forward(params, [r.astype(np.float64) for r in rows])[0])

        return score


class SplitFolding(Folding):
    """Shares of the first layer: folded rows are sums of two modes' shares, items the third's."""

    def __init__(self, cls, params: dict, mid: int, small: int, item: int):
        self.cls, self.params, self.modes = cls, params, (mid, small, item)
        self.steps = cls.layers(params)
        self.rising = all((w >= 0).all() for w, _ in self.steps)  # then only upper ends matter
        self.width = self.steps[0][0].shape[0] * (1 if self.rising else 2)

    def query(self, mid, small):
        return self.cls.part(self.params, self.modes[0], mid) + self.cls.part(self.params, self.modes[1], small[None])

    def item(self, rows):
        return self.cls.part(self.params, self.modes[2], rows)

    def cells(self, q, p):
        out = np.empty((len(q), len(p)))
        step = max(1, 20_000 // len(p))
        for at in range(0, len(q), step):
            x = (q[at : at + step, None] + p).reshape(-1, q.shape[1])
            for w, b in self.steps:
                np.maximum(x, 0, out=x)
                x = x @ w + b
            out[at : at + step] = x.reshape(-1, len(p))
        return out

    def bound(self, q_low, q_high, p_low, p_high):
        high = (q_high[:, None] + p_high).reshape(-1, q_high.shape[1])
        low = high if self.rising else (q_low[:, None] + p_low).reshape(high.shape)
        for w, b in self.steps:
            high = np.maximum(high, 0)
            if self.rising:
                high = high @ w + b
                continue
            low, up, down = np.maximum(low, 0), np.maximum(w, 0), np.minimum(w, 0)
            low, high = low @ up + high @ down + b, high @ up + low @ down + b
        ends = [np.maximum(np.abs(a), np.abs(b)).max(axis=0) for a, b in ((q_low, q_high), (p_low, p_high))]
        return high.reshape(len(q_high), -1) + self._room(*ends)

    def room(self, q, p):
        return self._room(np.abs(q).max(axis=0), np.abs(p).max(axis=0))

    def _room(self, q, p):
        size = q + p
        for w, b in self.steps:
            size = size @ np.abs(w) + np.abs(b)
        return (SLACK - 1) * float(size[0])


class SplitNetScorer(NetScorer):
    """A network whose first layer is a sum of one part per mode, so a block of cells needs each part once per row.

    ``part``: a mode's share of the first layer, the bias with mode 0; ``layers``: weights and
    biases of the layers after it, each behind a relu, read-out last.
    """

    @staticmethod
    def part(p: dict, m: int, rows: np.ndarray) -> np.ndarray:
        raise NotImplementedError

    @staticmethod
    def layers(p: dict) -> list[tuple[np.ndarray, np.ndarray]]:
        raise NotImplementedError

    def grid_kernel(self):
        params, cls = self.params, type(self)

        def grid(blocks: list[np.ndarray]) -> np.ndarray:
            first, *others = (cls.part(params, m, b.astype(np.float64)) for m, b in enumerate(blocks))
            tail = outer_sum(others).reshape(-1, first.shape[1]) if others else np.zeros((1, first.shape[1]))
            out = np.empty((len(first), len(tail)))
            steps = cls.layers(params)
            for i, row in enumerate(first):
                for at in range(0, len(tail), 20_000):
                    x = tail[at : at + 20_000] + row
                    for w, b in steps:
                        np.maximum(x, 0, out=x)
                        x = x @ w + b
                    out[i, at : at + 20_000] = x[:, 0]
            return out.reshape([len(b) for b in blocks])

        return grid

    def prefix_bound(self):
        params, cls = self.params, type(self)

        def bound(blocks: list[np.ndarray], depth: int) -> np.ndarray:
            parts = [cls.part(params, m, b.astype(np.float64)) for m, b in enumerate(blocks)]
            low = high = outer_sum(parts[:depth])
            size = sum(np.abs(x).max(axis=0) for x in parts)
            for x in parts[depth:]:
                low, high = low + x.min(axis=0), high + x.max(axis=0)
            for w, b in cls.layers(params):
                low, high, up, down = np.maximum(low, 0), np.maximum(high, 0), np.maximum(w, 0), np.minimum(w, 0)
                low, high = low @ up + high @ down + b, high @ up + low @ down + b
                size = size @ np.abs(w) + np.abs(b)
            return high[..., 0] + (SLACK - 1) * size[0]

        return bound

    def folded(self, mid: int, small: int, item: int) -> Folding:
        return SplitFolding(type(self), self.params, mid, small, item)


class MLPScorer(SplitNetScorer):
    """The rows of all modes, concatenated, through one hidden layer."""

    kind = "mlp"

    @staticmethod
    def body_params(rng, arity, rank, width):
        return net_params(rng, "body", arity * rank, width)

    @staticmethod
    def hidden(p, rows):
        return ag.relu(dense(p, "body", 1, ag.concat(rows, axis=1)))

    @staticmethod
    def part(p, m, rows):
        r = rows.shape[1]
        out = rows @ p["body.W1"][m * r : (m + 1) * r]
        return out + p["body.b1"] if m == 0 else out

    @staticmethod
    def layers(p):
        return [(p["out.w"], p["out.b"])]


class ConvScorer(SplitNetScorer):
    """Rows stacked to an N x R sheet; filters across modes, then across components, then dense."""

    kind = "conv"
    channels = 8

    @classmethod
    def body_params(cls, rng, arity, rank, width):
        c = cls.channels
        return (
            {"mode.W1": rng.normal(0, 1 / np.sqrt(arity), (arity, c)), "mode.b1": np.zeros(c)}
            | {"comp.W1": rng.normal(0, 1 / np.sqrt(rank * c), (rank * c, c)), "comp.b1": np.zeros(c)}
            | net_params(rng, "body", c, width)
        )

    @staticmethod
    def hidden(p, rows):
        n, r = ag._v(rows[0]).shape
        sheet = ag.reshape(ag.concat(rows, axis=1), n, len(rows), r)
        across = ag.relu(dense(p, "mode", 1, ag.transpose(sheet, 0, 2, 1)))  # n, R, C
        flat = ag.reshape(across, n, -1)
        return ag.relu(dense(p, "body", 1, ag.relu(dense(p, "comp", 1, flat))))

    @staticmethod
    def part(p, m, rows):
        out = rows[:, :, None] * p["mode.W1"][m]
        return (out + p["mode.b1"] if m == 0 else out).reshape(len(rows), -1)

    @staticmethod
    def layers(p):
        return [(p["comp.W1"], p["comp.b1"]), (p["body.W1"], p["body.b1"]), (p["out.w"], p["out.b"])]


class AdditiveNetScorer(SplitNetScorer):
    """One small net per component; its hidden outputs, side by side, are o."""

    kind = "additive"
    inner = 4

    @classmethod
    def width_of_o(cls, arity, rank, width):
        return rank * cls.inner

    @classmethod
    def body_params(cls, rng, arity, rank, width):
        out = {}
        for r in range(rank):
            out |= net_params(rng, f"u{r}", arity, cls.inner)
        return out

    @staticmethod
    def hidden(p, rows):
        n, rank = ag._v(rows[0]).shape
        sheet = ag.transpose(ag.reshape(ag.concat(rows, axis=1), n, len(rows), rank), 2, 0, 1)
        parts = []
        for r in range(rank):
            x = ag.reshape(ag.gather(sheet, np.array([r])), n, len(rows))
            parts.append(ag.relu(dense(p, f"u{r}", 1, x)))
        return ag.concat(parts, axis=1)

    @staticmethod
    def part(p, m, rows):
        out = [rows[:, r : r + 1] * p[f"u{r}.W1"][m] + (p[f"u{r}.b1"] if m == 0 else 0) for r in range(rows.shape[1])]
        return np.concatenate(out, axis=1)

    @staticmethod
    def layers(p):
        return [(p["out.w"], p["out.b"])]


class MaxPoolScorer(NetScorer):
    """Component-wise maximum of the members' rows, then one hidden layer: symmetric."""

    kind = "maxpool"

    @staticmethod
    def body_params(rng, arity, rank, width):
        return net_params(rng, "body", rank, width)

    @staticmethod
    def hidden(p, rows):
        return ag.relu(dense(p, "body", 1, ag.maximum(rows)))
