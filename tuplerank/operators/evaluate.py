"""Work on one block combination inside a worker: expand, pre-filter, score, mask, keep k."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd

from tuplerank.scorers.base import SLACK, interaction


@dataclass
class Task:
    """What a wave ships to every worker."""

    n: int
    kernel: object
    grid: object
    k: int
    tau: float
    strict: bool = False
    slice_cells: int = 2_000_000
    symmetric: bool = False
    #: Pre-filter with the wave's threshold only, so that counts do not depend on how rows meet workers.
    fixed: bool = False
    #: Modes with an attribute (their columns' names play no part here) and a predicate over them.
    keep: tuple | None = None
    #: The scorer's ``prefix_bound``, where the largest interaction is not asked for (exact mode).
    reach: object = None


def best_rows(score, tuples, extra, k):
    """The k best of a set by score descending, then tuple ascending."""
    order = np.lexsort((*[tuples[:, c] for c in range(tuples.shape[1] - 1, -1, -1)], -score))[:k]
    return score[order], tuples[order], extra[order]


def _outer(parts: list[np.ndarray]) -> np.ndarray:
    out = parts[0]
    for p in parts[1:]:
        out = np.multiply.outer(out, p)
    return out


class Evaluator:
    """Keeps the running top k of one worker over the combinations that it is given."""

    def __init__(self, task: Task):
        self.t = task
        self.score = np.empty(0)
        self.tuples = np.empty((0, task.n), np.int64)
        self.extra = np.empty((0, 2))

    @property
    def tau(self) -> float:
        own = self.score[-1] if len(self.score) == self.t.k else -np.inf
        return max(self.t.tau, own)

    def combination(self, idx: list[np.ndarray], g: list[np.ndarray], vec: list[np.ndarray], masked: np.ndarray | None, ranks=None, att: dict | None = None):
        """Counters of the combination: (expanded, survivors, largest interaction)."""
        t, expanded, survivors, top = self.t, 0, 0, 0.0
        known = Member(masked) if masked is not None and len(masked) else None
        tail = int(np.prod([len(x) for x in idx[1:]], dtype=np.int64)) or 1
        step = max(1, t.slice_cells // tail)
        for at in range(0, len(idx[0]), step):
            part = slice(at, at + step)
            gs, ids, vs = [g[0][part], *g[1:]], [idx[0][part], *idx[1:]], [vec[0][part], *vec[1:]]
            bound = _outer(gs)
            expanded += bound.size
            tau = t.tau if t.fixed else self.tau
            alive = bound > tau if t.strict else bound * SLACK >= tau
            if t.symmetric:
                alive &= self._rising(ranks, part, bound.shape)
            if t.reach is not None and t.keep is None and tau > -np.inf:
                survivors += int(np.count_nonzero(alive))
                near = self._near(vs, tau, alive)
                if near is None:
                    continue
                gs, ids, vs = [gs[0][near], *gs[1:]], [ids[0][near], *ids[1:]], [vs[0][near], *vs[1:]]
                bound, alive = bound[near], alive[near]
                survivors -= int(np.count_nonzero(alive))  # counted below
            cells = np.flatnonzero(alive)
            if t.keep is not None and len(cells):
                where = np.unravel_index(cells, bound.shape)
                cells = cells[t.keep[1]({m: (a[part] if m == 0 else a)[where[m]] for m, a in att.items()})]
            if not len(cells):
                continue
            survivors += len(cells)
            where = np.unravel_index(cells, bound.shape)
            if t.grid is not None and len(cells) * 8 > bound.size:
                score = t.grid(vs).reshape(-1)[cells].astype(np.float64)
            else:
                score = np.concatenate([
                    np.asarray(t.kernel([v[w[a : a + 200_000]] for v, w in zip(vs, where)]), dtype=np.float64)
                    for a in range(0, len(cells), 200_000)
                ])
            limit = bound.reshape(-1)[cells]
            f = interaction(score, limit)
            top = max(top, float(f.max()))
            good = np.flatnonzero(score > tau if t.strict else score >= tau)
            if not len(good):
                continue
            tuples = np.stack([i[w[good]] for i, w in zip(ids, where)], axis=1)
            score, extra = score[good], np.stack([limit[good], f[good]], axis=1)
            if t.symmetric:
                tuples = np.sort(tuples, axis=1)
            if known is not None:
                free = ~known(tuples)
                score, tuples, extra = score[free], tuples[free], extra[free]
            self.score, self.tuples, self.extra = best_rows(
                np.concatenate([self.score, score]), np.concatenate([self.tuples, tuples]),
                np.concatenate([self.extra, extra]), t.k,
            )
        return expanded, survivors, top

    def _near(self, vs, tau, alive) -> np.ndarray | None:
        """Rows of the first block some cell of which may reach ``tau``; None: no row. Other cells are cleared in ``alive``."""
        near = np.arange(len(vs[0]))
        for depth in range(1, self.t.n):
            got = self.t.reach([vs[0][near], *vs[1:]], depth)
            if got is None:
                continue
            ok = got >= tau
            if depth > 1:
                alive[near] &= ok.reshape(ok.shape + (1,) * (alive.ndim - depth))
            near = near[ok.reshape(len(near), -1).any(axis=1)]
            if not len(near):
                return None
        return near

    @staticmethod
    def _rising(ranks, part, shape):
        """Cells whose entity ranks rise strictly from mode to mode."""
        first = ranks[0][part]
        ok = np.ones(shape, dtype=bool)
        axes = [first, *ranks[1:]]
        for n in range(len(axes) - 1):
            pair = axes[n][:, None] < axes[n + 1][None, :]
            view = [1] * len(axes)
            view[n], view[n + 1] = pair.shape
            ok &= pair.reshape(view)
        return ok


class Member:
    """Membership in a set of tuples, sorted once: entities are numbered per column and tuples coded as one number."""

    def __init__(self, tuples: np.ndarray):
        self.values = [np.unique(c) for c in tuples.T]
        self.codes = np.unique(self._code(tuples)[0])

    def _code(self, tuples: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        code, ok = np.zeros(len(tuples), np.int64), np.ones(len(tuples), bool)
        for c, v in zip(tuples.T, self.values):  # blocks are small, so the product of sizes stays far below 2**63
            at = np.minimum(np.searchsorted(v, c), len(v) - 1)
            ok &= v[at] == c
            code = code * len(v) + at
        return code, ok

    def __call__(self, tuples: np.ndarray) -> np.ndarray:
        code, ok = self._code(tuples)
        at = np.minimum(np.searchsorted(self.codes, code), len(self.codes) - 1)
        return ok & (self.codes[at] == code)


def wave_schema(n: int) -> str:
    ids = ", ".join(f"i{k + 1} long" for k in range(n))
    return f"kind int, c long, {ids}, score double, bound double, interaction double, expanded long, survivors long"


def wave_function(task: Task):
    """A mapInPandas function over combinations joined with their packed blocks and masks.

    Emits at most k tuples (kind 0) per worker task and one counter row (kind 1) per
    combination.
    """
    n, names = task.n, [f"i{k + 1}" for k in range(task.n)]

    def run(batches):
        work, counters = Evaluator(task), []
        for pdf in batches:
            for row in pdf.itertuples(index=False):
                idx = [np.asarray(getattr(row, f"idx{k + 1}"), np.int64) for k in range(n)]
                g = [np.asarray(getattr(row, f"g{k + 1}"), float) for k in range(n)]
                vec = [np.asarray(getattr(row, f"vec{k + 1}"), float).reshape(len(i), -1) for k, i in enumerate(idx)]
                flat = row.masked
                masked = None if flat is None else np.asarray(flat, np.int64).reshape(-1, n)
                ranks = None
                if task.symmetric:
                    ranks = [np.arange(len(i)) + getattr(row, f"start{k + 1}") for k, i in enumerate(idx)]
                att = {m: np.asarray(getattr(row, f"att{m + 1}"), np.int64) for m in task.keep[0]} if task.keep else None
                counters.append((row.c, *work.combination(idx, g, vec, masked, ranks, att)))
        if counters:
            blank = dict.fromkeys(names, 0)
            yield pd.DataFrame([
                {"kind": 1, "c": c, **blank, "score": 0.0, "bound": 0.0, "interaction": m, "expanded": e, "survivors": s}
                for c, e, s, m in counters
            ])
        if len(work.score):
            out = {"kind": 0, "c": -1} | {x: work.tuples[:, j] for j, x in enumerate(names)}
            yield pd.DataFrame(out | {"score": work.score, "bound": work.extra[:, 0], "interaction": work.extra[:, 1], "expanded": 0, "survivors": 0})

    return run
