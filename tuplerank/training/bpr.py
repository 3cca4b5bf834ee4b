"""Pairwise ranking from implicit feedback: sampling, loss, Adam, epochs, selection.

Positives are observed tuples; a negative shares all but one entity (or none) with its
positive and is not observed. The loss of a pair is softplus(s- - s+). Networks add
lambda * softplus(beta * (|w||o| + |b|) - prod g) for positives and negatives, which pushes
the product of potentials above beta times the largest score the read-out allows.

Every epoch has negatives of its own. An epoch is one job: every partition runs Adam over its
own mini-batches from the shared parameters and moments, and the results are averaged by
number of pairs. With one partition that is sequential Adam; its moments go on from epoch to
epoch. Parameters travel by broadcast, so their size is checked before anything is collected.
"""

from __future__ import annotations

import math
import pickle
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tuplerank.scorers import AdditiveNetScorer, ConvScorer, CPScorer, DeepTuckerScorer, MaxPoolScorer, MLPScorer, TuckerScorer
from tuplerank.scorers.base import Scorer
from tuplerank.space import TensorSpace
from tuplerank.storage import cut
from tuplerank.training import autograd as ag

MAX_PARAMETER_BYTES = 512 << 20
#: Pairs that one task of an epoch holds at most.
TASK_PAIRS = 2_000_000
#: Mini-batches that a task of an epoch should have at least.
TASK_BATCHES = 64
#: Draws of a negative before it is chosen among the unobserved.
ROUNDS = 4
#: Published mini-batch sizes.
BATCH = {"cp": 2048, "net": 256}
NETS = {c.kind: c for c in (MLPScorer, ConvScorer, AdditiveNetScorer, MaxPoolScorer)}
KINDS = ("cp", "tucker", "deep_tucker", *NETS)


class ModelTooLarge(MemoryError):
    """Parameters beyond what may be broadcast; use ``train_cp_tables``."""


@dataclass
class Model:
    kind: str
    rank: int
    entities: list[np.ndarray]
    params: dict[str, np.ndarray]
    shared: bool = False
    losses: list[float] = field(default_factory=list)
    #: Moments and steps of the optimiser, carried from epoch to epoch.
    adam: tuple[dict, dict, int] = field(default_factory=lambda: ({}, {}, 0))

    def tables(self, spark) -> list[DataFrame]:
        out = []
        for n, ids in enumerate(self.entities):
            rows = pd.DataFrame({"idx": ids, "vec": self.params["A0" if self.shared else f"A{n}"].tolist()})
            out.append(spark.createDataFrame(rows, "idx long, vec array<double>"))
        return out

    def scorer(self, spark, norm: str = "l2") -> Scorer:
        tables, p = self.tables(spark), self.params
        if self.kind == "cp":
            return CPScorer(tables, self.rank, norm)
        if self.kind == "tucker":
            return TuckerScorer(tables, p["core"])
        if self.kind == "deep_tucker":
            nets = [(p[f"t{n}.W1"], p[f"t{n}.b1"], p[f"t{n}.W2"], p[f"t{n}.b2"]) for n in range(len(tables))]
            return DeepTuckerScorer(tables, nets, p["core"])
        small = {k: v for k, v in p.items() if not k.startswith("A")}
        return NETS[self.kind](tables, self.rank, small, shared=self.shared)


def init_model(kind: str, entities: list[np.ndarray], rank: int = 10, seed: int = 0, shared: bool = False, width: int = 32) -> Model:
    rng = np.random.default_rng(seed)
    n = len(entities)
    params = {f"A{m}": rng.normal(0, 0.3, (len(ids), rank)) for m, ids in enumerate(entities[: 1 if shared else n])}
    if kind in ("tucker", "deep_tucker"):
        core = np.zeros((rank,) * n)
        core[tuple(np.arange(rank) for _ in range(n))] = 1.0
        params["core"] = core + rng.normal(0, 0.05, core.shape)
    if kind == "deep_tucker":
        for m in range(n):
            params |= {
                f"t{m}.W1": rng.normal(0, 1 / np.sqrt(rank), (rank, rank)), f"t{m}.b1": np.zeros(rank),
                f"t{m}.W2": rng.normal(0, 1 / np.sqrt(rank), (rank, rank)), f"t{m}.b2": np.zeros(rank),
            }
    if kind in NETS:
        params |= NETS[kind].init_params(rng, n, rank, width, shared)
    return Model(kind, rank, entities, params, shared)


def forward(kind: str, p: dict, at: list[np.ndarray], shared: bool, potentials: bool):
    """(scores, o, product of potentials) of tuples given by row numbers."""
    rows = [ag.gather(p["A0" if shared else f"A{n}"], i) for n, i in enumerate(at)]
    if kind in NETS:
        cls = NETS[kind]
        s, o = cls.forward(p, rows)
        g = None
        if potentials:
            for n, x in enumerate(rows):
                one = cls.potential_of(p, n, x, shared)
                g = one if g is None else ag.mul(g, one)
        return s, o, g
    if kind == "deep_tucker":
        rows = [
            ag.add(ag.matmul(ag.tanh(ag.add(ag.matmul(x, p[f"t{n}.W1"]), p[f"t{n}.b1"])), p[f"t{n}.W2"]), p[f"t{n}.b2"])
            for n, x in enumerate(rows)
        ]
    if kind == "cp":
        out = rows[0]
        for x in rows[1:]:
            out = ag.mul(out, x)
        return ag.total(out, axis=1), None, None
    core = p["core"]
    shape = ag._v(core).shape
    out = ag.matmul(rows[0], ag.reshape(core, shape[0], -1))  # contract mode by mode
    for n, x in enumerate(rows[1:], 1):
        size = len(at[0])
        out = ag.reshape(out, size, shape[n], -1)
        wide = ag.mul(out, ag.reshape(x, size, shape[n], 1))
        out = ag.total(wide, axis=1)
    return ag.reshape(out, -1), None, None


def magnitude_penalty(o, w, b, g, lam: float, beta: float):
    """lambda * mean softplus(beta * (|w||o| + |b|) - product of potentials)."""
    reach = ag.add(ag.mul(ag.norm(o, axis=1), ag.norm(ag.reshape(w, -1), axis=0)), ag.absolute(ag.total(b)))
    n = len(ag._v(o))
    return ag.mul(ag.total(ag.softplus(ag.add(ag.mul(reach, beta), ag.mul(g, -1.0)))), lam / n)


def loss(kind, p, pos, neg, shared, lam, beta):
    use = lam > 0 and kind in NETS
    sp, op, gp = forward(kind, p, pos, shared, use)
    sn, on, gn = forward(kind, p, neg, shared, use)
    out = ag.mul(ag.total(ag.softplus(ag.add(sn, ag.mul(sp, -1.0)))), 1.0 / len(pos[0]))
    if use:
        out = ag.add(out, magnitude_penalty(op, p["out.w"], p["out.b"], gp, lam, beta))
        out = ag.add(out, magnitude_penalty(on, p["out.w"], p["out.b"], gn, lam, beta))
    return out


class Adam:
    """Standard moments with bias correction; ``state`` is what an earlier run left."""

    def __init__(self, lr: float = 1e-2, b1: float = 0.9, b2: float = 0.999, eps: float = 1e-8, state: tuple[dict, dict, int] | None = None):
        self.lr, self.b1, self.b2, self.eps = lr, b1, b2, eps
        m, v, self.t = state if state else ({}, {}, 0)
        self.m, self.v = dict(m), dict(v)

    @property
    def state(self) -> tuple[dict, dict, int]:
        return self.m, self.v, self.t

    def step(self, params: dict[str, np.ndarray], grads: dict[str, np.ndarray]) -> None:
        self.t += 1
        for k, g in grads.items():
            m = self.m[k] = self.b1 * self.m.get(k, 0.0) + (1 - self.b1) * g
            v = self.v[k] = self.b2 * self.v.get(k, 0.0) + (1 - self.b2) * g * g
            params[k] = params[k] - self.lr * (m / (1 - self.b1**self.t)) / (np.sqrt(v / (1 - self.b2**self.t)) + self.eps)


def sample_negatives(train: DataFrame, modes: list[DataFrame], columns: list[str], corrupt: str = "one_mode", ratio: int = 1, seed: int = 0, with_draw: bool = False) -> DataFrame:
    """Pairs (i.., n..): each positive with ``ratio`` unobserved corruptions (``with_draw``: and their numbers from 1).

    The corrupted mode and the new entity come from md5 of tuple, seed and draw, so a
    repeated run draws the same. Draws that hit an observed tuple are drawn anew, ``ROUNDS``
    times in all; what is still open then chooses among its unobserved corruptions, with the
    odds that drawing on would have. Only positives without such a corruption have no pair.
    """
    from tuplerank.operators.ranking import rank_mode

    n = len(columns)
    names = [f"n_{c}" for c in columns]
    numbered = []
    for c, m in zip(columns, modes):
        r = rank_mode(m.select("idx", F.lit(0.0).alias("g")))
        numbered.append(r.select(F.col("idx").alias(f"e_{c}"), (F.col("rank") - 1).alias(f"r_{c}")))
    sizes = [m.count() for m in modes]
    seen = cut(train.select(*columns).distinct())
    hit = seen.select(*[F.col(c).alias(f"n_{c}") for c in columns], F.lit(True).alias("hit"))

    def draw(tag: str, again: int, digits: int = 8):
        mark = f"{seed}:{tag}:{again}" if again else f"{seed}:{tag}"
        text = F.concat_ws(":", *[F.col(c).cast("string") for c in columns], F.col("draw").cast("string"), F.lit(mark))
        return F.conv(F.substring(F.md5(text), 1, digits), 16, 10).cast("long")

    left = train.select(*columns).withColumn("draw", F.explode(F.sequence(F.lit(1), F.lit(ratio))))
    found = []
    for again in range(ROUNDS):
        pairs = left.withColumn("which", draw("mode", again) % n)
        for k, c in enumerate(columns):
            pairs = pairs.withColumn(f"r_{c}", draw(c, again) % F.lit(sizes[k]))
        for k, c in enumerate(columns):
            new = F.lit(True) if corrupt == "all_modes" else F.col("which") == k
            pairs = pairs.join(numbered[k], f"r_{c}").withColumn(f"n_{c}", F.when(new, F.col(f"e_{c}")).otherwise(F.col(c)))
        pairs = cut(pairs.join(hit, names, "left").select(*columns, "draw", *names, "hit"))
        found.append(pairs.where("hit is null").select(*columns, *names, "draw"))
        left = pairs.where("hit").select(*columns, "draw")
        if left.isEmpty():
            break
    else:
        choose = _free_cells if corrupt == "all_modes" else _free_entities
        found += [x.select(*columns, *names, "draw") for x in choose(left, seen, numbered, sizes, columns, draw)]
    out = reduce(DataFrame.unionByName, found)
    return out if with_draw else out.drop("draw")


def _free_entities(left: DataFrame, seen: DataFrame, numbered: list[DataFrame], sizes: list[int], columns: list[str], draw) -> list[DataFrame]:
    """One unobserved tuple that differs in one mode for each row of ``left`` that has any.

    A mode has the odds of its share of unobserved entities. The j-th of them (from 0) has the
    number j plus that of the observed entities o_0 < o_1 < .. with o_i - i <= j, which a
    running count over the merged rows of a fibre gives; a fibre is no longer than its mode.
    """
    n, used = len(columns), []
    for k, c in enumerate(columns):
        rest = [x for x in columns if x != c]
        used.append(seen.join(numbered[k], F.col(c) == F.col(f"e_{c}")).select(*rest, f"r_{c}"))
        left = left.join(used[k].groupBy(*rest).agg(F.count("*").alias(f"u_{c}")), rest, "left")
        left = left.withColumn(f"f_{c}", F.lit(sizes[k]) - F.coalesce(f"u_{c}", F.lit(0)))
    share = [F.col(f"f_{c}") / F.lit(float(sizes[k])) for k, c in enumerate(columns)]
    upto = [reduce(lambda a, b: a + b, share[: k + 1]) for k in range(n)]
    at = draw("mode", ROUNDS) / F.lit(2.0**32) * upto[-1]
    has = [F.col(f"f_{c}") > 0 for c in columns]
    last = F.coalesce(*[F.when(has[k], F.lit(k)) for k in reversed(range(n))])
    which = F.coalesce(*[F.when(has[k] & (upto[k] > at), F.lit(k)) for k in range(n)], last)
    left = cut(left.withColumn("which", which).where("which is not null"))
    out = []
    for k, c in enumerate(columns):
        rest = [x for x in columns if x != c]
        mine = left.where(F.col("which") == k).withColumn("v", draw(c, ROUNDS) % F.col(f"f_{c}"))
        gap = F.col(f"r_{c}") - F.row_number().over(Window.partitionBy(*rest).orderBy(f"r_{c}")) + 1
        taken = used[k].join(mine.select(*rest).distinct(), rest, "left_semi").select(*rest, gap.alias("v"), F.lit(0).alias("p"))
        rows = mine.select(*columns, "draw", "v", F.lit(1).alias("p")).unionByName(taken, allowMissingColumns=True)
        order = Window.partitionBy(*rest).orderBy("v", "p").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        rows = rows.withColumn(f"r_{c}", F.col("v") + F.sum(1 - F.col("p")).over(order)).where("p = 1").join(numbered[k], f"r_{c}")
        out.append(rows.select(*columns, "draw", *[F.col(f"e_{x}" if x == c else x).alias(f"n_{x}") for x in columns]))
    return out


def _free_cells(left: DataFrame, seen: DataFrame, numbered: list[DataFrame], sizes: list[int], columns: list[str], draw) -> list[DataFrame]:
    """One unobserved cell of the whole space for each row of ``left``, if there is any.

    As in ``_free_entities``, with cells numbered row by row; places come from range partitions.
    """
    from tuplerank.operators.ranking import rank_mode

    stride = [math.prod(sizes[k + 1 :]) for k in range(len(sizes))]
    cells, taken = math.prod(sizes), seen
    if cells >= 1 << 60:
        raise ValueError(f"{cells} cells are beyond the numbers of a long")
    for k, c in enumerate(columns):
        taken = taken.join(numbered[k], F.col(c) == F.col(f"e_{c}"))
    code = reduce(lambda a, b: a + b, [F.col(f"r_{c}") * F.lit(stride[k]) for k, c in enumerate(columns)])
    zero = F.lit(0.0).alias("g")
    taken = rank_mode(taken.select(code.alias("idx"), zero)).select((2 * (F.col("idx") - F.col("rank") + 1)).alias("idx"), zero)
    free = cells - taken.count()
    if not free:
        return []
    left = cut(left.withColumn("v", draw("cell", ROUNDS, 15) % F.lit(free)))
    asked = left.select((2 * F.col("v") + 1).alias("idx"), zero).distinct()
    alone = rank_mode(asked).select("idx", F.col("rank").alias("own"))
    both = rank_mode(asked.unionByName(taken)).where("idx % 2 = 1").join(alone, "idx")
    place = both.select(F.expr("idx div 2").alias("v"), (F.expr("idx div 2") + F.col("rank") - F.col("own")).alias("code"))
    rows = left.join(place, "v")
    for k, c in enumerate(columns):
        rows = rows.withColumn(f"r_{c}", F.expr(f"(code div {stride[k]}) % {sizes[k]}")).join(numbered[k], f"r_{c}").withColumnRenamed(f"e_{c}", f"n_{c}")
    return [rows]


def pairs_of_epochs(train: DataFrame, modes: list[DataFrame], columns: list[str], corrupt: str, ratio: int, seed: int, first: int, n: int, tasks: int | None, batch: int) -> DataFrame:
    """Pairs of ``n`` epochs from ``first`` on, each with draws of its own (column epoch), dealt to tasks."""
    drawn = sample_negatives(train, modes, columns, corrupt, ratio * n, seed + 7919 * first, with_draw=True)
    pairs = cut(drawn.withColumn("epoch", (F.lit(first) + F.floor((F.col("draw") - 1) / ratio)).cast("int")))
    each = -(-pairs.count() // n)
    spread = min(train.sparkSession.sparkContext.defaultParallelism, each // (TASK_BATCHES * batch))
    return cut(pairs.repartition(tasks or max(1, spread, -(-each // TASK_PAIRS)), *columns))


def merge_epoch(rows: list, model) -> None:
    """Mean of the tasks' parameters and moments by number of pairs, into ``model`` (params, adam, losses)."""
    whole = sum(r["n"] for r in rows) or 1
    if rows:
        sums: list[dict[str, np.ndarray]] = [{}, {}, {}]
        steps = 0
        for r in rows:
            params, (m, v, t) = pickle.loads(bytes(r["p"]))
            steps = max(steps, t)
            for total, part in zip(sums, (params, m, v)):
                for k, x in part.items():
                    total[k] = total.get(k, 0.0) + x * (r["n"] / whole)
        model.params, model.adam = sums[0], (sums[1], sums[2], steps)
    model.losses.append(sum(r["loss"] for r in rows) / whole)


def run_batches(rows: np.ndarray, params: dict, state, lr: float, batch: int, value_of) -> tuple[dict, tuple, float]:
    """Adam over mini-batches of ``rows``; ``value_of(params, rows)`` is the loss. Returns the sum of losses too."""
    params, adam, total = dict(params), Adam(lr, state=state), 0.0
    for at in range(0, len(rows), batch):
        part = rows[at : at + batch]
        p = {k: ag.Var(v) for k, v in params.items()}
        value = value_of(p, part)
        ag.backward(value)
        adam.step(params, {k: v.grad for k, v in p.items() if v.grad is not None})
        total += float(value.value) * len(part)
    return params, adam.state, total


def train_bpr(
    space: TensorSpace, train: DataFrame, kind: str = "cp", rank: int = 10, epochs: int = 20, lr: float = 1e-2,
    batch: int | None = None, seed: int = 0, lam: float = 0.01, beta: float = 2.0, ratio: int = 1,
    corrupt: str = "one_mode", partitions: int | None = None, shared: bool = False, on_epoch=None, drawn_at_once: int = 5,
) -> Model:
    """Train a scorer of the given kind; ``on_epoch(epoch, model)`` may keep checkpoints.

    ``partitions`` defaults to as many tasks as the pairs fill with ``TASK_BATCHES`` mini-batches
    each, up to the cluster's parallelism, and more where a task would hold over ``TASK_PAIRS``
    pairs. The negatives of ``drawn_at_once`` epochs are drawn by one set of jobs.
    """
    spark, cols = train.sparkSession, space.columns
    batch = batch or BATCH["cp" if kind == "cp" else "net"]
    modes = space.modes[:1] if shared else space.modes
    size = 3 * 8 * rank * sum(m.select("idx").distinct().count() for m in modes)  # rows and two moments
    if size > MAX_PARAMETER_BYTES:
        raise ModelTooLarge(f"{size} bytes of parameters and moments; use train_cp_tables")
    entities = [np.sort(np.array([r["idx"] for r in m.select("idx").distinct().collect()], np.int64)) for m in modes]
    entities = entities * space.arity if shared else entities
    model = init_model(kind, entities, rank, seed, shared)
    names = [*cols, *[f"n_{c}" for c in cols]]
    pairs = None
    for epoch in range(epochs):
        if epoch % drawn_at_once == 0:
            n = min(drawn_at_once, epochs - epoch)
            pairs = pairs_of_epochs(train, space.modes, cols, corrupt, ratio, seed, epoch, n, partitions, batch)
        held = spark.sparkContext.broadcast((model.params, model.adam, entities))

        def run(batches, held=held, epoch=epoch):
            params, state, ids = held.value
            parts = [pdf[names].to_numpy(np.int64) for pdf in batches]
            data = np.concatenate(parts) if parts else np.empty((0, len(names)), np.int64)
            if not len(data):
                return
            data = data[np.lexsort(data.T[::-1])]  # independent of arrival order
            order = np.random.default_rng([seed, epoch, len(data)]).permutation(len(data))
            rows = np.stack([np.searchsorted(ids[i % len(cols)], data[:, i]) for i in range(len(names))], axis=1)[order]

            def value_of(p, part):
                return loss(kind, p, list(part[:, : len(cols)].T), list(part[:, len(cols) :].T), shared, lam, beta)

            params, state, total = run_batches(rows, params, state, lr, batch, value_of)
            yield pd.DataFrame({"n": [len(rows)], "loss": [total], "p": [pickle.dumps((params, state))]})

        got = pairs.where(F.col("epoch") == epoch).mapInPandas(run, "n long, loss double, p binary").collect()  # one row per task
        merge_epoch(got, model)
        held.unpersist()
        if on_epoch:
            on_epoch(epoch, model)
    return model


def select_checkpoint(space: TensorSpace, models: list[Model], valid: DataFrame, k: int, b: int = 200, mode: str = "anytime") -> tuple[int, list[float]]:
    """Number of the checkpoint with the best precision on the validation tuples (first on ties)."""
    from tuplerank.measures import precision_at_k
    from tuplerank.operators.blockwise import block_topk

    got = []
    for m in models:
        top = block_topk(space, m.scorer(valid.sparkSession), k, b, mode=mode).topk
        got.append(precision_at_k(top, valid, k, space.columns).first()["p_at_k"])
    return int(np.argmax(got)), got


def train_cp_tables(space: TensorSpace, train: DataFrame, rank: int = 10, steps: int = 10, lr: float = 1e-2, seed: int = 0, corrupt: str = "one_mode", pairs: DataFrame | None = None) -> list[DataFrame]:
    """CP by full-batch Adam in DataFrame operations only, for factors of any size.

    ``pairs`` (i.., n_i..) are drawn where they are not given. A step joins the pairs with the factor tables, sums closed-form gradient rows per
    entity and updates rows and moments; every step is cut in the shared folder.
    """
    cols, n = space.columns, space.arity
    pairs = cut(sample_negatives(train, space.modes, cols, corrupt, 1, seed) if pairs is None else pairs)

    def start(k: int, r: int):
        text = F.concat_ws(":", F.lit(f"{seed}:{k}:{r}"), F.col("idx").cast("string"))
        return (F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") / 2.0**32 - 0.5)

    zero = F.array(*[F.lit(0.0)] * rank)
    tables = [
        m.select("idx", F.array(*[start(k, r) for r in range(rank)]).alias("vec"), zero.alias("m"), zero.alias("v"))
        for k, m in enumerate(space.modes)
    ]
    for t in range(1, steps + 1):
        rows = pairs
        for k, c in enumerate(cols):
            f = tables[k]
            rows = rows.join(f.select(F.col("idx").alias(c), F.col("vec").alias(f"p{k}")), c)
            rows = rows.join(f.select(F.col("idx").alias(f"n_{c}"), F.col("vec").alias(f"q{k}")), f"n_{c}")

        def product(side: str, r: int, skip: int | None = None):
            out = F.lit(1.0)
            for k in range(n):
                if k != skip:
                    out = out * F.col(f"{side}{k}")[r]
            return out

        def score(side: str):
            out = F.lit(0.0)
            for r in range(rank):
                out = out + product(side, r)
            return out

        rows = rows.withColumn("w", 1.0 / (1.0 + F.exp(score("p") - score("q"))))
        fresh = []
        for k, c in enumerate(cols):
            up = rows.select(F.col(c).alias("idx"), *[(-F.col("w") * product("p", r, k)).alias(f"g{r}") for r in range(rank)])
            down = rows.select(F.col(f"n_{c}").alias("idx"), *[(F.col("w") * product("q", r, k)).alias(f"g{r}") for r in range(rank)])
            grad = up.unionByName(down).groupBy("idx").agg(*[F.sum(f"g{r}").alias(f"g{r}") for r in range(rank)])
            j = tables[k].join(grad, "idx", "left")
            g = F.array(*[F.coalesce(f"g{r}", F.lit(0.0)) for r in range(rank)])
            j = j.withColumn("m", F.zip_with("m", g, lambda a, x: 0.9 * a + 0.1 * x)).withColumn(
                "v", F.zip_with("v", g, lambda a, x: 0.999 * a + 0.001 * x * x)
            )
            move = F.zip_with("m", "v", lambda a, x: lr * (a / (1 - 0.9**t)) / (F.sqrt(x / (1 - 0.999**t)) + 1e-8))
            fresh.append(cut(j.select("idx", F.zip_with("vec", move, lambda a, x: a - x).alias("vec"), "m", "v")))
        tables = fresh
    return [t.select("idx", "vec") for t in tables]
