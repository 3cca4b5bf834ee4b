"""Pairwise ranking over hyperedges of mixed sizes, through pooling, predictor and encoder.

A positive is an observed node set of any size. Its negative has one member exchanged and is
not observed. Member lists are padded to one length with their own first member, which the
component-wise maximum does not notice, and a mask keeps padded members out of the product of
potentials. Every mini-batch runs the encoder over all nodes, so gradients reach its weights.
"""

from __future__ import annotations

import pickle
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplerank.operators import hyperedge as H
from tuplerank.scorers import MaxPoolScorer
from tuplerank.storage import cut
from tuplerank.training import autograd as ag
from tuplerank.training.bpr import MAX_PARAMETER_BYTES, ROUNDS, ModelTooLarge, magnitude_penalty, merge_epoch, run_batches


@dataclass
class HyperModel:
    kind: str
    nodes: np.ndarray
    features: np.ndarray
    params: dict[str, np.ndarray]
    n_layers: int
    losses: list[float] = field(default_factory=list)
    adam: tuple[dict, dict, int] = field(default_factory=lambda: ({}, {}, 0))

    def thetas(self) -> list:
        """Encoder weights as ``hyperedge.encode`` takes them."""
        p = self.params
        if self.kind == "hg_two_way":
            return [(p[f"e{k}.edge"], p[f"e{k}.node"]) for k in range(self.n_layers)]
        return [p[f"e{k}.node"] for k in range(self.n_layers)]

    def scorer(self, incidence: DataFrame, features: DataFrame, size: int = 3) -> MaxPoolScorer:
        """Scorer of node sets of one size, over nodes encoded by the Spark encoder."""
        table = cut(H.encode(incidence, features, self.thetas(), self.kind).withColumnRenamed("node", "idx"))
        small = {k: v for k, v in self.params.items() if k.split(".")[0] in ("body", "out", "g0")}
        return MaxPoolScorer([table] * size, small["body.W1"].shape[0], small, shared=True)


def propagation(incidence: DataFrame, nodes: np.ndarray, kind: str, alpha: float = 0.0, beta: float = 0.0) -> list[np.ndarray]:
    """The encoder's averaging steps as matrices, aggregated by Spark; their size is checked first.

    One node-by-node matrix, or for hg_two_way an edge-by-node and a node-by-edge matrix.
    """
    h = cut(H.degrees(incidence))
    n = len(nodes)
    edges = h.select("edge").distinct().count() if kind == "hg_two_way" else n
    if 8 * n * edges > MAX_PARAMETER_BYTES:
        raise ModelTooLarge(f"{n} x {edges} propagation does not fit; train on fewer nodes or edges")
    deg, size = F.col("deg").cast("double"), F.col("size").cast("double")
    if kind == "hg_two_way":
        up = h.withColumn("w", F.pow(deg, F.lit(beta))).withColumn("v", F.pow(size, F.lit(alpha)))
        z = up.groupBy("edge").agg(F.sum("w").alias("z"))
        y = up.groupBy("node").agg(F.sum("v").alias("y"))
        rows = up.join(z, "edge").join(y, "node").select("edge", "node", (F.col("w") / F.col("z")).alias("a"), (F.col("v") / F.col("y")).alias("b")).toPandas()
        names, e = np.unique(rows["edge"], return_inverse=True)
        at = np.searchsorted(nodes, rows["node"])
        pe, pv = np.zeros((len(names), n)), np.zeros((n, len(names)))
        pe[e, at], pv[at, e] = rows["a"], rows["b"]
        return [pe, pv]
    half = kind == "hg_spectral"
    left = h.select("edge", F.col("node").alias("i"), (F.pow(deg, F.lit(-0.5)) if half else 1.0 / deg).alias("a"))
    right = h.select("edge", F.col("node").alias("j"), ((F.pow(deg, F.lit(-0.5)) if half else F.lit(1.0)) / size).alias("b"))
    rows = left.join(right, "edge").groupBy("i", "j").agg(F.sum(F.col("a") * F.col("b")).alias("w")).toPandas()
    out = np.zeros((n, n))
    out[np.searchsorted(nodes, rows["i"]), np.searchsorted(nodes, rows["j"])] = rows["w"]
    return [out]


def encoded(p: dict, steps: list[np.ndarray], x, kind: str, n_layers: int):
    """Node rows after all layers, as ``hyperedge.encode`` computes them."""
    for k in range(n_layers):
        if kind == "hg_two_way":
            e = ag.relu(ag.matmul(ag.matmul(steps[0], x), p[f"e{k}.edge"]))
            x = ag.matmul(ag.matmul(steps[1], e), p[f"e{k}.node"])
        else:
            x = ag.matmul(ag.matmul(steps[0], x), p[f"e{k}.node"])
        if k < n_layers - 1:
            x = ag.relu(x)
    return x


def set_scores(p: dict, rows, members: np.ndarray, mask: np.ndarray, potentials: bool):
    """(scores, o, product of potentials) of padded node sets."""
    parts = [ag.gather(rows, members[:, j]) for j in range(members.shape[1])]
    o = MaxPoolScorer.hidden(p, parts)
    s = ag.reshape(ag.add(ag.matmul(o, p["out.w"]), p["out.b"]), -1)
    g = None
    for j, x in enumerate(parts) if potentials else ():
        one = MaxPoolScorer.potential_of(p, 0, x, True)
        one = ag.add(ag.mul(ag.add(one, -1.0), mask[:, j]), 1.0)
        g = one if g is None else ag.mul(g, one)
    return s, o, g


def hyper_loss(p: dict, steps, x, kind: str, n_layers: int, pos, neg, mask, lam: float, beta: float):
    rows = encoded(p, steps, x, kind, n_layers)
    sp, op, gp = set_scores(p, rows, pos, mask, lam > 0)
    sn, on, gn = set_scores(p, rows, neg, mask, lam > 0)
    out = ag.mul(ag.total(ag.softplus(ag.add(sn, ag.mul(sp, -1.0)))), 1.0 / len(pos))
    if lam > 0:
        out = ag.add(out, magnitude_penalty(op, p["out.w"], p["out.b"], gp, lam, beta))
        out = ag.add(out, magnitude_penalty(on, p["out.w"], p["out.b"], gn, lam, beta))
    return out


def corrupted_sets(incidence: DataFrame, nodes: DataFrame, draws: int = 1, seed: int = 0) -> DataFrame:
    """(pos, neg, draw): each observed set with ``draws`` unobserved sets that differ in one member.

    Members, places and draws come from md5. A draw that gives an observed set, or repeats a
    member, is made anew ``ROUNDS`` times; then the next free node after the drawn one is
    taken. Sets of which every exchange is observed have no pair.
    """
    from tuplerank.operators.ranking import rank_mode

    sets = cut(incidence.groupBy("edge").agg(F.sort_array(F.collect_set("node")).alias("pos")).select("pos").distinct())
    numbered = cut(rank_mode(nodes.select("idx", F.lit(0.0).alias("g"))).select((F.col("rank") - 1).alias("r"), F.col("idx").alias("new")))
    n = numbered.count()

    def draw(tag: str, again: int):
        text = F.concat_ws(":", F.array_join(F.col("pos").cast("array<string>"), ","), F.col("draw").cast("string"), F.lit(f"{seed}:{tag}:{again}"))
        return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")

    def exchanged(df: DataFrame) -> DataFrame:
        out = F.sort_array(F.concat(F.filter("pos", lambda x, i: i != F.col("at")), F.array("new")))
        made = df.withColumn("neg", out).withColumn("bad", F.array_contains("pos", F.col("new")))
        return made.join(sets.select(F.col("pos").alias("neg"), F.lit(True).alias("hit")), "neg", "left")

    left = sets.withColumn("draw", F.explode(F.sequence(F.lit(1), F.lit(draws))))
    found = None
    for again in range(ROUNDS):
        tried = left.withColumn("at", (draw("at", again) % F.size("pos")).cast("int")).withColumn("r", draw("new", again) % n)
        tried = cut(exchanged(tried.join(numbered, "r")))
        ok = tried.where("not bad and hit is null").select("pos", "neg", "draw")
        found = ok if found is None else found.unionByName(ok)
        left = tried.where("bad or hit").select("pos", "draw")
    if not left.isEmpty():
        start = left.withColumn("first", draw("new", ROUNDS) % n)
        places = start.select("pos", "draw", "first", F.explode(F.sequence(F.lit(0), F.size("pos") - 1)).alias("at"))
        # few sets come here; each meets every node once for each of its members
        tried = exchanged(places.withColumn("step", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).withColumn("r", (F.col("first") + F.col("step")) % n).join(numbered, "r"))
        best = tried.where("not bad and hit is null").groupBy("pos", "draw").agg(F.min(F.struct("step", "at", "neg")).alias("b"))
        found = found.unionByName(best.select("pos", "b.neg", "draw"))
    return found


def train_bpr_hyper(
    incidence: DataFrame, features: DataFrame, kind: str = "hg_conv", layers: int = 2, width: int = 32, epochs: int = 20,
    lr: float = 1e-2, batch: int = 256, seed: int = 0, lam: float = 0.01, beta: float = 2.0, alpha: float = 0.0, gamma: float = 0.0,
    on_epoch=None,
) -> HyperModel:
    """Train encoder, two-layer predictor and shared potential on the sets of ``incidence`` (edge, node).

    ``features`` (node, vec) has every node. ``alpha`` and ``gamma`` are the exponents of the
    two-way encoder. Nodes, features and averaging matrices travel by broadcast behind a size check.
    """
    if kind not in H.ENCODERS:
        raise ValueError(kind)
    spark = incidence.sparkSession
    if 8 * features.count() ** 2 > MAX_PARAMETER_BYTES:
        raise ModelTooLarge("too many nodes for training by broadcast")
    x = features.select("node", "vec").orderBy("node").collect()
    nodes, table = np.array([r["node"] for r in x], np.int64), np.array([r["vec"] for r in x], float)
    r = table.shape[1]
    rng = np.random.default_rng(seed)
    params = MaxPoolScorer.init_params(rng, 1, r, width, True)
    for k in range(layers):
        params[f"e{k}.node"] = np.eye(r) + rng.normal(0, 0.3 / np.sqrt(r), (r, r))
        if kind == "hg_two_way":
            params[f"e{k}.edge"] = np.eye(r) + rng.normal(0, 0.3 / np.sqrt(r), (r, r))
    steps = propagation(incidence, nodes, kind, alpha, gamma)
    scale = table.std(axis=0) + 1e-9
    table = table / scale  # the scale is folded into the first weights below
    model = HyperModel(kind, nodes, table, params, layers)
    pairs = cut(corrupted_sets(incidence, features.select(F.col("node").alias("idx")), epochs, seed).coalesce(1).sortWithinPartitions("draw", "pos"))
    longest = pairs.agg(F.max(F.size("pos"))).first()[0] or 1
    held_fixed = spark.sparkContext.broadcast((nodes, table, steps))
    for epoch in range(epochs):
        held = spark.sparkContext.broadcast((model.params, model.adam))

        def run(batches, held=held, epoch=epoch):
            (params, state), (ids, feats, steps) = held.value, held_fixed.value
            sets = [(list(a), list(b)) for pdf in batches for a, b in zip(pdf["pos"], pdf["neg"])]
            if not sets:
                return
            pad = lambda s: np.searchsorted(ids, np.array(s + s[:1] * (longest - len(s)), np.int64))
            rows = np.stack([np.concatenate([pad(a), pad(b), np.arange(longest) < len(a)]) for a, b in sets])
            rows = rows[np.random.default_rng([seed, epoch, len(rows)]).permutation(len(rows))]

            def value_of(p, part):
                pos, neg, mask = part[:, :longest], part[:, longest : 2 * longest], part[:, 2 * longest :].astype(float)
                return hyper_loss(p, steps, feats, kind, layers, pos, neg, mask, lam, beta)

            params, state, total = run_batches(rows, params, state, lr, batch, value_of)
            yield pd.DataFrame({"n": [len(rows)], "loss": [total], "p": [pickle.dumps((params, state))]})

        got = pairs.where(F.col("draw") == epoch + 1).select("pos", "neg").mapInPandas(run, "n long, loss double, p binary").collect()
        merge_epoch(got, model)
        held.unpersist()
        if on_epoch:
            on_epoch(epoch, model)
    first = "e0.edge" if kind == "hg_two_way" else "e0.node"
    model.params[first] = model.params[first] / scale[:, None]
    model.features = table * scale
    return model
