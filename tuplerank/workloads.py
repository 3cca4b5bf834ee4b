"""The experiment workloads over the given tables. Each returns a list of rows (dicts).

``python -m tuplerank.workloads FOLDER [w01 ...]`` prints them as tables.
"""

from __future__ import annotations

import sys
import time

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tuplerank import measures as M
from tuplerank import tensors as T
from tuplerank.baselines import CoupledTooLarge, full_enumeration, mips_topk, potential_only_topk
from tuplerank.factors import count_factors
from tuplerank.operators import block_topk, survivor_count
from tuplerank.operators import hyperedge as H
from tuplerank.operators.blockwise import rank_modes
from tuplerank.scorers import CPScorer, MaxPoolScorer
from tuplerank.scorers.networks import net_params
from tuplerank.space import split_tuples
from tuplerank.sources.tables import force, load
from tuplerank.storage import cut
from tuplerank.training.bpr import KINDS, init_model, select_checkpoint, train_bpr

#: Published defaults: rank, block, decay, penalty, learning rate, epochs.
DEFAULTS = {"rank": 10, "b": 200, "alpha": 0.99, "beta": 2.0, "lam": 0.01, "lr": 1e-2, "epochs": 20, "batch_cp": 2048, "batch_net": 256}


def _counted(spark, d, name, norm="holder"):
    space = T.space_of(cut(T.BUILDERS[name](spark, d)))
    return space, CPScorer([cut(f) for f in count_factors(space.observed, space.arity)], 8, norm)


def _clock(fn):
    t = time.perf_counter()
    out = fn()
    return out, round(time.perf_counter() - t, 3)


def _split(space):
    s = cut(split_tuples(space.observed, space.arity))
    return tuple(s.where(F.col("split") == x).select(*space.columns) for x in ("train", "valid", "test"))


def _trained(spark, d, name, kind, epochs=5, rank=10, seed=0, **options):
    space = T.space_of(cut(T.BUILDERS[name](spark, d)))
    train, valid, test = _split(space)
    model = train_bpr(space, train, kind, rank=rank, epochs=epochs, seed=seed, **options)
    return space.with_mask(train), model, train, valid, test


def w01(spark, d):
    """Sizes of all tensors."""
    out = []
    for name, build in T.BUILDERS.items():
        row = T.space_of(cut(build(spark, d))).stats().first().asDict()
        out.append({"tensor": name, **row, "density": row["observed"] / row["cells"]})
    return out


def w02(spark, d):
    """Split, masked training part, selection on the validation part, test precision."""
    space = T.space_of(cut(T.t_nbm(spark, d)))
    train, valid, test = _split(space)
    kept = []
    train_bpr(space, train, "cp", rank=10, epochs=4, on_epoch=lambda e, m: kept.append(_copy(m)))
    best, scores = select_checkpoint(space.with_mask(train), kept, valid, 100)
    top = block_topk(space.with_mask(train), kept[best].scorer(spark), 100).topk
    return [{"best_epoch": best, "valid": scores, "test_p_at_100": M.precision_at_k(top, test, 100, space.columns).first()["p_at_k"]}]


def _copy(m):
    out = init_model(m.kind, m.entities, m.rank, 0, m.shared)
    out.params = {k: v.copy() for k, v in m.params.items()}
    return out


def w03(spark, d, k=1000):
    """Engine against inner-product systems on T_spm, CP only: seconds and recall of the exact list."""
    out = []
    for name in ("T_spm",):
        space, scorer = _counted(spark, d, name)
        exact = None
        for system in ("engine exact", "engine anytime", "norm_bucket", "incremental", "quantised", "flat"):
            if system.startswith("engine"):
                r, s = _clock(lambda: block_topk(space, scorer, k, mode=system.split()[1], wave=16))
                top = r.topk
            else:
                df = mips_topk(space, scorer, k, system)
                rows, s = _clock(df.collect)
                top = spark.createDataFrame(rows, df.schema)
            exact = top if exact is None else exact
            a = M.agreement(top, exact, space.columns).first()
            out.append({"tensor": name, "system": system, "seconds": s, "recall_of_exact": a["recall"]})
    return out


def w04(spark, d):
    """Working memory: the engine's buffers against coupled rows; the guard that refuses."""
    out = []
    for name in ("T_cpm", "T_spm"):
        space, scorer = _counted(spark, d, name)
        sizes = space.mode_sizes()
        model = M.space_model(sizes, 8, 200, 1000)
        rows = int(np.prod(sizes) // max(sizes))
        out.append({"tensor": name, "engine_bytes": model["total"], "coupled_bytes": rows * 8 * 8})
        try:
            from tuplerank.baselines import couple_modes

            couple_modes(space, scorer, int(np.argmin(sizes)), max_bytes=1e6)
        except CoupledTooLarge as e:
            out[-1]["refused"] = str(e)
    return out


def w05(spark, d, k=100, epochs=2):
    """All scorers with and without the engine on a medium tensor."""
    out = []
    for kind in KINDS[:-1]:
        space, model, _, _, test = _trained(spark, d, "T_nbm", kind, epochs, rank=6)
        scorer = model.scorer(spark)
        r, s = _clock(lambda: block_topk(space, scorer, k, b=50, mode="anytime"))
        _, e = _clock(full_enumeration(space, scorer, k).collect)
        p = M.precision_at_k(r.topk, test, k, space.columns).first()["p_at_k"]
        out.append({"scorer": kind, "engine_s": s, "enumeration_s": e, "speedup": M.speedup(e, s), "p_at_100": p, "evaluated": r.evaluated})
    return out


def w06(spark, d, k=100):
    """Sub-sampled entities: seconds and evaluated interactions as modes grow."""
    space, scorer = _counted(spark, d, "T_cpm")
    out = []
    for shares in ((0.25, 0.25, 1), (1, 0.25, 1), (1, 1, 1)):
        part = M.subsample_modes(space, list(shares))
        r, s = _clock(lambda part=part: block_topk(part, scorer, k, wave=16))
        out.append({"shares": shares, "cells": int(np.prod(part.mode_sizes())), "seconds": s, "evaluated": r.evaluated})
    return out


def w07(spark, d, k=100):
    """Evaluated interactions and the reduction against the whole space."""
    out = []
    for name in ("T_cpm", "T_spm"):
        space, scorer = _counted(spark, d, name)
        r = block_topk(space, scorer, k, mode="anytime", wave=1)
        out.append({"tensor": name, "evaluated": r.evaluated, "reduction": M.reduction_factor(space, r), "blocks": r.blocks_visited, "of": r.m_b})
    return out


def w08(spark, d, k=100):
    """Without the interaction: both potential-only variants on a dense and a sparse tensor."""
    out = []
    for name in ("T_nbm", "T_uts"):
        space, model, _, _, test = _trained(spark, d, name, "cp", 5)
        full = M.precision_at_k(block_topk(space, model.scorer(spark), k).topk, test, k, space.columns).first()["p_at_k"]
        l2 = M.precision_at_k(potential_only_topk(space, model.scorer(spark), k, "l2"), test, k, space.columns).first()["p_at_k"]
        net = _trained(spark, d, name, "mlp", 1)[1].scorer(spark)
        learned = M.precision_at_k(potential_only_topk(space, net, k, "learned"), test, k, space.columns).first()["p_at_k"]
        out.append({"tensor": name, "full": full, "norms_only": l2, "learned_only": learned})
    return out


def w09(spark, d, k=100):
    """CPU only, b = 100, anytime: engine and three inner-product systems."""
    space, scorer = _counted(spark, d, "T_spm")
    _, s = _clock(lambda: block_topk(space, scorer, k, b=100, mode="anytime", wave=16))
    out = [{"system": "engine", "seconds": s}]
    for method in ("norm_bucket", "quantised", "flat"):
        df = mips_topk(space, scorer, k, method)
        out.append({"system": method, "seconds": _clock(lambda df=df: force(df))[1]})
    return out


def w10(spark, d, k=100):
    """Block size."""
    space, scorer = _counted(spark, d, "T_spm")
    out = []
    for b in (50, 100, 150, 200, 250, 300):
        r, s = _clock(lambda b=b: block_topk(space, scorer, k, b=b, mode="anytime", wave=16))
        out.append({"b": b, "seconds": s, "evaluated": r.evaluated, "peak_bytes": r.peak_bytes})
    return out


def w11(spark, d, k=100):
    """Decay of the anytime rule: evaluated interactions and agreement with the exact list."""
    space, scorer = _counted(spark, d, "T_cbm", "l2")
    exact = block_topk(space, scorer, k, b=50).topk
    out = []
    for alpha in (0.7, 0.8, 0.9, 0.99, 0.999, 1.0):
        r, s = _clock(lambda a=alpha: block_topk(space, scorer, k, b=50, mode="anytime", alpha=a, wave=1))
        a = M.agreement(r.topk, exact, space.columns).first()
        out.append({"alpha": alpha, "seconds": s, "blocks": r.blocks_visited, "evaluated": r.evaluated, "recall": a["recall"]})
    return out


def w12(spark, d, k=100, epochs=2):
    """Penalty strength and margin for a network: precision, largest interaction, violations."""
    out = []
    for lam, beta in [(x, 2.0) for x in (0.0, 0.001, 0.01, 0.1, 1.0)] + [(0.01, b) for b in (1.0, 3.0, 4.0)]:
        space, model, _, _, test = _trained(spark, d, "T_nbm", "mlp", epochs, rank=6, lam=lam, beta=beta)
        scorer = model.scorer(spark)
        r = block_topk(space, scorer, k, b=50, mode="anytime")
        audit = M.audit_admissibility(space, scorer).first()
        p = M.precision_at_k(r.topk, test, k, space.columns).first()["p_at_k"]
        out.append({"lam": lam, "beta": beta, "p_at_100": p, "max_f": audit["max_f"], "violations": audit["violations"], "evaluated": r.evaluated})
    return out


def w13(spark, d):
    """Size of the list."""
    space, scorer = _counted(spark, d, "T_cbm")
    out = []
    for k in (10, 100, 1000, 10_000):
        r, s = _clock(lambda k=k: block_topk(space, scorer, k))
        out.append({"k": k, "seconds": s, "evaluated": r.evaluated, "tau": r.tau})
    return out


def w14(spark, d, k=1000, width=8):
    """Unseen triples of baskets with three encoders, engine against enumeration."""
    inc = cut(T.baskets(spark, d))
    seen = cut(H.size_three(inc))
    nodes = inc.select(F.col("node").alias("idx")).distinct()
    feats = inc.groupBy("node").agg(F.array(*[F.avg((F.col("edge") % width == r).cast("double")) for r in range(width)]).alias("vec"))
    rng, out = np.random.default_rng(0), []
    for kind in H.ENCODERS:
        theta = [rng.normal(0, 1, (width, width)) for _ in range(2)]
        layers = [(t, t.T) for t in theta] if kind == "hg_two_way" else theta
        table = cut(H.encode(inc, feats, layers, kind).withColumnRenamed("node", "idx"))
        params = net_params(rng, "body", width, 32) | net_params(rng, "g0", width, 16, 1) | {"out.w": rng.normal(0, 0.2, (32, 1)), "out.b": np.zeros(1)}
        scorer = MaxPoolScorer([table] * 3, width, params, shared=True)
        r, s = _clock(lambda sc=scorer: H.hyperedge_topk(nodes, seen, sc, k, b=16, mode="anytime"))
        rows, e = _clock(H.hyperedge_enumeration(nodes, seen, scorer, k).collect)
        want = {tuple(x)[1:4] for x in rows}
        got = {tuple(x)[1:4] for x in r.rows}
        out.append({"encoder": kind, "engine_s": s, "enumeration_s": e, "evaluated": r.evaluated, "recall": len(want & got) / max(1, len(want))})
    return out


def w15(spark, d):
    """Case table: the first rows with names, places in the potential orders and test flag."""
    space, scorer = _counted(spark, d, "T_spm")
    train, _, test = _split(space)
    top = block_topk(space.with_mask(train), scorer, 5, wave=16).topk
    ranked = rank_modes(space, scorer, 200)
    out = M.explain_topk(top, ranked, test, space.columns)
    names = load(spark, d, "supplier", ["s_suppkey", "s_name"]).join(F.broadcast(out), F.col("s_suppkey") == F.col("i1"))
    return [r.asDict() for r in names.orderBy("rank").collect()]


def w16(spark, d):
    """Distribution of the interaction, and how skewed entities are."""
    space, scorer = _counted(spark, d, "T_uts", "l2")
    out = [{"what": "interaction", **M.interaction_profile(space, scorer).first().asDict()}]
    top = block_topk(space, scorer, 1000, b=50).topk
    for n, c in enumerate(space.columns):
        seen, listed = (M.entity_frequency(x, c).agg(F.max("n").alias("m"), F.avg("n").alias("a")).first() for x in (space.observed, top))
        out.append({"what": f"mode {n + 1}", "observed_max_over_mean": seen["m"] / seen["a"], "list_max_over_mean": listed["m"] / listed["a"]})
    return out


def w17(spark, d):
    """The defaults."""
    return [DEFAULTS]


def w18(spark, d, k=100):
    """Growth of the survivors with the modes against the fitted exponents."""
    space, scorer = _counted(spark, d, "T_cbm")
    out = []
    for share in (0.25, 0.5, 1.0):
        part = M.subsample_modes(space, [share, 1, 1])
        r = block_topk(part, scorer, k)
        gammas = [M.fit_decay(x).first()["gamma"] for x in rank_modes(part, scorer, 200)]
        n = survivor_count(part, scorer, r.tau).first()["survivors"] if r.tau > 0 else None
        out.append({"share": share, "sizes": part.mode_sizes(), "survivors": n, "gammas": gammas})
    return out


WORKLOADS = {f"w{i:02d}": globals()[f"w{i:02d}"] for i in range(1, 19)}


def main() -> None:
    folder, names = sys.argv[1], sys.argv[2:] or list(WORKLOADS)
    spark = SparkSession.builder.config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in names:
        rows, s = _clock(lambda name=name: WORKLOADS[name](spark, folder))
        print(f"\n{name}: {WORKLOADS[name].__doc__} ({s:.1f} s)")
        for r in rows:
            print("  " + ", ".join(f"{k}={v:.4g}" if isinstance(v, float) else f"{k}={v}" for k, v in r.items()))


if __name__ == "__main__":
    main()
